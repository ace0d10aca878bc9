"""Streams of facts into cubes."""
