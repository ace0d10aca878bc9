"""Exact aggregate range queries over dense cubes whose axes are each pre-aggregated by an encoding of their own."""
