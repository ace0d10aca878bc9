"""Columns that turn attributes into ordinals."""
