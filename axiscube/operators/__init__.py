"""Cubes: building, querying, updating, their baselines and costs."""
