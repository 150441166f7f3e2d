"""Grids over event streams."""
