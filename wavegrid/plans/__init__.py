"""Dependences, tiling space, tile graphs, schedules and tile-size choice."""
