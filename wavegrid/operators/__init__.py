"""Sweeps of grids: reference, snapshot, native and the wave plans."""
