"""Stencils, cost formulas and registered functions."""
