"""Tables and grids."""
