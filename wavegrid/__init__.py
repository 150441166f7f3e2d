"""wavegrid: iterated local updates of large grids in tables, planned by a cost model and run as Spark stages."""
