"""Tiles, allocations and tile sizes of the grids of given tables."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as E
from wavegrid.plans import optimise as O
from wavegrid.plans import schedule as C
from wavegrid.sources import grids as G

SMALL = "/root/testdata/sf0.001"
NAMES = ["allocation_bands_passes", "allocation_block", "allocation_clustered", "allocation_columns", "allocation_plane", "allocation_steps", "band_edges", "band_tiles",
         "best_bands_enumerated", "best_bands_geometric", "best_bands_stationary", "best_block_derived"]


@pytest.mark.parametrize("name", NAMES)
def test_a_given_table_is_read(spark, name):
    assert any("lineitem" in f for f in E.queries()[name](spark, SMALL).inputFiles())


def test_tiles_of_a_dense_grid_are_those_of_its_extent(spark):
    cells = G.synthetic_cells(spark, 11, 9)
    total = cells.agg(F.sum("v")).first()[0]
    found = C.band_tiles_of(cells.withColumn("v", F.lit(1.0)), 8, 2, 3)
    assert {(r.b, r.s, r.wave) for r in found.collect()} == {tuple(r) for r in C.band_tiles(spark, 11, 8, 2, 3).collect()}
    assert found.agg(F.sum("cells"), F.sum("given")).first() == (11 * 9 * 8, 11 * 9 * 8)
    strips = C.strip_tiles_of(cells.withColumn("v", F.lit(2.0)), 3, 5)
    assert {(r.v, r.k, r.wave) for r in strips.collect()} == {tuple(r) for r in C.strip_tiles(spark, 4, 5).collect()}
    assert strips.agg(F.sum("cells"), F.sum("given")).first() == (11 * 9 * 5, 2 * 11 * 9 * 5)
    for branch, tile in (("plane", (1, 4, 5)), ("block", (2, 4, 5))):
        nodes = C.tile_nodes_of(cells.withColumn("v", F.col("v") * 8), 5, tile, branch)
        assert nodes.agg(F.sum("given")).first()[0] == 5 * 8 * total
        assert sorted(nodes.drop("given").collect()) == sorted(C.tile_nodes(spark, 11, 9, 5, tile, branch).collect())


def test_workloads_that_no_tile_keeps_busy_have_none(spark):
    """Grids of given tables can have fewer rows than workers, or no cell at all."""
    extents = spark.createDataFrame([(30, 24), (1200, 7), (None, 5), (0, 3)], "ni long, nj long")
    work = O.grid_workloads(extents, [8, 24])
    assert {(r.ni, r.nj) for r in work.collect()} == {(30, 24), (24, 30), (1200, 7), (7, 1200)}
    found = {tuple(r) for r in O.geometric_bands(work).select("ni", "nj", "nk", "p", "sk", "si").collect()}
    assert found == {tuple(r) for r in O.enumerate_bands(work).select("ni", "nj", "nk", "p", "sk", "si").collect()}
    assert {f[0] for f in found} == {24, 30, 1200}
