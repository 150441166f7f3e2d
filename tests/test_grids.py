import datetime

import pytest
from pyspark.sql import functions as F

from wavegrid.sources import grids as G

EVENTS = "ts timestamp, user_id long, value double, event_type string"


@pytest.fixture
def events(spark, tmp_path):
    def write(rows):
        path = str(tmp_path / f"{len(list(tmp_path.iterdir()))}")
        spark.createDataFrame([(datetime.datetime(2024, 1, d, h), u, v, t) for d, h, u, v, t in rows], EVENTS).write.parquet(f"{path}/events.parquet")
        return path

    return write


def test_dense_cells_are_made_by_all_tasks(spark, events):
    """Not by the one task that knows the extents: a grid of 60 times the users has 65 million cells."""
    path = events([(1, 0, 3, 1.5, "a"), (1, 0, 3, 2.0, "a"), (30, 5, 0, 4.0, "a"), (2, 7, 9, 0.25, "a")])
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        cells = G.grid_cells(spark, path, "g2").withColumn("task", F.spark_partition_id()).toPandas()
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
    assert cells.task.nunique() > 1 and cells.groupby("task").size().max() < 0.6 * len(cells)
    assert len(cells) == 720 * 10 and not cells.duplicated(["i", "j"]).any() and set(cells.j) == set(range(10))
    assert {(r.i, r.j): r.v for r in cells.itertuples() if r.v} == {(0, 3): 3.5, (29 * 24 + 5, 0): 4.0, (31, 9): 0.25}


def test_dense_cells_of_odd_axes(spark, events):
    """Null and negative indices are no cells, a null grid has zeros only; an axis without indices gives no cells."""
    cells = G.grid_cells(spark, events([(1, 0, None, 1.0, None), (1, 0, -2, 1.0, "a"), (1, 1, 1, 1.0, "a"), (1, 2, 2, 1.0, None)]), "g2").toPandas()
    assert len(cells) == 720 * 3 and cells.v.sum() == 2.0
    cells = G.grid_cells(spark, events([(1, 1, 1, 1.0, "a"), (1, 2, 2, 1.0, None)]), "g9").toPandas()
    assert len(cells) == 2 * 720 * 32 and cells[cells.grid_id.isna()].v.sum() == 0.0 and cells.v.sum() == 1.0
    assert G.grid_cells(spark, events([(1, 0, -1, 1.0, "a")]), "g2").count() == 0
