"""All queries of the engine by name, and the SQL that they are compared with."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from wavegrid.functions.stencil import NINE_INPLACE
from wavegrid.operators import auto
from wavegrid.operators.sweeps import rows_to_cells
from wavegrid.queries import measured, models, relational, space, streams, sweeps
from wavegrid.sources.grids import grid_rows

_parts = (sweeps, space, models, relational, streams, measured)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rows_to_cells(auto.execute(grid_rows(spark, sf_dir, "g1"), NINE_INPLACE, 8, workers=4))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: v for part in _parts for k, v in part.queries()[0].items()}


def oracle_sql() -> dict[str, str]:
    return {k: v for part in _parts for k, v in part.queries()[1].items()}
