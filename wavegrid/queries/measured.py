"""Queries: experiments that are run and timed. They have no SQL: their values are this machine's."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wavegrid.measures import experiments as E
from wavegrid.operators.auto import LOCAL
from wavegrid.queries.models import percent_error, speedup


def speedup_measured(s: SparkSession, d: str) -> DataFrame:
    """Strips over bands by whole Spark runs, without inner tiles."""
    found = E.measured_runs(s, [(240, 4, 4), (480, 4, 4), (720, 4, 4)], ("strips", "bands"), LOCAL)
    return speedup(found.withColumnRenamed("inner", "inner_")).select("ni", "p", "strips", "bands", "speedup")


def speedup_one_worker(s: SparkSession, d: str) -> DataFrame:
    """Step after step over eight steps together, in one task."""
    found = E.measured_runs(s, [(300, 8, 1), (600, 8, 1), (1200, 8, 1)], ("serial", "fused"), LOCAL)
    return found.groupBy("ni", "nk").pivot("strategy", ["serial", "fused"]).agg(F.min("seconds")).withColumn("speedup", F.col("serial") / F.col("fused"))


def error_measured(s: SparkSession, d: str) -> DataFrame:
    """Signed error of the models with the constants of this machine."""
    found = E.measured_runs(s, [(240, 4, 4), (480, 4, 4)], ("strips", "bands"), E.calibrate(s))
    return percent_error(found).select("strategy", "ni", "nk", "p", "sk", "si", "seconds", "predicted", "error")


def near_optimum_measured(s: SparkSession, d: str) -> DataFrame:
    """Bands of other tile sizes against the best ones of the model."""
    out = None
    for sk, si in ((1, 120), (2, 60), (2, 120), (4, 120)):
        one = E.measured_runs(s, [(480, 4, 2)], ("bands",), LOCAL, (sk, si))
        out = one if out is None else out.unionByName(one)
    return percent_error(out).select("sk", "si", "seconds", "predicted", "error")


def stages_measured(s: SparkSession, d: str) -> DataFrame:
    rows = []
    for name, run in E._runs(240, 4, 4, 2, 60).items():
        found = E.stage_counts(s, lambda run=run: run(E.synthetic_rows(s, 240, 240)))
        rows.append((name, found["stages"], found["shuffle_bytes"], found["spilled_bytes"]))
    return s.createDataFrame(rows, "strategy string, stages long, shuffle_bytes long, spilled_bytes long")


def queries() -> tuple[dict, dict]:
    return {
        "calibrate_alpha": lambda s, d: E.calibrate_alpha(s),
        "calibrate_beta_tau": lambda s, d: E.calibrate_beta_tau(s),
        "speedup_measured_h1": speedup_measured,
        "speedup_one_worker_h2": speedup_one_worker,
        "error_measured_h3": error_measured,
        "near_optimum_measured_h5": near_optimum_measured,
        "inner_tiles_measured_h6": lambda s, d: E.tune_inner(s),
        "inner_gain_measured_h7": lambda s, d: E.inner_gain(E.calibrate_alpha(s)),
        "stages_measured": stages_measured,
    }, {}
