"""Measured experiments: machine constants, run times of the executors, speedups, model errors, inner tiles, stages and bytes.

Each function runs what it measures and returns a small table, a row a run. Probes of kernels run in one task, one after another, so that they
do not slow each other; probes of transport and of strategies are whole Spark jobs, written to the no-op sink.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from py4j.java_gateway import JavaObject
from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wavegrid.functions import cost
from wavegrid.functions.cost import Profile
from wavegrid.functions.stencil import NINE_INPLACE, StencilSpec, sweep, sweep_tiled
from wavegrid.operators import waves as W
from wavegrid.operators.sweeps import sweep_bands_fused, sweep_reference
from wavegrid.sources.grids import synthetic_rows

RUNS = "run_id string, strategy string, inner string, ni long, nj long, nk long, p long, sk long, si long, seconds double, predicted double"
#: The inner tiles that the reference found best for strips (rows x columns) and, in columns, for bands.
STRIP_TILE, BAND_COLUMNS = (60, 140), 50


def seconds(df: DataFrame) -> float:
    """Wall time of a whole run."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def _timed(spark: SparkSession, cases: list[tuple], names: str, run: Callable[[tuple], float], repeat: int) -> DataFrame:
    """The cases in one task, each the least of `repeat` times after one that doesn't count: columns of `names` and seconds."""

    def go(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            rows = list(frame.itertuples(index=False, name=None))
            yield frame.assign(seconds=[min(run(r) for _ in range(repeat + 1)) for r in rows])

    return spark.createDataFrame(cases, names).coalesce(1).mapInPandas(go, f"{names}, seconds double")


def _kernel(case: tuple, n: int, steps: int, spec: StencilSpec) -> float:
    ci, cj, ck = case[-3:]
    grid = np.arange(n * n, dtype=float).reshape(n, n) % 1009 / 8
    began = time.perf_counter()
    if ci:
        sweep_tiled(spec, grid, steps, ci, cj, ck)
    else:
        sweep(spec, grid, steps, ck)
    return time.perf_counter() - began


def calibrate_alpha(spark: SparkSession, n: int = 400, steps: int = 8, repeat: int = 2, spec: StencilSpec = NINE_INPLACE) -> DataFrame:
    """Seconds a cell of each kernel: step after step (strips) and eight steps together (bands), both without and with inner tiles."""
    cases = [("strips", "none", 0, 0, 1), ("strips", "inner", *STRIP_TILE, 1), ("bands", "none", 0, 0, steps), ("bands", "inner", STRIP_TILE[0], BAND_COLUMNS, steps)]
    found = _timed(spark, cases, "strategy string, inner string, ci long, cj long, ck long", lambda c: _kernel(c, n, steps, spec), repeat)
    return found.withColumn("alpha", F.col("seconds") / (n * n * steps))


def calibrate_beta_tau(spark: SparkSession, values: tuple[int, ...] = (1_000, 20_000, 60_000, 120_000), tasks: int = 8, repeat: int = 2) -> DataFrame:
    """Start-up and time per value of a shuffle stage and of a Python map, by a least-squares line through timed jobs of growing payload."""
    rows = []

    def payload(x: int) -> DataFrame:
        return spark.range(0, tasks, 1, tasks).withColumn("v", F.transform(F.sequence(F.lit(1), F.lit(x)), lambda i: i.cast("double")))

    jobs = {
        "shuffle": lambda x: payload(x).repartition(tasks, "id").select(F.size("v")),
        "python_map": lambda x: payload(x).mapInArrow(lambda batches: batches, "id long, v array<double>").select(F.size("v")),
    }
    for name, job in jobs.items():
        for x in values:
            took = [seconds(job(x)) for _ in range(repeat + 1)]
            rows.append((name, float(x), min(took)))
    samples = spark.createDataFrame(rows, "transport string, x double, t double")
    return samples.groupBy("transport").agg(F.regr_intercept("t", "x").alias("beta"), F.regr_slope("t", "x").alias("tau"), F.count(F.lit(1)).alias("probes"))


def calibrate(spark: SparkSession) -> Profile:
    """This machine's profile: cell time of the untiled kernel, start-up of a shuffle stage with a Python map, time a value moved."""
    alpha = calibrate_alpha(spark).where("strategy = 'strips' and inner = 'none'").first()["alpha"]
    lines = {r.transport: r for r in calibrate_beta_tau(spark).collect()}
    return Profile("calibrated", alpha, sum(max(r.beta, 1e-6) for r in lines.values()), max(lines["shuffle"].tau, 1e-12))


def _runs(n: int, nk: int, p: int, sk: int, si: int) -> dict[str, Callable[[DataFrame], DataFrame]]:
    return {
        "strips": lambda r: W.run_strips(r, NINE_INPLACE, nk, p, n),
        "bands": lambda r: W.run_bands(r, NINE_INPLACE, nk, sk, si, n),
        "rows": lambda r: W.run_rows(r, NINE_INPLACE, nk, 2 * p, n),
        "plane": lambda r: W.run_tiles(r, NINE_INPLACE, nk, n, n, (1, -(-n // p), -(-n // 2)), (0, 1, 0), (3, 1, 1)),
        "block": lambda r: W.run_tiles(r, NINE_INPLACE, nk, n, n, (max(1, nk // 2), -(-n // p), -(-2 * n // p))),
        "serial": lambda r: sweep_reference(r, NINE_INPLACE, nk),
        "fused": lambda r: sweep_bands_fused(r, NINE_INPLACE, nk, nk),
    }


def measured_runs(spark: SparkSession, cases: list[tuple[int, int, int]], strategies: tuple[str, ...], m: Profile, tiles: tuple[int, int] | None = None) -> DataFrame:
    """Wall times of whole runs on the synthetic grid for (n, nk, p), beside what the model says with profile m; a table like RUNS."""
    rows = []
    for n, nk, p in cases:
        sk, si = tiles or (max(1, nk // p), max(1, n // p))
        for name in strategies:
            took = seconds(_runs(n, nk, p, sk, si)[name](synthetic_rows(spark, n, n)))
            rows.append((uuid.uuid4().hex[:8], name, "none", n, n, nk, p, sk, si, took))
    found = spark.createDataFrame(rows, RUNS.removesuffix(", predicted double"))
    return found.withColumn("predicted", F.expr(f"case strategy when 'strips' then {cost.strips(m)} when 'bands' then {cost.bands(m)} when 'rows' then {cost.step_rows(m)} else {cost.serial(m)} end"))


def tune_inner(spark: SparkSession, n: int = 300, steps: int = 4, ci: tuple[int, ...] = (20, 40, 60, 80), cj: tuple[int, ...] = (50, 100, 140, 200), ck: tuple[int, ...] = (1, 4), cache: int = 1 << 21, repeat: int = 1) -> DataFrame:
    """Times every inner tile whose cells fit the cache; `best` marks the fastest of each number of steps."""
    cases = [(a, b, c) for a in ci for b in cj for c in ck if 8 * a * b * (c + 1) <= cache]
    found = _timed(spark, cases, "ci long, cj long, ck long", lambda c: _kernel(c, n, steps, NINE_INPLACE), repeat)
    return found.withColumn("alpha", F.col("seconds") / (n * n * steps)).withColumn("best", F.expr("seconds = min(seconds) over (partition by ck)"))


def inner_gain(alphas: DataFrame) -> DataFrame:
    """(untiled - tiled) / untiled of each strategy, on one worker."""
    each = alphas.groupBy("strategy").pivot("inner", ["none", "inner"]).agg(F.max("alpha"))
    return each.select("strategy", F.col("none").alias("untiled"), F.col("inner").alias("tiled"), ((F.col("none") - F.col("inner")) / F.col("none")).alias("gain"))


def stage_counts(spark: SparkSession, run: Callable[[], DataFrame]) -> dict[str, int]:
    """Stages that ran, and the bytes that they shuffled and spilled, of everything `run` starts and of its result."""
    context, group = spark.sparkContext, uuid.uuid4().hex
    context.setJobGroup(group, "measured")
    try:
        seconds(run())
    finally:
        context.setLocalProperty("spark.jobGroup.id", None)
    tracker, store = context.statusTracker(), context._jsc.sc().statusStore()
    context._jsc.sc().listenerBus().waitUntilEmpty()
    jobs = list(tracker.getJobIdsForGroup(group))
    stages = {s for job in jobs for s in (tracker.getJobInfo(job) or (None, (), None))[1]}
    ran = [x for x in (_last_attempt(store, s) for s in stages) if x is not None and x.numCompleteTasks()]
    done = sum(store.job(job).numCompletedStages() for job in jobs)
    if len(ran) < done:
        raise RuntimeError(f"{done - len(ran)} of {done} stages are forgotten: raise spark.ui.retainedStages")
    return {"stages": len(ran), "shuffle_bytes": sum(x.shuffleWriteBytes() for x in ran), "spilled_bytes": sum(x.diskBytesSpilled() for x in ran)}


def _last_attempt(store: JavaObject, stage: int) -> JavaObject | None:
    """None for a stage that Spark's status store no longer has: past spark.ui.retainedStages it forgets skipped ones first."""
    try:
        return store.lastStageAttempt(stage)
    except Py4JJavaError as e:
        if e.java_exception.getClass().getName() != "java.util.NoSuchElementException":
            raise
        return None
