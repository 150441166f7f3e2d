"""Grids over event streams: windows, sessions, joins, and the band as a stateful operator."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from wavegrid.functions.stencil import BandState, StencilSpec
from wavegrid.shared import shared_dir


def events_stream(spark: SparkSession, path: str, schema) -> DataFrame:
    """A stream of parquet files; times without zone become timestamps, as watermarks need."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 4).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def run_to_end(stream: DataFrame, mode: str = "append", base: str | None = None, report: dict | None = None) -> DataFrame:
    """Everything the stream gives, written batch by batch to the shared folder and read again; with the `base` of an earlier run it goes on from there.

    report gets `late`: rows that state operators dropped as they came behind the watermark.
    """
    spark = stream.sparkSession
    base = base or f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        query = stream.writeStream.format("parquet").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start(f"{base}/out")
    else:
        def put(batch: DataFrame, n: int) -> None:
            batch.write.mode("overwrite").parquet(f"{base}/out")

        query = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    if report is not None:
        report["late"] = sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])
    return spark.read.schema(stream.schema).parquet(f"{base}/out")


def window_counts(events: DataFrame, length: str, slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", delay).groupBy(w, (F.col("user_id") % 8).alias("j")).agg(F.count(F.lit(1)).alias("n"))


def sessions(events: DataFrame, gap: str, delay: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def deduplicated(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def clicks_to_purchases(events: DataFrame, within: str = "1 hour") -> DataFrame:
    click = events.where("event_type = 'click'").select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("click_id")).withWatermark("t1", within)
    buy = events.where("event_type = 'purchase'").select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("purchase_id")).withWatermark("t2", within)
    return click.join(buy, F.expr(f"u1 = u2 AND t2 >= t1 AND t2 <= t1 + INTERVAL {within}")).select("click_id", "purchase_id")


def enriched(events: DataFrame, dimension: DataFrame, on: list[str]) -> DataFrame:
    """Stream-static join: each event with its row of a table that doesn't change; events without one keep nulls."""
    return events.join(dimension, on, "left")


def reordered(rows: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Rows (grid_id, i, ts, vals) held until the watermark passes them, then given on in order of ts and i; a row that comes after its turn is dropped.

    State: the rows that wait, as lists of values, the time of the last one given on and the number of late ones, which `late` has so far. A timer at the
    first row that waits wakes each grid. Rows that Spark itself drops behind the watermark are counted by the stream's progress (`run_to_end`).
    """

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        waiting, passed, late = ([tuple(r) for r in state.get[0]], state.get[1], state.get[2]) if state.exists else ([], -(2**62), 0)
        mark = state.getCurrentWatermarkMs()
        if not state.hasTimedOut:
            for f in frames:
                for i, ts, vals in zip(f["i"], f["ts"], f["vals"], strict=True):
                    ms = int(pd.Timestamp(ts).value // 1_000_000)
                    if ms < passed:
                        late += 1
                    else:
                        waiting.append((ms, int(i), [float(x) for x in vals]))
        waiting.sort(key=lambda r: r[:2])
        out = [r for r in waiting if r[0] < mark]
        waiting = waiting[len(out) :]
        state.update((waiting, out[-1][0] if out else passed, late))
        if waiting:
            state.setTimeoutTimestamp(max(waiting[0][0] + 1, mark + 1))
        yield pd.DataFrame({"grid_id": [key[0]] * len(out), "i": [r[1] for r in out], "vals": [r[2] for r in out], "late": [late] * len(out)})

    timed = rows.withWatermark("ts", delay).select("grid_id", "i", "ts", "vals")
    state = "waiting array<struct<ms: long, i: long, vals: array<double>>>, passed long, late long"
    return timed.groupBy("grid_id").applyInPandasWithState(run, "grid_id string, i long, vals array<double>, late long", state, "append", GroupStateTimeout.EventTimeTimeout)


def stream_bands(rows: DataFrame, spec: StencilSpec, steps: int, ni: int) -> DataFrame:
    """Rows (grid_id, i, vals) that arrive in any order within a trigger and in order between triggers; each row leaves `steps` steps up as soon as
    the rows below it are there. State: one row a level and what arrived ahead of its turn."""

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen, kept, ahead = state.get if state.exists else (0, [None] * (steps + 1), [])
        band = BandState(spec, steps, [None if r is None else np.frombuffer(r) for r in kept], seen)
        waiting = {i: np.frombuffer(v) for i, v in ahead}
        for f in frames:
            waiting |= {int(i): np.asarray(v, float) for i, v in zip(f["i"], f["vals"], strict=True)}
        out, first = [], max(band.seen - steps, 0)
        while band.seen in waiting:
            i = band.seen
            out += list(band.push(waiting.pop(i)[None], final=i == ni - 1))
        state.update((band.seen, [None if r is None else r.tobytes() for r in band.last], [(i, v.tobytes()) for i, v in waiting.items()]))
        yield pd.DataFrame({"grid_id": [key[0]] * len(out), "i": range(first, first + len(out)), "vals": out})

    state = "seen long, kept array<binary>, ahead array<struct<i: long, row: binary>>"
    return rows.groupBy("grid_id").applyInPandasWithState(run, "grid_id string, i long, vals array<double>", state, "append", GroupStateTimeout.NoTimeout)
