"""Queries: streams run to their end, compared with SQL over the same rows."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wavegrid.functions.stencil import NINE_INPLACE
from wavegrid.operators.sweeps import rows_to_cells
from wavegrid.queries.sweeps import inplace_sql
from wavegrid.shared import shared_dir
from wavegrid.sources import grids as G
from wavegrid.streaming import streams as R


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events, and one file far ahead that moves the watermark past them."""
    spark.conf.set("spark.sql.session.timeZone", "UTC")
    base = f"{shared_dir(spark)}/events-{uuid.uuid4().hex}"
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    events.coalesce(1).sortWithinPartitions("ts").write.parquet(base)
    return R.events_stream(spark, base, events.schema)


def queries() -> tuple[dict, dict]:
    q: dict = {}
    o: dict = {}
    hour = lambda: F.expr("cast((unix_timestamp(window.start) - 1704067200) div 3600 as bigint)")
    q["stream_tumbling_grid"] = lambda s, d: R.run_to_end(R.window_counts(_events(s, d), "1 hour"), "complete").select(hour().alias("i"), "j", "n")
    o["stream_tumbling_grid"] = "SELECT floor((epoch(ts) - 1704067200) / 3600)::bigint AS i, user_id % 8 AS j, count(*) AS n FROM events GROUP BY 1, 2"
    q["stream_sliding_grid"] = lambda s, d: R.run_to_end(R.window_counts(_events(s, d), "2 hours", "1 hour"), "complete").select(hour().alias("i"), "j", "n")
    o["stream_sliding_grid"] = "SELECT floor((epoch(ts) - 1704067200) / 3600)::bigint - k AS i, user_id % 8 AS j, count(*) AS n FROM events, (SELECT unnest(range(2)) AS k) x GROUP BY 1, 2"
    begin = lambda: F.expr("cast(unix_timestamp(session_window.start) as bigint)")
    q["stream_sessions"] = lambda s, d: R.run_to_end(R.sessions(_events(s, d), "6 hours"), "complete").select(begin().alias("begin"), "user_id", "n")
    o["stream_sessions"] = """WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOURS THEN 0 ELSE 1 END AS new FROM events),
s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM e)
SELECT floor(epoch(min(ts)))::bigint AS begin, user_id, count(*) AS n FROM s GROUP BY user_id, g"""
    q["stream_dedup"] = lambda s, d: R.run_to_end(R.deduplicated(_events(s, d))).select("event_id", "user_id")
    o["stream_dedup"] = "SELECT DISTINCT event_id, user_id FROM events"
    q["stream_interval_join"] = lambda s, d: R.run_to_end(R.clicks_to_purchases(_events(s, d)))
    o["stream_interval_join"] = "SELECT c.event_id AS click_id, p.event_id AS purchase_id FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR"

    def bands(s: SparkSession, d: str) -> DataFrame:
        base = f"{shared_dir(s)}/rows-{uuid.uuid4().hex}"
        rows = G.grid_rows(s, d, "g1")
        rows.coalesce(1).write.parquet(base)
        stream = s.readStream.schema(rows.schema).parquet(base)
        return rows_to_cells(R.run_to_end(R.stream_bands(stream, NINE_INPLACE, 4, 30)))

    q["stream_bands_g1_k4"] = bands
    o["stream_bands_g1_k4"] = inplace_sql(G.GRIDS["g1"].dense_sql(), NINE_INPLACE, 4, 30, 24)

    def static_join(s: SparkSession, d: str) -> DataFrame:
        segments = s.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
        return R.run_to_end(R.enriched(_events(s, d), segments, ["user_id"])).select("event_id", "c_mktsegment")

    q["stream_static_join"] = static_join
    o["stream_static_join"] = "SELECT event_id, c_mktsegment FROM events LEFT JOIN customer ON c_custkey = user_id"

    def reorder(s: SparkSession, d: str) -> DataFrame:
        """Days arrive in three files, out of order within each, then one far ahead; what leaves is numbered as it comes."""
        s.conf.set("spark.sql.session.timeZone", "UTC")
        base = f"{shared_dir(s)}/days-{uuid.uuid4().hex}"
        rows = G.grid_rows(s, d, "g1").withColumn("ts", F.timestamp_seconds(1704067200 + F.col("i") * 86400))
        for lo in (0, 10, 20):
            rows.where(F.col("i").between(lo, lo + 9)).coalesce(1).sortWithinPartitions(F.xxhash64("i")).write.mode("append").parquet(base)
        rows.where("i = 29").withColumns({"i": F.lit(1000).cast("long"), "ts": F.timestamp_seconds(F.lit(1804067200))}).coalesce(1).write.mode("append").parquet(base)
        stream = s.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(base)
        return rows_to_cells(R.run_to_end(R.reordered(stream)).select("grid_id", "i", "vals"))

    q["stream_reordered_g1"] = reorder
    o["stream_reordered_g1"] = G.GRIDS["g1"].dense_sql()
    return q, o
