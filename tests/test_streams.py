import numpy as np
from pyspark.sql import functions as F

from wavegrid.functions.stencil import NINE_INPLACE, sweep_plain
from wavegrid.operators import sweeps as S
from wavegrid.streaming import streams as R

GRID = np.random.default_rng(2).random((12, 6))


def test_a_band_goes_on_after_a_restart(spark, tmp_path):
    rows = spark.createDataFrame([("a", i, GRID[i].tolist()) for i in range(12)], S.ROWS)
    stream = lambda: R.stream_bands(spark.readStream.schema(rows.schema).parquet(f"{tmp_path}/in"), NINE_INPLACE, 3, 12)
    rows.where("i < 5").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    first = R.run_to_end(stream(), base=f"{tmp_path}/run").count()
    rows.where("i >= 5").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    got = R.run_to_end(stream(), base=f"{tmp_path}/run").orderBy("i").collect()
    assert first == 2 and (np.array([r.vals for r in got]) == sweep_plain(NINE_INPLACE, GRID, 3)).all()


def test_late_rows_are_counted_and_left_out(spark, tmp_path):
    spark.conf.set("spark.sql.session.timeZone", "UTC")
    rows = spark.createDataFrame([("a", i, i * 3600, [float(i)]) for i in range(9)], "grid_id string, i long, s long, vals array<double>").withColumn("ts", F.timestamp_seconds("s")).drop("s")
    for part in ("i in (2, 1)", "i in (7, 5)", "i in (3, 6)", "i = 4", "i = 8"):  # 4 comes after 5 and 6 have left
        rows.where(part).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    report = {}
    got = R.run_to_end(R.reordered(stream, "30 minutes"), report=report).collect()
    assert sorted(r.i for r in got) == [1, 2, 3, 5, 6, 7] and report["late"] + max(r.late for r in got) == 1
