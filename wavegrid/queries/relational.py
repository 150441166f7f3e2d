"""Queries: the relational operators around grids, one each."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from wavegrid.sources import grids as G


def queries() -> tuple[dict, dict]:
    q: dict = {}
    o: dict = {}
    g1, g4 = G.GRIDS["g1"], G.GRIDS["g4"]
    t = lambda s, d, n: s.read.parquet(f"{d}/{n}.parquet")
    cells = lambda s, d, n: G.grid_cells(s, d, n).select("i", "j", "v")
    sql = {n: f"SELECT i, j, v FROM ({g.dense_sql()}) dense_" for n, g in (("g1", g1), ("g4", g4), ("g3", G.GRIDS["g3"]), ("g5", G.GRIDS["g5"]))}

    def add(name: str, run, oracle: str | None) -> None:
        q[f"op_{name}"] = run
        if oracle:
            o[f"op_{name}"] = oracle

    sparse = lambda s, d: G.grid_cells(s, d, "g5", dense=False).select("i", "j", "v")
    sparse_sql = f"SELECT i, j, v FROM ({G.GRIDS['g5'].sparse_sql()}) sp"
    add("semi_join", lambda s, d: cells(s, d, "g5").join(sparse(s, d), ["i", "j"], "left_semi"), f"SELECT * FROM ({sql['g5']}) a WHERE EXISTS (SELECT 1 FROM ({sparse_sql}) b WHERE a.i = b.i AND a.j = b.j)")
    add("anti_join", lambda s, d: cells(s, d, "g5").join(sparse(s, d), ["i", "j"], "left_anti"), f"SELECT * FROM ({sql['g5']}) a WHERE NOT EXISTS (SELECT 1 FROM ({sparse_sql}) b WHERE a.i = b.i AND a.j = b.j)")
    add("full_outer", lambda s, d: cells(s, d, "g4").withColumnRenamed("v", "v4").join(cells(s, d, "g1").withColumnRenamed("v", "v1"), ["i", "j"], "full"), f"SELECT coalesce(a.i, b.i) AS i, coalesce(a.j, b.j) AS j, a.v AS v4, b.v AS v1 FROM ({sql['g4']}) a FULL JOIN ({sql['g1']}) b ON a.i = b.i AND a.j = b.j")
    add("inner_join_three", lambda s, d: t(s, d, "orders").join(t(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(t(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n")), "SELECT n_name, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
    # a cell lies in a tile: the range join becomes an equi-join on the tile number
    tiles = lambda s: s.range(10).select(F.col("id").alias("tile"), (F.col("id") * 5).alias("i0"), (F.col("id") * 5 + 4).alias("i1"))
    tile_sql = f"SELECT b.tile, count(*) AS n, max(a.v) AS top FROM ({sql['g4']}) a JOIN (SELECT x AS tile, x * 5 AS i0, x * 5 + 4 AS i1 FROM (SELECT unnest(range(10)) AS x)) b ON a.i BETWEEN b.i0 AND b.i1 GROUP BY 1"
    add("range_join_tile", lambda s, d: cells(s, d, "g4").withColumn("tile", F.floor(F.col("i") / 5)).join(tiles(s), "tile").where("i between i0 and i1").groupBy("tile").agg(F.count(F.lit(1)).alias("n"), F.max("v").alias("top")), tile_sql)
    add("theta_join_tile", lambda s, d: cells(s, d, "g4").join(F.broadcast(tiles(s)), F.expr("i between i0 and i1")).groupBy("tile").agg(F.count(F.lit(1)).alias("n"), F.max("v").alias("top")), tile_sql)

    def asof(s: SparkSession, d: str) -> DataFrame:
        """The last known value of every user at every hour."""
        have = G.grid_cells(s, d, "g2", dense=False).select("i", "j", "v")
        users = t(s, d, "events").select(F.col("user_id").cast("long").alias("j")).where("j is not null").distinct()
        hours = users.crossJoin(F.broadcast(s.range(720).withColumnRenamed("id", "i")))
        w = Window.partitionBy("j").orderBy("i")
        return hours.join(have, ["i", "j"], "left").select("i", "j", F.last("v", ignorenulls=True).over(w).alias("v")).where("v is not null")

    add("asof_fill", asof, f"WITH h AS (SELECT i, j FROM (SELECT unnest(range(720)) AS i) a, (SELECT DISTINCT user_id::bigint AS j FROM events) b), s AS (SELECT i, j, v FROM ({G.GRIDS['g2'].sparse_sql()}) x) SELECT h.i, h.j, s.v FROM h ASOF JOIN s ON h.j = s.j AND h.i >= s.i")
    add("cube_week_supplier", lambda s, d: cells(s, d, "g4").cube("i", "j").agg(F.sum("v").alias("v"), F.grouping_id().alias("level")).na.fill(-1, ["i", "j"]), f"SELECT coalesce(i, -1) AS i, coalesce(j, -1) AS j, sum(v) AS v, grouping_id(i, j)::bigint AS level FROM ({sql['g4']}) x GROUP BY CUBE (i, j)")
    add("rollup_tiles", lambda s, d: cells(s, d, "g4").rollup(F.floor(F.col("i") / 10).alias("ti"), F.col("j")).agg(F.sum("v").alias("v")).na.fill(-1, ["ti", "j"]), f"SELECT coalesce(ti, -1) AS ti, coalesce(j, -1) AS j, sum(v) AS v FROM (SELECT i // 10 AS ti, j, v FROM ({sql['g4']}) x) y GROUP BY ROLLUP (ti, j)")

    def sets(s: SparkSession, d: str) -> DataFrame:
        cells(s, d, "g4").createOrReplaceTempView("wavegrid_g4")
        return s.sql("SELECT coalesce(i, -1) AS i, coalesce(j, -1) AS j, sum(v) AS v FROM wavegrid_g4 GROUP BY GROUPING SETS ((i), (j))")

    add("grouping_sets", sets, f"SELECT coalesce(i, -1) AS i, coalesce(j, -1) AS j, sum(v) AS v FROM ({sql['g4']}) x GROUP BY GROUPING SETS ((i), (j))")
    add("pivot_grid", lambda s, d: cells(s, d, "g4").groupBy("i").pivot("j", list(range(11))).agg(F.max("v")).select("i", *[F.col(str(k)).alias(f"c{k}") for k in range(11)]), "SELECT i, " + ", ".join(f"max(v) FILTER (j = {k}) AS c{k}" for k in range(11)) + f" FROM ({sql['g4']}) x GROUP BY i")
    add("unpivot_grid", lambda s, d: q["op_pivot_grid"](s, d).unpivot("i", [f"c{k}" for k in range(11)], "col", "v").select("i", F.expr("cast(substr(col, 2) as bigint)").alias("j"), "v"), sql["g4"])
    ranks = {"rn": "row_number()", "rk": "rank()", "dr": "dense_rank()", "quarter": "ntile(4)"}
    add("rank_cells", lambda s, d: cells(s, d, "g4").select("i", "j", *[F.expr(f"cast({e} over (partition by i order by v desc, j) as bigint)").alias(n) for n, e in ranks.items()]), f"SELECT i, j, {', '.join(f'({e} OVER (PARTITION BY i ORDER BY v DESC, j))::bigint AS {n}' for n, e in ranks.items())} FROM ({sql['g4']}) x")
    add("shares", lambda s, d: cells(s, d, "g4").select("i", "j", F.expr("percent_rank() over (partition by i order by v)").alias("pr"), F.expr("cume_dist() over (partition by i order by v)").alias("cd")), f"SELECT i, j, percent_rank() OVER (PARTITION BY i ORDER BY v) AS pr, cume_dist() OVER (PARTITION BY i ORDER BY v) AS cd FROM ({sql['g4']}) x")
    add("row_frame", lambda s, d: cells(s, d, "g4").select("i", "j", F.sum("v").over(Window.partitionBy("j").orderBy("i").rowsBetween(-1, 1)).alias("v")), f"SELECT i, j, sum(v) OVER (PARTITION BY j ORDER BY i ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS v FROM ({sql['g4']}) x")
    add("range_frame", lambda s, d: cells(s, d, "g4").select("i", "j", F.max("v").over(Window.partitionBy("j").orderBy("i").rangeBetween(-5, 0)).alias("v")), f"SELECT i, j, max(v) OVER (PARTITION BY j ORDER BY i RANGE BETWEEN 5 PRECEDING AND CURRENT ROW) AS v FROM ({sql['g4']}) x")
    add("lag_lead", lambda s, d: cells(s, d, "g1").select("i", "j", F.expr("lag(v) over (partition by j order by i)").alias("up"), F.expr("lead(v) over (partition by j order by i)").alias("down"), F.expr("first_value(v) over (partition by j order by i)").alias("top")), f"SELECT i, j, lag(v) OVER w AS up, lead(v) OVER w AS down, first_value(v) OVER w AS top FROM ({sql['g1']}) x WINDOW w AS (PARTITION BY j ORDER BY i)")
    add("topk_hot_cells", lambda s, d: cells(s, d, "g1").orderBy(F.desc("v"), "i", "j").limit(10), f"SELECT * FROM ({sql['g1']}) x ORDER BY v DESC, i, j LIMIT 10")
    add("min_by_max_by", lambda s, d: cells(s, d, "g1").groupBy("i").agg(F.max_by("j", F.struct("v", F.col("j"))).alias("hottest"), F.min_by("j", F.struct("v", F.col("j"))).alias("coldest")), f"SELECT i, arg_max(j, (v, j)) AS hottest, arg_min(j, (v, j)) AS coldest FROM ({sql['g1']}) x GROUP BY i")
    half = lambda c, k: c.where(f"i % {k} = 0")
    for name, op, word in (("union", lambda a, b: a.union(b), "UNION ALL"), ("intersect", lambda a, b: a.intersectAll(b), "INTERSECT ALL"), ("except", lambda a, b: a.exceptAll(b), "EXCEPT ALL"), ("distinct_union", lambda a, b: a.union(b).distinct(), "UNION")):
        add(f"{name}_cells", lambda s, d, op=op: op(half(cells(s, d, "g4"), 2), half(cells(s, d, "g4"), 3)), f"SELECT * FROM ({sql['g4']}) a WHERE i % 2 = 0 {word} SELECT * FROM ({sql['g4']}) b WHERE i % 3 = 0")
    add("json_props_grid", lambda s, d: t(s, d, "events").select(F.expr("day(ts) - 1").cast("long").alias("i"), (F.get_json_object("props", "$.k").cast("long") % 10).alias("j")).groupBy("i", "j").agg(F.count(F.lit(1)).alias("n")), "SELECT (day(ts) - 1)::bigint AS i, (props->>'$.k')::bigint % 10 AS j, count(*) AS n FROM events GROUP BY 1, 2")
    add("array_functions", lambda s, d: G.grid_rows(s, d, "g4").select("i", F.aggregate("vals", F.lit(0.0), lambda a, x: a + x).alias("total"), F.size(F.filter("vals", lambda x: x > 10)).cast("long").alias("high"), F.element_at("vals", -1).alias("last")), f"SELECT i, sum(v) AS total, count(*) FILTER (v > 10) AS high, max(v) FILTER (j = 10) AS last FROM ({sql['g4']}) x GROUP BY i")
    add("map_skews", lambda s, d: s.range(1).select(F.explode(F.expr("transform_values(map('ik', 1, 'ji', 1, 'jk', 2), (k, v) -> v * 10)")).alias("name", "factor")), "SELECT * FROM (VALUES ('ik', 10), ('ji', 10), ('jk', 20)) t(name, factor)")
    add("string_axis", lambda s, d: t(s, d, "part").select("p_partkey", F.regexp_extract("p_brand", "([0-9]+)", 1).cast("long").alias("brand"), F.upper("p_type").alias("kind")), "SELECT p_partkey, regexp_extract(p_brand, '([0-9]+)', 1)::bigint AS brand, upper(p_type) AS kind FROM part")
    add("date_axis", lambda s, d: t(s, d, "orders").groupBy(F.year("o_orderdate").cast("long").alias("y"), F.quarter("o_orderdate").cast("long").alias("qtr")).agg(F.count(F.lit(1)).alias("n")), "SELECT year(o_orderdate)::bigint AS y, quarter(o_orderdate)::bigint AS qtr, count(*) AS n FROM orders GROUP BY 1, 2")
    add("regr", lambda s, d: cells(s, d, "g4").agg(F.expr("floor(regr_slope(v, i) * 1e6 + 0.5) / 1e6").alias("slope"), F.expr("floor(corr(v, i) * 1e6 + 0.5) / 1e6").alias("r")), f"SELECT floor(regr_slope(v, i) * 1e6 + 0.5) / 1e6 AS slope, floor(corr(v, i) * 1e6 + 0.5) / 1e6 AS r FROM ({sql['g4']}) x")
    add("having_distinct", lambda s, d: t(s, d, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts")).where("parts > 2"), "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1 HAVING count(DISTINCT l_partkey) > 2")

    def correlated(s: SparkSession, d: str) -> DataFrame:
        cells(s, d, "g1").createOrReplaceTempView("wavegrid_g1")
        return s.sql("SELECT i, j, v FROM wavegrid_g1 a WHERE v = (SELECT max(v) FROM wavegrid_g1 b WHERE b.i = a.i)")

    add("correlated_subquery", correlated, f"WITH c AS ({sql['g1']}) SELECT i, j, v FROM c a WHERE v = (SELECT max(v) FROM c b WHERE b.i = a.i)")

    @F.udtf(returnType=T.StructType().add("b", T.LongType()).add("s", T.LongType()))
    class Tiles:
        def eval(self, ni: int, nk: int, sk: int, si: int):
            for b in range(nk // sk):
                for x in range(b * sk // si, (ni + (b + 1) * sk - 2) // si + 1):
                    yield b, x

    add("udtf_tiles", lambda s, d: Tiles(F.lit(64), F.lit(16), F.lit(2), F.lit(4)), "SELECT b, unnest(range(b * 2 // 4, (64 + (b + 1) * 2 - 2) // 4 + 1)) AS s FROM (SELECT unnest(range(8)) AS b) x")

    @F.pandas_udf(T.DoubleType())
    def peak(v: pd.Series) -> pd.Series:
        return v.map(max)

    add("pandas_udf", lambda s, d: G.grid_rows(s, d, "g4").select("i", peak("vals").alias("peak")), f"SELECT i, max(v) AS peak FROM ({sql['g4']}) x GROUP BY i")

    @F.pandas_udf(T.DoubleType())
    def spread(v: pd.Series) -> float:
        return float(v.max() - v.min())

    add("grouped_udaf", lambda s, d: cells(s, d, "g4").groupBy("j").agg(spread("v").alias("spread")), f"SELECT j, max(v) - min(v) AS spread FROM ({sql['g4']}) x GROUP BY j")
    add("sample_cells", lambda s, d: cells(s, d, "g4").where(F.abs(F.xxhash64("i", "j")) % 10 < 3), None)
    return q, o
