"""Queries: cost models, tile sizes, strategy choice, regions and measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from wavegrid.functions import cost
from wavegrid.functions.cost import PUBLISHED, Profile
from wavegrid.plans import optimise as O
from wavegrid.sources import grids as G

SIZES, FEW = [1200, 2160, 3120, 4080, 5040], [8, 16, 24]
ALL = list(range(1, 25))


def _work_sql(sizes: list[int], workers: list[int], factors: list[int] | None = None) -> str:
    f = factors or [1]
    return f"SELECT n AS ni, n AS nj, f * p AS nk, p FROM (SELECT unnest({sizes})::bigint AS n) a, (SELECT unnest({workers})::bigint AS p) b, (SELECT unnest({f})::bigint AS f) c"


def _best_sql(work: str, m: Profile = PUBLISHED) -> str:
    return (f"SELECT ni, nj, nk, p, sk, si, seconds FROM (SELECT *, row_number() OVER (PARTITION BY ni, nj, nk, p ORDER BY seconds, sk, si) AS r FROM (SELECT *, {cost.bands(m)} AS seconds FROM "
            f"(SELECT w.*, sk, unnest(range(1, greatest(ni // p, 1) + 1)) AS si FROM (SELECT w.*, unnest(range(1, greatest(nk // p, 1) + 1)) AS sk FROM ({work}) w) w WHERE nk % (sk * p) = 0) c WHERE {cost.idle_free()}) t) u WHERE r = 1")


#: Invented times, to check the measures; measured ones are in `queries/measured.py`.
TIMES = [("a", "bands", "none", 1200, 8, 10.2, 9.1), ("b", "bands", "none", 2160, 8, 31.0, 28.4), ("c", "strips", "none", 1200, 8, 15.0, 12.9), ("d", "strips", "none", 2160, 8, 47.5, 40.1),
         ("e", "bands", "inner", 1200, 8, 7.1, 6.9), ("f", "strips", "inner", 1200, 8, 14.2, 10.0), ("g", "bands", "inner", 2160, 8, 21.5, 20.6), ("h", "strips", "inner", 2160, 8, 45.1, 35.9)]
_TIME_COLS = "run_id string, strategy string, inner string, ni long, p long, seconds double, predicted double"
_TIMES_SQL = "SELECT * FROM (VALUES " + ", ".join(f"('{a}', '{b}', '{c}', {n}::bigint, {p}::bigint, {s}::double, {x}::double)" for a, b, c, n, p, s, x in TIMES) + ") t(run_id, strategy, inner_, ni, p, seconds, predicted)"


def fixture(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(TIMES, _TIME_COLS).withColumnRenamed("inner", "inner_")


def speedup(found: DataFrame) -> DataFrame:
    """Time of strips over time of bands at equal size, workers and inner mode."""
    s, b = (found.where(F.col("strategy") == k).select("ni", "p", "inner_", F.col("seconds").alias(k)) for k in ("strips", "bands"))
    return s.join(b, ["ni", "p", "inner_"]).withColumn("speedup", F.col("strips") / F.col("bands"))


def percent_error(found: DataFrame) -> DataFrame:
    """100 (predicted - measured) / measured: negative where the model promises too little time."""
    return found.withColumn("error", 100 * (F.col("predicted") - F.col("seconds")) / F.col("seconds"))


def queries() -> tuple[dict, dict]:
    q: dict = {}
    o: dict = {}
    few, many = _work_sql(SIZES, FEW), _work_sql(SIZES, ALL)
    m = PUBLISHED

    def simple(name: str, build, work_sql: str, exprs: dict[str, str]) -> None:
        q[name] = lambda s, d: build(s).select("ni", "nj", "nk", "p", *[F.expr(e).alias(k) for k, e in exprs.items()])
        o[name] = f"SELECT ni, nj, nk, p, {', '.join(f'{e} AS {k}' for k, e in exprs.items())} FROM ({work_sql}) w"

    h4 = lambda s: O.workloads(s, SIZES, ALL)
    simple("time_strips_h4", h4, many, {"seconds": cost.strips(m)})
    simple("parts_of_strips", h4, many, {"tile": cost.strip_tile(m), "latency": cost.strips_latency(m), "message_nj": cost.message("nj", m)})
    fixed = {"sk": "1", "si": "3"}
    at = lambda s: h4(s).withColumns({k: F.expr(v).cast("long") for k, v in fixed.items()})
    at_sql = f"SELECT *, 1::bigint AS sk, 3::bigint AS si FROM ({many}) w"
    simple("time_bands_h4", at, at_sql, {"seconds": cost.bands(m)})
    simple("parts_of_bands", at, at_sql, {"tile": cost.band_tile(m), "tiles": cost.band_tiles(), "latency": cost.bands_latency(m)})
    simple("idle_free_feasible", at, at_sql, {"feasible": cost.idle_free(), "feasible_multipass": cost.idle_free(False)})
    simple("time_rows_h10", at, at_sql, {"rows_seconds": cost.step_rows(m), "strips_seconds": cost.strips(m), "rows_win": f"{cost.step_rows(m)} < {cost.strips(m)}"})
    simple("compute_comm_ratio", at, at_sql, {"strips": f"{m.alpha!r} * nj * (cast(ni as double) / p) / (4 * {cost.message('nj', m)})", "bands": f"{m.alpha!r} * sk * si * nj / (2 * {cost.message('nj * si', m)})"})
    named = ["g1", "g2", "g3", "g4", "g5", "g7", "g14"]
    found_sql = " UNION ".join(f"SELECT max(i) + 1 AS a, max(j) + 1 AS b FROM ({G.GRIDS[n].sparse_sql()}) {n}" for n in named)
    found_sql = f"SELECT ni, nj, p AS nk, p FROM (SELECT a AS ni, b AS nj FROM ({found_sql}) x UNION SELECT b, a FROM ({found_sql}) y) z, (SELECT unnest({FEW})::bigint AS p) w WHERE ni > 0 AND nj > 0"

    def found(s: SparkSession, d: str) -> DataFrame:
        """Workloads of the sizes of the given tables' grids."""
        out = G.grid_extent(s, d, named[0])
        for n in named[1:]:
            out = out.unionByName(G.grid_extent(s, d, n))
        return O.grid_workloads(out, FEW)

    q["best_bands_enumerated"] = lambda s, d: O.enumerate_bands(found(s, d))
    q["best_bands_stationary"] = lambda s, d: O.stationary_bands(found(s, d))
    o["best_bands_enumerated"] = o["best_bands_stationary"] = _best_sql(found_sql)
    q["best_bands_geometric"] = lambda s, d: O.geometric_bands(found(s, d)).select("ni", "nj", "nk", "p", "sk", "si")
    o["best_bands_geometric"] = f"SELECT ni, nj, nk, p, sk, si FROM ({_best_sql(found_sql)}) b"
    q["branch_and_bound_nodes"] = lambda s, d: O.geometric_bands(O.workloads(s, SIZES, FEW)).select("ni", "p", "nodes")

    def h1(s: SparkSession, d: str) -> DataFrame:
        best = O.enumerate_bands(O.workloads(s, SIZES, FEW))
        return best.select("ni", "p", F.expr(cost.strips(m)).alias("strips"), F.col("seconds").alias("bands"), (F.expr(cost.strips(m)) / F.col("seconds")).alias("speedup"))

    h1_sql = f"SELECT ni, p, {cost.strips(m)} AS strips, seconds AS bands, {cost.strips(m)} / seconds AS speedup FROM ({_best_sql(few)}) b"
    q["speedup_h1"], o["speedup_h1"] = h1, h1_sql
    tidy = "floor({} * 1e9 + 0.5) / 1e9"
    q["speedup_summary"] = lambda s, d: h1(s, d).groupBy("p").agg(F.expr(tidy.format("avg(speedup)")).alias("mean_speedup"), F.max("speedup").alias("max_speedup"))
    o["speedup_summary"] = f"SELECT p, {tidy.format('avg(speedup)')} AS mean_speedup, max(speedup) AS max_speedup FROM ({h1_sql}) h GROUP BY p"
    q["speedup_grows_with_size"] = lambda s, d: h1(s, d).withColumn("prev", F.lag("speedup").over(Window.partitionBy("p").orderBy("ni"))).where("prev is not null").groupBy("p").agg(F.sum(F.expr("cast(speedup > prev as bigint)")).alias("grew"), F.count(F.lit(1)).alias("steps"))
    o["speedup_grows_with_size"] = f"SELECT p, sum((speedup > prev)::bigint)::bigint AS grew, count(*) AS steps FROM (SELECT p, speedup, lag(speedup) OVER (PARTITION BY p ORDER BY ni) AS prev FROM ({h1_sql}) h) x WHERE prev IS NOT NULL GROUP BY p"

    factors = [1, 2, 4, 8, 16, 32]
    region = _work_sql([1200, 5040], [8, 24], factors)
    region_sql = f"SELECT ni, nk, p, CASE WHEN {cost.strips(m)} <= seconds THEN 'strips' ELSE 'bands' END AS winner, {cost.strips(m)} / seconds AS ratio FROM ({_best_sql(region)}) b"
    regions = lambda s, d: O.enumerate_bands(O.workloads(s, [1200, 5040], [8, 24], factors)).select("ni", "nk", "p", F.expr(f"case when {cost.strips(m)} <= seconds then 'strips' else 'bands' end").alias("winner"), F.expr(f"{cost.strips(m)} / seconds").alias("ratio"))
    q["region_map_h9"], o["region_map_h9"] = regions, region_sql
    change = lambda: Window.partitionBy("ni", "p").orderBy("nk")
    q["region_breakpoints"] = lambda s, d: regions(s, d).withColumn("before", F.lag("winner").over(change())).where("before <> winner").groupBy("ni", "p").agg(F.min("nk").alias("first_nk"))
    o["region_breakpoints"] = f"SELECT ni, p, min(nk) AS first_nk FROM (SELECT *, lag(winner) OVER (PARTITION BY ni, p ORDER BY nk) AS was FROM ({region_sql}) r) x WHERE was <> winner GROUP BY ni, p"

    given_sql = " UNION ".join(f"SELECT max(i) + 1 AS ni, max(j) + 1 AS nj, 8::bigint AS nk, 4::bigint AS p FROM ({G.GRIDS[n].sparse_sql()}) {n}" for n in named)

    def given(s: SparkSession, d: str) -> DataFrame:
        """Sizes of the grids of the given tables, read off them."""
        out = None
        for n in named:
            one = G.grid_cells(s, d, n, dense=False).agg((F.max("i") + 1).alias("ni"), (F.max("j") + 1).alias("nj")).select("ni", "nj", F.lit(8).cast("long").alias("nk"), F.lit(4).cast("long").alias("p"))
            out = one if out is None else out.unionByName(one)
        return out.distinct()

    q["strategy_choice_given_tables"] = lambda s, d: O.choose_strategy(given(s, d), m, derived=False).select("ni", "nj", "nk", "p", "strategy", "seconds")
    o["strategy_choice_given_tables"] = f"SELECT ni, nj, nk, p, CASE WHEN {cost.strips(m)} < seconds THEN 'strips' ELSE 'bands' END AS strategy, least({cost.strips(m)}, seconds) AS seconds FROM ({_best_sql(given_sql)}) b"
    # the same models, typed apart for the comparison: terms multiplied out, to twelve digits
    digits = "floor({} * 1e12 + 0.5) / 1e12"
    q["time_models_own_h4"] = lambda s, d: at(s).select("ni", "nj", "nk", "p", *[F.expr(digits.format(f)).alias(k) for k, f in (("strips", cost.strips(m)), ("bands", cost.bands(m)), ("rows", cost.step_rows(m)), ("strips_latency", cost.strips_latency(m)), ("bands_latency", cost.bands_latency(m)))])
    own = {
        "strips": "nk * t1 + (p - 1) * t1", "strips_latency": "p * t1 - t1", "bands": "nk / 1.0 / p * (ni + 1) / 3 * t2 + 4 * (p - 1) / 3.0 * t2", "bands_latency": "4 * (p - 1) / 3.0 * t2",
        "rows": "nk * ni / (3.0 * p) * t3 + (2 * p - 2) * t3",
    }
    o["time_models_own_h4"] = (f"SELECT ni, nj, nk, p, {', '.join(f'{digits.format(f"({f})")} AS {k}' for k, f in own.items())} FROM (SELECT *, 5.5e-8::double * ni * nj / p + 2.12e-8::double * nj + 1.64e-5::double AS t1, "
                               f"3 * 5.5e-8::double * nj + 6 * 5.3e-9::double * nj + 8.2e-6::double AS t2, 3 * 5.5e-8::double * nj + 8 * 5.3e-9::double * nj + 8.2e-6::double AS t3 FROM ({many}) w) x")
    plane_sql = f"SELECT ni, nj, nk, p, sj, seconds FROM (SELECT *, row_number() OVER (PARTITION BY ni, p ORDER BY seconds, sj) AS r FROM (SELECT *, {cost.plane(m)} AS seconds FROM (SELECT w.*, unnest(range(1, nj + 1)) AS sj FROM ({few}) w) c WHERE {cost.plane_idle_free()}) t) u WHERE r = 1"
    q["best_plane_derived"], o["best_plane_derived"] = (lambda s, d: O.best_plane(O.workloads(s, SIZES, FEW)).select("ni", "nj", "nk", "p", "sj", "seconds")), plane_sql
    rows_sql = f"SELECT ni, nj, nk, p, min(({m.alpha!r} * nj * si + 2 * ({m.tau!r} * (nj * (si + 1)) + {m.beta!r})) * (nk::double / p * (ni::double / si) + 2 * (p - 1))) AS seconds FROM (SELECT w.*, unnest(range(1, greatest(ni // (2 * p), 1) + 1)) AS si FROM ({few}) w) c WHERE 2 * p * si <= ni GROUP BY ALL"
    powers = "SELECT unnest([1, 2, 4, 8, 16, 32, 64, 128, 256, 512, 1024, 2048, 4096])::bigint"
    block_sql = f"""SELECT ni, nj, nk, p, min((nk::double / (sk * pk) * ((ni + sk)::double / (si * pi)) * ((nj + si + sk)::double / sj) + (pk - 1) * (1 + sk::double / si + 2 * sk::double / sj) + (pi - 1) * (1 + si::double / sj))
      * ({m.alpha!r} * sk * si * sj + 2 * ({m.tau!r} * (si * sj) + {m.beta!r}) + 2 * ({m.tau!r} * (sk * sj) + {m.beta!r}))) AS seconds
      FROM (SELECT w.*, pk, p // pk AS pi FROM ({few}) w, (SELECT unnest(range(1, 25)) AS pk) a WHERE p % pk = 0) x, (SELECT unnest(range(1, 25)) AS sk) b, ({powers} AS si) c, ({powers} AS sj) e
      WHERE nk % pk = 0 AND pi <= ni AND sk <= nk // pk AND (nk // pk) % sk = 0 AND si <= ni // pi AND sj <= nj GROUP BY ALL"""
    close = "floor(seconds * 1e12 + 0.5) / 1e12"
    q["best_rows_derived"] = lambda s, d: O.best_rows(O.workloads(s, SIZES, FEW)).select("ni", "nj", "nk", "p", F.expr(close).alias("seconds"))
    o["best_rows_derived"] = f"SELECT ni, nj, nk, p, {close} AS seconds FROM ({rows_sql}) x"
    near9 = "floor(seconds * 1e9 + 0.5) / 1e9"
    q["best_block_derived"] = lambda s, d: O.best_block(found(s, d)).select("ni", "nj", "nk", "p", F.expr(near9).alias("seconds"))
    o["best_block_derived"] = f"SELECT ni, nj, nk, p, {near9} AS seconds FROM ({block_sql.replace(few, found_sql).replace(powers, f'SELECT unnest({[2**x for x in range(40)]})::bigint')}) x"
    q["rows_share_of_wins_h10"] = lambda s, d: O.best_rows(O.workloads(s, SIZES, ALL)).agg(F.count_if(F.expr(f"seconds < {cost.strips(m)}")).alias("wins"), F.count(F.lit(1)).alias("all"))
    o["rows_share_of_wins_h10"] = f"SELECT count(*) FILTER (seconds < strips) AS wins, count(*) AS \"all\" FROM (SELECT x.seconds, {cost.strips(m)} AS strips FROM ({rows_sql.replace(few, many)}) x) y"
    q["strategy_ranking_h12"] = lambda s, d: O.rank_strategies(O.workloads(s, SIZES, FEW)).where("strategy <> 'serial'").select("ni", "p", "strategy", F.expr("rank() over (partition by ni, p order by seconds)").cast("long").alias("place"))
    o["strategy_ranking_h12"] = f"SELECT ni, p, strategy, rank() OVER (PARTITION BY ni, p ORDER BY seconds) AS place FROM (SELECT ni, p, 'strips' AS strategy, {cost.strips(m)} AS seconds FROM ({few}) w UNION ALL SELECT ni, p, 'bands', seconds FROM ({_best_sql(few)}) b UNION ALL SELECT ni, p, 'plane', seconds FROM ({plane_sql}) c UNION ALL SELECT ni, p, 'rows', seconds FROM ({rows_sql}) e UNION ALL SELECT ni, p, 'block', seconds FROM ({block_sql}) f) x"

    near = lambda s, d: O.candidates(O.workloads(s, [1200], [8], 8)).withColumn("seconds", F.expr(cost.bands(m))).select("sk", "si", "seconds", (F.col("seconds") / F.min("seconds").over(Window.partitionBy("ni"))).alias("over_best"))
    cand = f"SELECT w.*, sk, unnest(range(1, ni // p + 1)) AS si FROM (SELECT w.*, unnest(range(1, nk // p + 1)) AS sk FROM ({_work_sql([1200], [8], [8])}) w) w WHERE nk % (sk * p) = 0"
    q["near_optimum_h5"] = near
    o["near_optimum_h5"] = f"SELECT sk, si, seconds, seconds / min(seconds) OVER () AS over_best FROM (SELECT *, {cost.bands(m)} AS seconds FROM ({cand}) c WHERE {cost.idle_free()}) t"
    scales = [0.1, 1.0, 10.0, 100.0]
    profiles = [Profile(f"beta x {x}", m.alpha, m.beta * x, m.tau) for x in scales]

    def sensitivity(s: SparkSession, d: str) -> DataFrame:
        out = None
        for x, pr in zip(scales, profiles, strict=True):
            one = O.enumerate_bands(O.workloads(s, [1200, 5040], [8]), pr).select(F.lit(x).alias("beta_scale"), "ni", "sk", "si", F.expr(f"{cost.strips(pr)} / seconds").alias("ratio"))
            out = one if out is None else out.unionByName(one)
        return out

    q["sensitivity_beta"] = sensitivity
    o["sensitivity_beta"] = " UNION ALL ".join(f"SELECT {x}::double AS beta_scale, ni, sk, si, {cost.strips(pr)} / seconds AS ratio FROM ({_best_sql(_work_sql([1200, 5040], [8]), pr)}) b" for x, pr in zip(scales, profiles, strict=True))

    terms = [("tiles", 1, 1.0), ("tiles", 2, 1.0), ("tiles", 3, 1.0), ("tiles", 4, 1.0), ("tile", 1, m.alpha), ("tile", 2, m.tau), ("tile", 3, m.beta)]
    q["posynomial_check"] = lambda s, d: s.createDataFrame(terms, "factor string, n int, coefficient double").groupBy("factor").agg(F.expr("bool_and(coefficient > 0)").alias("posynomial"))
    o["posynomial_check"] = "SELECT factor, bool_and(c > 0) AS posynomial FROM (VALUES " + ", ".join(f"('{f}', {c!r}::double)" for f, _, c in terms) + ") t(factor, c) GROUP BY factor"
    # midpoint convexity in logarithms, on powers of two
    grid = "(SELECT {u}(range(0, 6)) AS {n})"
    mid = cost.bands(m)
    at_log = lambda sk, si: mid.replace("cast(sk as double)", f"({sk})").replace("sk", f"({sk})").replace("si", f"({si})")

    def convex_sql(unnest: str) -> str:
        t = lambda a, b: at_log(f"pow(2.0, {a})", f"pow(2.0, {b})")
        rng = "range(0, 6)" if unnest == "unnest" else "sequence(0, 5)"
        axes = ", ".join(f"(SELECT {unnest}({rng}) AS {n}) q{n}" for n in ("a", "b", "c", "e"))
        big = "greatest({0}, {1})"
        return (f"SELECT bool_and({t('(a + c) / 2.0', '(b + e) / 2.0')} <= ({t('a', 'b')} + {t('c', 'e')}) / 2 * (1 + 1e-12)) AS log_convex, cast(count(*) AS bigint) AS points "
                f"FROM (SELECT cast(1200 AS bigint) AS ni, cast(1200 AS bigint) AS nj, cast(64 AS bigint) AS nk, cast(8 AS bigint) AS p) w, {axes}")

    q["log_convexity_check"] = lambda s, d: s.sql(convex_sql("explode"))
    o["log_convexity_check"] = convex_sql("unnest")

    q["percent_error_fixture"] = lambda s, d: percent_error(fixture(s)).select("run_id", "error")
    o["percent_error_fixture"] = f"SELECT run_id, 100 * (predicted - seconds) / seconds AS error FROM ({_TIMES_SQL}) x"
    q["within_20_percent"] = lambda s, d: percent_error(fixture(s)).groupBy("strategy").agg(F.avg(F.when(F.abs("error") <= 20, 1.0).otherwise(0.0)).alias("within_20"), F.expr("bool_and(error < 0)").alias("always_low"))
    o["within_20_percent"] = f"SELECT strategy, avg(CASE WHEN abs(e) <= 20 THEN 1.0::double ELSE 0.0::double END) AS within_20, bool_and(e < 0) AS always_low FROM (SELECT strategy, 100 * (predicted - seconds) / seconds AS e FROM ({_TIMES_SQL}) x) y GROUP BY strategy"
    q["speedup_fixture"] = lambda s, d: speedup(fixture(s)).select("ni", "p", "inner_", "speedup")
    o["speedup_fixture"] = f"SELECT a.ni, a.p, a.inner_, a.seconds / b.seconds AS speedup FROM ({_TIMES_SQL}) a JOIN ({_TIMES_SQL}) b ON a.ni = b.ni AND a.p = b.p AND a.inner_ = b.inner_ AND a.strategy = 'strips' AND b.strategy = 'bands'"
    gain = lambda s, d: fixture(s).groupBy("strategy", "ni").pivot("inner_", ["none", "inner"]).agg(F.max("seconds")).select("strategy", "ni", ((F.col("none") - F.col("inner")) / F.col("none")).alias("gain"))
    q["inner_gain_fixture"] = gain
    o["inner_gain_fixture"] = f"SELECT strategy, ni, (none - inn) / none AS gain FROM (SELECT strategy, ni, max(seconds) FILTER (inner_ = 'none') AS none, max(seconds) FILTER (inner_ = 'inner') AS inn FROM ({_TIMES_SQL}) x GROUP BY strategy, ni) y"
    pings = [(1024.0 * k, 0.001 + 1024 * k * 2e-8 + (k % 3) * 1e-6) for k in range(1, 21)]
    q["beta_tau_fit"] = lambda s, d: s.createDataFrame(pings, "x double, t double").agg(F.expr("floor(regr_slope(t, x) * 1e12 + 0.5) / 1e12").alias("tau"), F.expr("floor(regr_intercept(t, x) * 1e9 + 0.5) / 1e9").alias("beta"))
    o["beta_tau_fit"] = "SELECT floor(regr_slope(t, x) * 1e12 + 0.5) / 1e12 AS tau, floor(regr_intercept(t, x) * 1e9 + 0.5) / 1e9 AS beta FROM (VALUES " + ", ".join(f"({x}::double, {t!r}::double)" for x, t in pings) + ") v(x, t)"

    def registered(s: SparkSession, d: str) -> DataFrame:
        cost.register(s)
        h4(s).createOrReplaceTempView("wavegrid_work")
        return s.sql("SELECT ni, p, strips_seconds(ni, nj, nk, p) AS strips, bands_seconds(ni, nj, nk, p, 1L, 3L) AS bands FROM wavegrid_work")

    q["registered_functions"] = registered
    o["registered_functions"] = f"SELECT ni, p, {cost.strips(m)} AS strips, {cost.bands(m)} AS bands FROM ({at_sql}) w"
    return q, o
