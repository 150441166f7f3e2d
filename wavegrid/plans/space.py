"""Dependences, skews, legality and the space of tilings, as small tables."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wavegrid.functions.stencil import NINE_INPLACE, StencilSpec

SPACE_COLS = ("branch", "tiled", "skew", "workers", "inner_tile", "idle_free", "load_balanced", "orthogonal", "status")


def legal(deps: list[tuple[int, int, int]], tiled: str, skew: tuple[int, int, int]) -> bool:
    """As `legal_sql`, for a list of vectors (k, i, j)."""
    a, b, c = skew
    for dk, di, dj in deps:
        v = {"k": dk, "i": di + a * dk, "j": dj + b * di + c * dk}
        outer = [d for d in "kij"[: min(map("kij".index, tiled))]] if tiled else []
        if not any(v[d] > 0 for d in outer) and any(v[d] < 0 for d in tiled):
            return False
    return True


def least_skew(spec: StencilSpec, tiled: str, bound: int = 4) -> tuple[int, int, int] | None:
    """Least legal (i by k, j by i, j by k)."""
    all_ = sorted(itertools.product(range(bound + 1), repeat=3), key=lambda x: (sum(x), x))
    return next((x for x in all_ if legal(spec.dependences(), tiled, x)), None)


def skew_name(skew: tuple[int, int, int]) -> str:
    a, b, c = skew
    times = lambda n, x: x if n == 1 else f"{n}{x}"
    j = " + ".join(times(n, x) for n, x in ((b, "i"), (c, "k")) if n)
    return ", ".join(x for x in (f"i by {times(a, 'k')}" if a else "", f"j by {j}" if j else "") if x) or "none"


def _arrays(tiled: str) -> list[tuple[str, bool, bool]]:
    """(workers, idle-free with enough tiles, orthogonal) of the ways to lay tiles out to workers."""
    if tiled == "i":
        return [("line along i", True, True), ("line along k, several passes", True, True)]
    if tiled == "ij":
        return [("line along i", True, True), ("plane ij, parallelogram", True, True), ("plane ik, rectangle", True, True)]
    if tiled == "ki":
        return [("line along k", True, True)]  # along i' the workers of a skewed grid have unequal shares
    return [("plane ik", True, True), ("two oblique lines", True, False)]


def space_rows(spec: StencilSpec) -> list[tuple]:
    """The space of tilings: which dimensions are tiled, the least skew that makes it legal, the workers' array, inner tiles, and what the restrictions say."""
    out = []
    for tiled in ("", "j", "i", "ij", "ki", "kij"):
        skew = least_skew(spec, tiled)
        if tiled in ("", "j"):
            why = "rejected: one task" if not tiled else "in space as part of ij" if skew != (0, 0, 0) else "rejected: too little work per message"
            out.append(("trivial" if not tiled else "j", tiled, skew_name(skew) if skew else "none", "none", "none", bool(tiled), bool(tiled), True, why))
            continue
        inner = least_skew(spec, "ij") if "j" not in tiled else None
        tiles = ("2D or 3D" if "k" in tiled and "j" in tiled else "2D") + (f", {skew_name(inner)}" if inner else ", no extra skew")
        for n, (workers, idle, orthogonal) in enumerate(_arrays(tiled)):
            status = "excluded: messages are not local" if not orthogonal else "dominated" if tiled == "i" and n else "studied" if tiled in ("i", "ki") else "in space"
            out.append((tiled, tiled, skew_name(skew), workers, tiles, idle, True, orthogonal, status))
    return out


def dependences(spark: SparkSession, spec: StencilSpec) -> DataFrame:
    return spark.createDataFrame(spec.dependences(), "dk long, di long, dj long")


def apply_skew(deps: DataFrame, a: int, b: int, c: int) -> DataFrame:
    """i' = i + a k, j' = j + b i + c k."""
    return deps.select("dk", (F.col("di") + a * F.col("dk")).alias("di"), (F.col("dj") + b * F.col("di") + c * F.col("dk")).alias("dj"))


def legal_sql(tiled: str) -> str:
    """A dependence may not point back: either an untiled outer loop carries it, or no tiled component of it is negative."""
    outer = []
    for dim in "kij":
        if dim in tiled:
            break
        outer.append(f"d{dim} > 0")
    fine = " and ".join(f"d{dim} >= 0" for dim in "kij" if dim in tiled)
    return " or ".join([*outer, f"({fine})"]) if tiled else "true"


def is_legal(deps: DataFrame, tiled: str) -> DataFrame:
    return deps.agg(F.expr(f"bool_and({legal_sql(tiled)})").alias("legal"))


def skewed_candidates(deps: DataFrame, bound: int = 4) -> DataFrame:
    spark = deps.sparkSession
    axis = lambda n: spark.range(bound + 1).withColumnRenamed("id", n)
    grid = axis("a").crossJoin(axis("b")).crossJoin(axis("c")).crossJoin(F.broadcast(deps))
    return grid.select("a", "b", "c", "dk", F.expr("di + a * dk").alias("di"), F.expr("dj + b * di + c * dk").alias("dj"))


def minimal_skew(deps: DataFrame, tiled: str, bound: int = 4) -> DataFrame:
    """Least legal (a, b, c): by sum, then in order."""
    ok = skewed_candidates(deps, bound).groupBy("a", "b", "c").agg(F.expr(f"bool_and({legal_sql(tiled)})").alias("legal")).where("legal")
    return ok.orderBy(F.expr("a + b + c"), "a", "b", "c").limit(1).select(F.lit(tiled).alias("tiled"), "a", "b", "c")


def tiling_space(spark: SparkSession, spec: StencilSpec = NINE_INPLACE) -> DataFrame:
    return spark.createDataFrame(space_rows(spec), "branch string, tiled string, skew string, workers string, inner_tile string, idle_free boolean, load_balanced boolean, orthogonal boolean, status string")


def skewed_points(spark: SparkSession, ni: int, nj: int, nk: int, a: int, b: int, c: int) -> DataFrame:
    ids = spark.range(ni * nj * nk)
    p = ids.select(F.expr(f"id div {ni * nj}").alias("k"), F.expr(f"(id div {nj}) % {ni}").alias("i"), F.expr(f"id % {nj}").alias("j"))
    return p.select("k", "i", "j", F.expr(f"i + {a} * k").alias("si"), F.expr(f"j + {b} * i + {c} * k").alias("sj"))


def partial_tiles(spark: SparkSession, ni: int, nj: int, nk: int, skew: tuple[int, int, int], tile: tuple[int, int, int]) -> DataFrame:
    """Full and partial tiles after a skew."""
    sk, si, sj = tile
    t = skewed_points(spark, ni, nj, nk, *skew).groupBy(F.expr(f"k div {sk}"), F.expr(f"si div {si}"), F.expr(f"sj div {sj}")).count()
    return t.agg(F.sum(F.expr(f"cast(count = {sk * si * sj} as bigint)")).alias("full_tiles"), F.sum(F.expr(f"cast(count < {sk * si * sj} as bigint)")).alias("partial_tiles"))
