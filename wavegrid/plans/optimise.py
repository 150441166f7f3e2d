"""Tile sizes and strategies from the cost models.

`enumerate_bands` looks at every integer pair; `stationary_bands` uses that for a fixed sk the cost is (A / si + C)(B si + D), whose least
point is a square root; `geometric_bands` solves the posynomial program after a log substitution and finds the integers by branch and bound.
All three take a table of workloads (ni, nj, nk, p) and work on all rows at once.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from wavegrid.functions import cost
from wavegrid.functions.cost import PUBLISHED, Profile

KEYS = ("ni", "nj", "nk", "p")


def workloads(spark: SparkSession, sizes: list[int], workers: list[int], factor: int | list[int] = 1) -> DataFrame:
    """Square grids with nk = factor x p steps."""
    factors = factor if isinstance(factor, list) else [factor]
    out = spark.createDataFrame([(n, n, f * p, p) for n in sizes for p in workers for f in factors], "ni long, nj long, nk long, p long")
    return out.distinct()


def grid_workloads(extents: DataFrame, workers: list[int]) -> DataFrame:
    """Grids of the extents (ni, nj), as they are and turned, with nk = p steps; extents that are null or hold no cell are left out."""
    both = extents.unionByName(extents.select(F.col("nj").alias("ni"), F.col("ni").alias("nj"))).where("ni > 0 and nj > 0").distinct()
    return both.select("ni", "nj", F.explode(F.array(*[F.lit(p).cast("long") for p in workers])).alias("nk")).withColumn("p", F.col("nk"))


def candidates(work: DataFrame, divisible: bool = True, always: bool = True) -> DataFrame:
    """Feasible (sk, si) of each workload; the filter stands next to the generator, so that nothing else is built."""
    out = work.withColumn("sk", F.explode(F.sequence(F.lit(1).cast("long"), F.greatest(F.floor(F.col("nk") / F.col("p")), F.lit(1)))))
    if divisible:
        out = out.where("nk % (sk * p) = 0")
    return out.withColumn("si", F.explode(F.sequence(F.lit(1).cast("long"), F.greatest(F.floor(F.col("ni") / F.col("p")), F.lit(1))))).where(cost.idle_free(always))


def _best(found: DataFrame) -> DataFrame:
    w = Window.partitionBy(*KEYS).orderBy("seconds", "sk", "si")
    return found.withColumn("r_", F.row_number().over(w)).where("r_ = 1").drop("r_")


def enumerate_bands(work: DataFrame, m: Profile = PUBLISHED, divisible: bool = True, always: bool = True) -> DataFrame:
    return _best(candidates(work, divisible, always).withColumn("seconds", F.expr(cost.bands(m))))


def stationary_bands(work: DataFrame, m: Profile = PUBLISHED, divisible: bool = True) -> DataFrame:
    out = work.withColumn("sk", F.explode(F.sequence(F.lit(1).cast("long"), F.greatest(F.floor(F.col("nk") / F.col("p")), F.lit(1)))))
    if divisible:
        out = out.where("nk % (sk * p) = 0")
    a = "(cast(nk * ni as double) / (p * sk) + cast(nk as double) / p + (p - 1) * sk)"
    b, c, d = f"({m.alpha!r} * nj * sk + 2 * {m.tau!r} * nj)", "greatest(p - 1, 1e-9)", f"(2 * {m.beta!r})"
    top = "floor((ni - (p - 1) * sk) / cast(p as double))"
    out = out.where(f"{top} >= 1").withColumn("x", F.expr(f"least(greatest(sqrt({a} * {d} / ({b} * {c})), 1), {top})"))
    out = out.withColumn("si", F.explode(F.expr("array_distinct(array(cast(floor(x) as bigint), cast(ceil(x) as bigint)))"))).where(cost.idle_free()).drop("x")
    return _best(out.withColumn("seconds", F.expr(cost.bands(m))))


class BandProgram:
    """Eqn: tiles x tile cost as a posynomial in sk and si, under ((p - 1) sk + p si) / ni <= 1; convex in their logarithms."""

    def __init__(self, ni: float, nj: float, nk: float, p: float, m: Profile):
        tiles = [(nk * ni / p, -1, -1), (nk / p, 0, -1), (p - 1, 1, -1), (p - 1, 0, 0)]
        tile = [(m.alpha * nj, 1, 1), (2 * m.tau * nj, 0, 1), (2 * m.beta, 0, 0)]
        terms: dict[tuple[int, int], float] = {}
        for a, x, y in tiles:
            for b, u, v in tile:
                if a * b > 0:
                    terms[x + u, y + v] = terms.get((x + u, y + v), 0.0) + a * b
        self.e, self.c = np.array(list(terms), float), np.array(list(terms.values()))
        self.ni, self.p, self.top = ni, p, nk / p

    def value(self, y: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
        t = self.c * np.exp(self.e @ y)
        return float(t.sum()), self.e.T @ t, (self.e * t[:, None]).T @ self.e

    def solve(self, lo: np.ndarray, hi: np.ndarray) -> tuple[float, np.ndarray] | None:
        """Least value over lo <= (sk, si) <= hi by a log barrier and damped Newton steps; None if infeasible."""
        w = np.array([self.p - 1, self.p]) / self.ni
        if (w @ lo) > 1 + 1e-12:
            return None
        room = np.minimum(hi, lo + (1 - w @ lo) / np.maximum(w, 1e-300) / 2)
        if (room - lo).max() < 1e-9:
            return self.value(np.log(np.maximum(lo, 1e-12)))[0], lo
        free = room - lo > 1e-9
        y = np.log(np.where(free, lo + (room - lo) / 3, lo))
        base, t = self.value(y)[0], 1.0
        while t < 1e11:
            for _ in range(40):
                f, g, h = self.value(y)
                s = np.exp(y)
                slack = 1 - w @ s
                grad, hess = t * g / base + w * s / slack, t * h / base + np.diag(w * s) / slack + np.outer(w * s, w * s) / slack**2
                for bound, sign in ((np.log(lo), 1), (np.log(np.maximum(hi, lo * (1 + 1e-12))), -1)):
                    gap = np.where(free, sign * (y - bound), 1.0)
                    grad, hess = grad - sign / gap * free, hess + np.diag(free / gap**2)
                step = np.zeros(2)
                step[free] = -np.linalg.solve(hess[np.ix_(free, free)], grad[free])
                size = 1.0
                while size > 1e-12:
                    z = y + size * step
                    inside = w @ np.exp(z) < 1 and all((z > np.log(lo))[free]) and all((z < np.log(hi))[free])
                    if inside:
                        break
                    size /= 2
                y = y + size * step * (0.99 if size == 1.0 else 1.0)
                if -(grad @ step) < 1e-10:
                    break
            t *= 12
        return self.value(y)[0], np.exp(y)


def branch_and_bound(ni: int, nj: int, nk: int, p: int, m: Profile = PUBLISHED) -> tuple[int, int, float, int]:
    """(sk, si, seconds, relaxations solved) over all integers, sk up to nk / p."""
    prog = BandProgram(ni, nj, nk, p, m)
    exact = lambda s: prog.value(np.log(np.array(s, float)))[0]
    fits = lambda s: (p - 1) * s[0] + p * s[1] <= ni
    best, best_at, nodes, order = math.inf, (1, 1), 0, 0
    queue: list = [(-math.inf, 0, np.array([1.0, 1.0]), np.array([max(1.0, nk // p), max(1.0, ni // p)]))]
    while queue:
        bound, _, lo, hi = heapq.heappop(queue)
        if bound >= best * (1 - 1e-9):
            continue
        if (lo == hi).all():
            if fits(lo) and exact(lo) < best:
                best, best_at = exact(lo), (int(lo[0]), int(lo[1]))
            continue
        got = prog.solve(lo, hi)
        nodes += 1
        if got is None or got[0] >= best * (1 - 1e-9):
            continue
        value, at = got
        near = np.clip(np.round(at), lo, hi)
        for s in {(int(a), int(b)) for a in (math.floor(at[0]), math.ceil(at[0])) for b in (math.floor(at[1]), math.ceil(at[1]))} | {tuple(map(int, near))}:
            if (np.array(s) >= lo).all() and (np.array(s) <= hi).all() and fits(s) and exact(s) < best:
                best, best_at = exact(s), s
        frac = np.where(hi > lo, np.abs(at - np.round(at)) + 1e-6 * (hi - lo), -1)
        d = int(frac.argmax())
        cut = min(max(math.floor(at[d]), lo[d]), hi[d] - 1)
        for a, b in ((lo[d], cut), (cut + 1, hi[d])):
            x, y = lo.copy(), hi.copy()
            x[d], y[d] = a, b
            order += 1
            heapq.heappush(queue, (value, order, x, y))
    return *best_at, best, nodes


def geometric_bands(work: DataFrame, m: Profile = PUBLISHED) -> DataFrame:
    """Solved in tasks, a workload a row: sk, si, seconds, relaxed_seconds, nodes; none where no integers keep all workers busy."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            rows = []
            for ni, nj, nk, p in f[list(KEYS)].itertuples(index=False):
                got = BandProgram(ni, nj, nk, p, m).solve(np.ones(2), np.array([max(1.0, nk // p), max(1.0, ni // p)]))
                sk, si, seconds, nodes = branch_and_bound(ni, nj, nk, p, m)
                if seconds < math.inf:
                    rows.append((ni, nj, nk, p, sk, si, seconds, got[0] if got else None, nodes))
            yield pd.DataFrame(rows, columns=[*KEYS, "sk", "si", "seconds", "relaxed_seconds", "nodes"])

    return work.select(*KEYS).mapInPandas(run, "ni long, nj long, nk long, p long, sk long, si long, seconds double, relaxed_seconds double, nodes long")


def best_plane(work: DataFrame, m: Profile = PUBLISHED) -> DataFrame:
    out = work.withColumn("sj", F.explode(F.sequence(F.lit(1).cast("long"), "nj"))).where(cost.plane_idle_free()).withColumn("seconds", F.expr(cost.plane(m)))
    return _least(out, "sj")


def _least(out: DataFrame, *order: str) -> DataFrame:
    w = Window.partitionBy(*KEYS).orderBy("seconds", *order)
    return out.withColumn("r_", F.row_number().over(w)).where("r_ = 1").drop("r_")


def best_rows(work: DataFrame, m: Profile = PUBLISHED) -> DataFrame:
    """Step rows with their own best strip height; none where no height keeps all workers busy."""
    out = work.withColumn("si", F.explode(F.expr("sequence(1L, greatest(ni div (2 * p), 1L))"))).where(cost.rows_idle_free())
    return _least(out.withColumn("seconds", F.expr(cost.step_rows(m))), "si")


def best_block(work: DataFrame, m: Profile = PUBLISHED) -> DataFrame:
    """Block tiles: every array pk x pi = p, whole shares of the steps, i and j in powers of two."""
    out = work.withColumn("pk", F.explode(F.expr("filter(sequence(1L, p), x -> p % x = 0)"))).withColumn("pi", F.expr("p div pk"))
    out = out.where("nk % pk = 0 and pi <= ni").withColumn("sk", F.explode(F.expr("filter(sequence(1L, nk div pk), x -> (nk div pk) % x = 0)")))
    for name, top in (("si", "ni div pi"), ("sj", "nj")):
        out = out.withColumn(name, F.explode(F.expr(f"transform(sequence(0, length(bin({top})) - 1), x -> shiftleft(1L, x))")))
    return _least(out.withColumn("seconds", F.expr(cost.block(m))), "pk", "sk", "si", "sj")


def rank_strategies(work: DataFrame, m: Profile = PUBLISHED, derived: bool = True) -> DataFrame:
    """A row for each workload and strategy with its best tile sizes; `derived` adds the models that are not published."""
    null = lambda name: F.lit(None).cast("long").alias(name)
    parts = [
        work.select(*KEYS, F.lit("strips").alias("strategy"), null("sk"), null("si"), null("sj"), F.expr(cost.strips(m)).alias("seconds")),
        enumerate_bands(work, m).select(*KEYS, F.lit("bands").alias("strategy"), "sk", "si", null("sj"), "seconds"),
    ]
    if derived:
        parts += [
            work.select(*KEYS, F.lit("serial").alias("strategy"), null("sk"), null("si"), null("sj"), F.expr(cost.serial(m)).alias("seconds")),
            best_plane(work, m).select(*KEYS, F.lit("plane").alias("strategy"), null("sk"), null("si"), "sj", "seconds"),
            best_rows(work, m).select(*KEYS, F.lit("rows").alias("strategy"), null("sk"), "si", null("sj"), "seconds"),
            best_block(work, m).select(*KEYS, F.lit("block").alias("strategy"), "sk", "si", "sj", "seconds"),
        ]
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


def choose_strategy(work: DataFrame, m: Profile = PUBLISHED, derived: bool = True) -> DataFrame:
    w = Window.partitionBy(*KEYS).orderBy("seconds", "strategy")
    return rank_strategies(work, m, derived).withColumn("r_", F.row_number().over(w)).where("r_ = 1").drop("r_")
