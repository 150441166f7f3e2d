"""Tile graphs, waves, allocations and the simulation of a schedule."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def strip_tiles(spark: SparkSession, n: int, steps: int) -> DataFrame:
    """Tiles (v, k) of n strips and their wave v + 2k."""
    return spark.range(n * steps).select(F.expr(f"id % {n}").alias("v"), F.expr(f"id div {n}").alias("k")).withColumn("wave", F.expr("v + 2 * k"))


def strip_tiles_of(cells: DataFrame, height: int, steps: int) -> DataFrame:
    """Tiles (v, k) of strips of `height` rows of a grid (i, j, v), their wave, their cells and the sum of these."""
    strips = cells.groupBy(F.expr(f"i div {height}").alias("strip")).agg(F.count(F.lit(1)).alias("cells"), F.sum("v").cast("long").alias("given"))
    tiles = strips.select(F.col("strip").alias("v"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(steps - 1).cast("long"))).alias("k"), "cells", "given")
    return tiles.select("v", "k", F.expr("v + 2 * k").alias("wave"), "cells", "given")


def strip_edges(tiles: DataFrame, nj: int, si: int) -> DataFrame:
    """Edges with the values that cross them: to the right now, upwards, and to the left in the next step."""
    kinds = F.broadcast(tiles.sparkSession.createDataFrame([(1, 0, nj), (0, 1, nj * si), (-1, 1, nj)], "dv long, dk long, volume long"))
    src = tiles.select(F.col("v").alias("v0"), F.col("k").alias("k0"), F.col("wave").alias("w0"))
    step = src.crossJoin(kinds).select("v0", "k0", "w0", (F.col("v0") + F.col("dv")).alias("v"), (F.col("k0") + F.col("dk")).alias("k"), "volume")
    return step.join(tiles, ["v", "k"]).select("v0", "k0", "v", "k", "w0", F.col("wave").alias("w"), "volume")


def longest_path(tiles: DataFrame, edges: DataFrame, n: int, steps: int) -> int:
    """Nodes on the longest path, by brute force: each frontier is the heads of the last one's edges."""
    front, length = tiles.where("v = 0 and k = 0").select("v", "k"), 1
    hops = edges.select("v0", "k0", "v", "k").cache()
    while True:
        new = front.withColumnsRenamed({"v": "v0", "k": "k0"}).join(hops, ["v0", "k0"]).select("v", "k").distinct()
        new = tiles.sparkSession.createDataFrame(new.collect(), "v long, k long")  # a frontier is one wave: at most n tiles
        if new.isEmpty():
            hops.unpersist()
            return length
        front, length = new, length + 1


def band_tiles(spark: SparkSession, ni: int, nk: int, sk: int, si: int) -> DataFrame:
    """Aligned tiles (b, s) of bands and their wave b + s."""
    b = spark.range(nk // sk).withColumnRenamed("id", "b")
    s = F.explode(F.sequence(F.expr(f"b * {sk} div {si}"), F.expr(f"({ni} + (b + 1) * {sk} - 2) div {si}")))
    return b.select("b", s.alias("s")).withColumn("wave", F.expr("b + s"))


def band_tiles_of(cells: DataFrame, nk: int, sk: int, si: int) -> DataFrame:
    """As band_tiles, for the rows of a grid (i, j, v): also the cells that a tile updates, and the sum of their values."""
    rows = cells.groupBy("i").agg(F.count(F.lit(1)).alias("cells"), F.sum("v").alias("given"))
    each = rows.withColumn("k", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(nk - 1).cast("long"))))
    tiles = each.groupBy(F.expr(f"k div {sk}").alias("b"), F.expr(f"(i + k) div {si}").alias("s")).agg(F.sum("cells").alias("cells"), F.sum("given").cast("long").alias("given"))
    return tiles.select("b", "s", F.expr("b + s").alias("wave"), "cells", "given")


def band_edges(tiles: DataFrame, nj: int, si: int) -> DataFrame:
    """Edges of band tiles with the values that cross them: the upper face goes to the next band, the right edge stays with the worker."""
    kinds = F.broadcast(tiles.sparkSession.createDataFrame([(1, 0, si * nj, False), (0, 1, nj, True)], "db long, ds long, volume long, local boolean"))
    src = tiles.select(F.col("b").alias("b0"), F.col("s").alias("s0"), F.col("wave").alias("w0")).crossJoin(kinds)
    to = src.select("b0", "s0", "w0", (F.col("b0") + F.col("db")).alias("b"), (F.col("s0") + F.col("ds")).alias("s"), "volume", "local")
    return to.join(tiles, ["b", "s"]).select("b0", "s0", "b", "s", "w0", F.col("wave").alias("w"), "volume", "local")


#: Of plane tiles (i and j tiled, j skewed by i) and block tiles: skew (i by k, j by i, j by k) and wave weights.
BRANCHES = {"plane": ((0, 1, 0), (3, 1, 1)), "block": ((1, 1, 2), (1, 1, 1))}


def tile_nodes(spark: SparkSession, ni: int, nj: int, nk: int, tile: tuple[int, int, int], branch: str) -> DataFrame:
    """Tiles (tk, ti, tj) with their cells, whether they are full, and their wave."""
    ids = spark.range(ni * nj * nk)
    at = ids.select(F.expr(f"id div {ni * nj}").alias("k"), F.expr(f"(id div {nj}) % {ni}").alias("i"), F.expr(f"id % {nj}").alias("j"))
    return _nodes(at, tile, branch, F.count(F.lit(1)).alias("cells"))


def tile_nodes_of(cells: DataFrame, nk: int, tile: tuple[int, int, int], branch: str) -> DataFrame:
    """As tile_nodes, for nk steps over a grid (i, j, v): also the sum of a tile's values."""
    at = cells.select("i", "j", "v", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(nk - 1).cast("long"))).alias("k"))
    return _nodes(at, tile, branch, F.count(F.lit(1)).alias("cells"), F.sum("v").cast("long").alias("given"))


def _nodes(at: DataFrame, tile: tuple[int, int, int], branch: str, *sums: Column) -> DataFrame:
    (a, b, c), w = BRANCHES[branch]
    sk, si, sj = tile
    out = at.groupBy(F.expr(f"k div {sk}").alias("tk"), F.expr(f"(i + {a} * k) div {si}").alias("ti"), F.expr(f"(j + {b} * i + {c} * k) div {sj}").alias("tj")).agg(*sums)
    return out.withColumn("full", F.col("cells") == sk * si * sj).withColumn("wave", F.expr(f"{w[0]} * tk + {w[1]} * ti + {w[2]} * tj"))


def tile_edges(nodes: DataFrame, branch: str) -> DataFrame:
    """Edges between plane or block tiles: in one step to the next tiles of i' and j', and to the next step; an untiled k also needs the tiles before in i and j."""
    steps = [(0, 1, 0), (0, 0, 1), (0, 1, 1), (1, 0, 0)]
    steps += [(1, -1, 0), (1, 0, -1), (1, -1, -1)] if branch == "plane" else [(1, 1, 0), (1, 0, 1), (1, 1, 1)]
    kinds = F.broadcast(nodes.sparkSession.createDataFrame(steps, "dk long, di long, dj long"))
    src = nodes.select(F.col("tk").alias("k0"), F.col("ti").alias("i0"), F.col("tj").alias("j0"), F.col("wave").alias("w0")).crossJoin(kinds)
    to = src.select("k0", "i0", "j0", "w0", F.expr("k0 + dk").alias("tk"), F.expr("i0 + di").alias("ti"), F.expr("j0 + dj").alias("tj"))
    return to.join(nodes.select("tk", "ti", "tj", F.col("wave").alias("w")), ["tk", "ti", "tj"])


def simulate_array(ni: int, nj: int, nk: int, tile: tuple[int, int, int], branch: str, along: str, p: tuple[int, int]) -> tuple[int, int, int]:
    """(makespan, idle, latency of the last worker) of unit tiles on p[0] x p[1] workers along "ik" or "ij", each taking its tiles in wave order."""
    (a, b, c), w = BRANCHES[branch]
    sk, si, sj = tile
    nodes = {(k // sk, (i + a * k) // si, (j + b * i + c * k) // sj) for k in range(nk) for i in range(ni) for j in range(nj)}
    back = [(0, 1, 0), (0, 0, 1), (0, 1, 1), (1, 0, 0)] + ([(1, -1, 0), (1, 0, -1), (1, -1, -1)] if branch == "plane" else [(1, 1, 0), (1, 0, 1), (1, 1, 1)])
    free, done, first, busy = {}, {}, {}, {}
    for t in sorted(nodes, key=lambda t: (w[0] * t[0] + w[1] * t[1] + w[2] * t[2], t)):
        worker = (t[0] % p[0], t[1] % p[1]) if along == "ik" else (t[1] % p[0], t[2] % p[1])
        start = max([free.get(worker, 0), *(done.get((t[0] - x, t[1] - y, t[2] - z), 0) for x, y, z in back)])
        first.setdefault(worker, start)
        busy[worker] = busy.get(worker, 0) + 1
        free[worker] = done[t] = start + 1
    return max(free.values()), sum(free[x] - first[x] - busy[x] for x in busy), max(first.values())


def simulate_workers(ni: int, nk: int, p: int, sk: int, si: int) -> list[tuple[int, int, int, int]]:
    """(worker, latency, idle, tiles) of the bands' schedule."""
    free, done, first, busy = {}, {}, {}, {}
    for b in range(nk // sk):
        w, at = b % p, free.get(b % p, 0)
        for s in range(b * sk // si, (ni + (b + 1) * sk - 2) // si + 1):
            start = max(at, done.get((b - 1, s), done.get((b - 1, s - 1), 0) if b else 0))
            first.setdefault(w, start)
            at = done[b, s] = start + 1
            busy[w] = busy.get(w, 0) + 1
        free[w] = at
    return [(w, first[w], free[w] - first[w] - busy[w], busy[w]) for w in sorted(busy)]


def allocate(tiles: DataFrame, mode: str, p: int) -> DataFrame:
    worker = {"columns": f"v % {p}", "clustered": f"v div 2 % {p}", "steps": f"k % {p}", "bands": f"b % {p}",
              "plane_ik": f"(tk % {p}) * {p} + ti % {p}", "plane_ij": f"(ti % {p}) * {p} + tj % {p}"}[mode]
    return tiles.withColumn("worker", F.expr(worker))


def simulate_bands(ni: int, nk: int, p: int, sk: int, si: int) -> tuple[int, int]:
    """(makespan, idle) of unit tiles: a tile starts when the tiles below and to the left are done and its worker is free."""
    free, done, first, last, busy = {}, {}, {}, {}, {}
    for b in range(nk // sk):
        w, at = b % p, free.get(b % p, 0)
        for s in range(b * sk // si, (ni + (b + 1) * sk - 2) // si + 1):
            start = max(at, done.get((b - 1, s), done.get((b - 1, s - 1), 0) if b else 0))
            first.setdefault(w, start)
            at = done[b, s] = start + 1
            busy[w] = busy.get(w, 0) + 1
            last[w] = at
        free[w] = at
    return max(last.values()), sum(last[w] - first[w] - busy[w] for w in busy)


def simulate_strips(p: int, nk: int, interleaved: bool) -> int:
    """Macro steps of p strips: with interleaved neighbours p + nk - 1, else every strip waits for both neighbours."""
    done: dict[tuple[int, int], int] = {}
    for wave in range(p + 2 * nk):
        for k in range(nk):
            v = wave - 2 * k
            if 0 <= v < p:
                before = [done.get((v - 1, k), 0), done.get((v, k - 1), 0)]
                if not interleaved:
                    before.append(done.get((v + 1, k - 1), 0))
                done[v, k] = max(before) + 1
    return max(done.values())


def strip_actions(columns: int, worker: int, workers: int = 3) -> list[tuple[int, str]]:
    """The order of a worker's actions in one step, found by list scheduling: of those whose inputs are there, the one that a neighbour waits for first."""
    needs = {"compute left": ["receive left"] if worker else [], "compute middle": ["compute left"], "compute right": ["compute middle"]}
    if worker:
        needs |= {"receive left": [], "send left": ["compute left"]}
    if worker + 1 < workers:
        # the right neighbour's left column of the step before comes while the middle is computed; sending right is the last
        needs |= {"receive right": ["compute middle"], "send right": ["compute right"]}
        needs["compute right"] = [*needs["compute right"], "receive right"]
    if columns < 3:
        needs.pop("compute middle")
        needs = {k: ["compute left" if x == "compute middle" else x for x in v] for k, v in needs.items()}
    done: list[str] = []
    while len(done) < len(needs):
        ready = [a for a in needs if a not in done and all(x in done for x in needs[a])]
        done.append(min(ready, key=lambda a: (not a.startswith("send"), not a.startswith("receive"), a)))
    return list(enumerate(done, 1))


def simulate(configs: DataFrame) -> DataFrame:
    """Each configuration (ni, nk, p, sk, si) is simulated in a task of its own batch."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            got = [simulate_bands(*map(int, r)) for r in f[["ni", "nk", "p", "sk", "si"]].itertuples(index=False)]
            yield f.assign(makespan=[g[0] for g in got], idle=[g[1] for g in got])

    return configs.select("ni", "nk", "p", "sk", "si").mapInPandas(run, "ni long, nk long, p long, sk long, si long, makespan long, idle long")
