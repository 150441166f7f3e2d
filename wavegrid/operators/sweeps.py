"""Sweeps that need no wave plan: one grid per task, snapshot steps as joins or windows, and in-place steps in Catalyst alone.

A grid is rows (grid_id string, i long, vals array<double>) or cells (grid_id, i, j, v); indices are dense from 0 and the rim is fixed.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from wavegrid.functions.stencil import StencilSpec, sweep, sweep_stack, sweep_tiled
from wavegrid.shared import durable

ROWS = "grid_id string, i long, vals array<double>"
CELLS = "grid_id string, i long, j long, v double"


def cells_to_rows(cells: DataFrame) -> DataFrame:
    pairs = F.array_sort(F.collect_list(F.struct("j", "v")))
    return cells.groupBy("grid_id", "i").agg(F.transform(pairs, lambda x: x["v"]).alias("vals"))


def rows_to_cells(rows: DataFrame) -> DataFrame:
    return rows.select("grid_id", "i", F.posexplode("vals").alias("j", "v")).select("grid_id", "i", F.col("j").cast("long").alias("j"), "v")


def _stacked(rows: DataFrame, run: Callable[[np.ndarray], np.ndarray], most: int = 1 << 22) -> DataFrame:
    """Whole grids in tasks, one shuffle; run gets stacks (ni, nj, grids) of grids of one shape, of `most` cells or one grid."""

    def settle(t: pa.Table) -> Iterator[pa.RecordBatch]:
        ids, lists = t["grid_id"].combine_chunks(), t["vals"].combine_chunks()
        at, flat = lists.offsets.to_numpy(), lists.values.to_numpy()
        out = flat.copy()
        codes = ids.dictionary_encode().indices.to_numpy()
        ends = [*(np.flatnonzero(np.diff(codes)) + 1).tolist(), len(codes)]
        shapes: dict[tuple[int, int], list[int]] = {}
        for s, e in zip([0, *ends], ends, strict=False):
            shapes.setdefault((e - s, int(at[s + 1] - at[s])), []).append(int(at[s]))
        for (ni, nj), starts in shapes.items():
            new = run(np.stack([flat[s : s + ni * nj].reshape(ni, nj) for s in starts], axis=2))
            for b, s in enumerate(starts):
                out[s : s + ni * nj] = new[:, :, b].ravel()
        vals = pa.ListArray.from_arrays(pa.array(at - at[0], pa.int32()), pa.array(out[at[0] : at[-1]]))
        yield pa.RecordBatch.from_arrays([ids, t["i"].combine_chunks(), vals], ["grid_id", "i", "vals"])

    def go(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        cells = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(batch)
            cells += len(batch.column(2).values)
            newest = batch.column(0)[batch.num_rows - 1]
            if cells > most and held[0].column(0)[0] != newest:  # the last grid may go on in the next batch
                t = pa.Table.from_batches(held)
                last = t.num_rows - int(pc.sum(pc.equal(t["grid_id"], newest)).as_py())
                yield from settle(t.slice(0, last))
                held, cells = t.slice(last).combine_chunks().to_batches(), 0
        if held:
            yield from settle(pa.Table.from_batches(held))

    kept = rows.select("grid_id", "i", F.col("vals").cast("array<double>").alias("vals"))
    return kept.repartition("grid_id").sortWithinPartitions("grid_id", "i").mapInArrow(go, ROWS)


def sweep_reference(rows: DataFrame, spec: StencilSpec, steps: int) -> DataFrame:
    """Each grid whole in one task, step after step."""
    return _stacked(rows, lambda g: sweep_stack(spec, g, steps))


def sweep_batch(rows: DataFrame, spec: StencilSpec, steps: int, depth: int = 8) -> DataFrame:
    """Many grids: one shuffle and no waves; grids of one shape are swept together, `depth` steps at a time."""
    return _stacked(rows, lambda g: sweep_stack(spec, g, steps, depth))


def sweep_inner(rows: DataFrame, spec: StencilSpec, steps: int, ci: int, cj: int, ck: int = 1) -> DataFrame:
    """Each grid as one task, in inner tiles for locality: two-dimensional for ck = 1, else three-dimensional."""
    return _stacked(rows, lambda g: np.stack([sweep_tiled(spec, g[:, :, b], steps, ci, cj, ck) for b in range(g.shape[2])], axis=2))


def sweep_bands_fused(rows: DataFrame, spec: StencilSpec, steps: int, sk: int) -> DataFrame:
    """Each grid passes through bands of sk steps inside one task: the steps of a band run through it together, and no halo leaves the task."""
    return _stacked(rows, lambda g: sweep_stack(spec, g, steps, sk))


def snapshot_join(cells: DataFrame, spec: StencilSpec, steps: int, ni: int, nj: int) -> DataFrame:
    """Every cell sends its value to the cells that read it (nine broadcast offsets); a reader sums its terms in order."""
    spark = cells.sparkSession
    offsets = F.broadcast(spark.createDataFrame([(p, -di, -dj, w) for p, (di, dj, w, _) in enumerate(spec.points)], "p int, di long, dj long, w double"))
    inner = (F.col("i") >= 1) & (F.col("i") <= ni - 2) & (F.col("j") >= 1) & (F.col("j") <= nj - 2)
    for _ in range(steps):
        sent = cells.crossJoin(offsets).select("grid_id", (F.col("i") + F.col("di")).alias("i"), (F.col("j") + F.col("dj")).alias("j"), F.struct("p", (F.col("w") * F.col("v")).alias("t")).alias("term"),
                                               F.when((F.col("di") == 0) & (F.col("dj") == 0), F.col("v")).alias("own"))
        summed = sent.groupBy("grid_id", "i", "j").agg(F.array_sort(F.collect_list("term")).alias("terms"), F.max("own").alias("own")).where(F.col("own").isNotNull())
        first = F.element_at("terms", 1)["t"]
        total = F.aggregate(F.slice("terms", 2, len(spec.points)), first, lambda s, t: s + t["t"])
        new = total if spec.omega == 1.0 else (1 - spec.omega) * F.col("own") + spec.omega * total
        cells = summed.select("grid_id", "i", "j", F.when(inner, new).otherwise(F.col("own")).alias("v"))
    return cells


def _weighted(spec: StencilSpec, up, mid, down, j: Column) -> Column:
    rows = {-1: up, 0: mid, 1: down}
    total = None
    for di, dj, w, _ in spec.points:
        term = F.lit(float(w)) * F.element_at(rows[di], (j + 1 + dj).cast("int"))
        total = term if total is None else total + term
    own = F.element_at(mid, (j + 1).cast("int"))
    return total if spec.omega == 1.0 else F.lit(1 - spec.omega) * own + F.lit(spec.omega) * total


def snapshot_window(rows: DataFrame, spec: StencilSpec, steps: int, nj: int) -> DataFrame:
    """The row above and the row below by lag and lead, then one expression over three arrays."""
    w = Window.partitionBy("grid_id").orderBy("i")
    for _ in range(steps):
        near = rows.withColumns({"up": F.lag("vals").over(w), "down": F.lead("vals").over(w)})
        new = F.transform(F.sequence(F.lit(0), F.lit(nj - 1)), lambda j: F.when((j == 0) | (j == nj - 1), F.element_at("vals", (j + 1).cast("int"))).otherwise(_weighted(spec, F.col("up"), F.col("vals"), F.col("down"), j)))
        rows = near.select("grid_id", "i", F.when(F.col("up").isNull() | F.col("down").isNull(), F.col("vals")).otherwise(new).alias("vals"))
    return rows


def inplace_native(rows: DataFrame, spec: StencilSpec, steps: int, ni: int, nj: int) -> DataFrame:
    """In-place steps by folds alone: over rows with the new rows as state, inside it over cells with the new row as state."""
    grid = rows.groupBy("grid_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "vals"))), lambda r: r["vals"]).alias("g"))

    def cell(up, mid, down):
        def fold(row, j):
            total = None
            for di, dj, w, fresh in spec.points:
                src = {-1: up, 0: row if fresh else mid, 1: down}[di]
                term = F.lit(float(w)) * F.element_at(src, (j + 1 + dj).cast("int"))
                total = term if total is None else total + term
            own = F.element_at(mid, (j + 1).cast("int"))
            new = total if spec.omega == 1.0 else F.lit(1 - spec.omega) * own + F.lit(spec.omega) * total
            return F.concat(row, F.array(new))

        return fold

    def row(old):
        def fold(done, i):
            up, mid, down = F.element_at(done, -1), F.element_at(old, (i + 1).cast("int")), F.element_at(old, (i + 2).cast("int"))
            inner = F.aggregate(F.sequence(F.lit(1), F.lit(nj - 2)), F.slice(mid, 1, 1), cell(up, mid, down))
            return F.concat(done, F.array(F.concat(inner, F.slice(mid, nj, 1))))

        return fold

    def step(old, _):
        return F.concat(F.aggregate(F.sequence(F.lit(1), F.lit(ni - 2)), F.slice(old, 1, 1), row(old)), F.slice(old, ni, 1))

    if ni > 2 and nj > 2 and steps:
        grid = grid.select("grid_id", F.aggregate(F.sequence(F.lit(1), F.lit(steps)), F.col("g"), step).alias("g"))
    return grid.select("grid_id", F.posexplode("g").alias("i", "vals")).select("grid_id", F.col("i").cast("long").alias("i"), "vals")


def sweep_cell_wavefront(cells: DataFrame, spec: StencilSpec, steps: int, ni: int, nj: int) -> DataFrame:
    """In-place steps cell by cell: all cells with equal 4 k + 2 i + j in one join, wave after wave. For small grids: it states what tiles may do."""
    spark = cells.sparkSession
    rim = (F.col("i") < 1) | (F.col("i") > ni - 2) | (F.col("j") < 1) | (F.col("j") > nj - 2)
    levels = spark.range(steps + 1).withColumnRenamed("id", "k")
    known = cells.crossJoin(levels).where((F.col("k") == 0) | rim).select("grid_id", "k", "i", "j", "v")
    reads = F.broadcast(spark.createDataFrame([(n, int(fresh) - 1, di, dj, w) for n, (di, dj, w, fresh) in enumerate(spec.points)], "p int, dk long, di long, dj long, w double"))
    grids = cells.select("grid_id").distinct()
    if min(ni, nj) < 3:
        return known.where(F.col("k") == steps).drop("k")
    for t in range(4 + 2 + 1, 4 * steps + 2 * (ni - 2) + nj - 2 + 1):
        front = spark.range(1, steps + 1).withColumnRenamed("id", "k").crossJoin(spark.range(1, ni - 1).withColumnRenamed("id", "i"))
        front = front.withColumn("j", F.expr(f"{t} - 4 * k - 2 * i")).where(f"j between 1 and {nj - 2}")
        asked = grids.crossJoin(front).crossJoin(reads).select("grid_id", F.struct("k", "i", "j").alias("at"), "p", "w", (F.col("k") + F.col("dk")).alias("k"), (F.col("i") + F.col("di")).alias("i"), (F.col("j") + F.col("dj")).alias("j"))
        terms = asked.join(known, ["grid_id", "k", "i", "j"]).groupBy("grid_id", "at").agg(F.transform(F.array_sort(F.collect_list(F.struct("p", (F.col("w") * F.col("v")).alias("t")))), lambda x: x["t"]).alias("t"), F.max(F.when(F.col("p") == [i for i, x in enumerate(spec.points) if x[:2] == (0, 0)][0], F.col("v"))).alias("own"))
        total = F.aggregate(F.slice("t", 2, len(spec.points)), F.element_at("t", 1), lambda a, x: a + x)
        new = total if spec.omega == 1.0 else (1 - spec.omega) * F.col("own") + spec.omega * total
        known = durable(known.unionByName(terms.select("grid_id", "at.k", "at.i", "at.j", new.alias("v"))), "cell-waves")
    return known.where(F.col("k") == steps).drop("k")


def residual(before: DataFrame, after: DataFrame) -> DataFrame:
    """Largest, summed and root of summed squared change of a step, per grid."""
    both = before.withColumnRenamed("v", "v0").join(after, ["grid_id", "i", "j"])
    d = F.abs(F.col("v") - F.col("v0"))
    return both.groupBy("grid_id").agg(F.max(d).alias("max_change"), F.sum(d).alias("sum_change"), F.sqrt(F.sum(d * d)).alias("l2_change"))


def steps_to_tolerance(rows: DataFrame, spec: StencilSpec, tolerance: float, limit: int) -> DataFrame:
    """Steps until no cell changes by more than the tolerance, per grid (limit if it never comes to that)."""

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        now = np.array(frame.sort_values("i")["vals"].tolist(), float)
        for k in range(1, limit + 1):
            new = sweep(spec, now, 1)
            change = float(np.abs(new - now).max())
            now = new
            if change <= tolerance:
                break
        return pd.DataFrame({"grid_id": [frame["grid_id"].iloc[0]], "steps": [k], "last_change": [change]})

    return rows.groupBy("grid_id").applyInPandas(one, "grid_id string, steps long, last_change double")


def iterate_until(rows: DataFrame, run: Callable[[DataFrame], DataFrame], tolerance: float, limit: int) -> tuple[DataFrame, int, float]:
    """One grid too large for a task: steps by a wave plan until none of its cells changes by more than the tolerance.

    run takes rows one step on. Each step's rows are written to the shared folder; (rows, steps, last largest change).
    """
    now, change, k = rows, float("inf"), 0
    while k < limit and change > tolerance:
        new = durable(run(now), "iterate")
        both = now.withColumnRenamed("vals", "old").join(new, ["grid_id", "i"])
        largest = F.array_max(F.zip_with("vals", "old", lambda x, y: F.abs(x - y)))
        change = both.agg(F.max(largest)).first()[0] or 0.0
        now, k = new, k + 1
    return now, k, change
