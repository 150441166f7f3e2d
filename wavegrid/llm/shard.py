"""Sharding by histogram sort, with DataFrame functions only.

Rows are ordered by (hash of the text, id): equal texts stand together, yet a text that makes up a third of all rows
can still be cut between shards, by id. Splitters of that order are searched, not sampled: each round counts the
exact bytes and rows below every probe over all partitions (one aggregate of a few numbers per row and a few
hundred groups), and puts new probes into the gaps in which a splitter still lies, until each shard boundary
is within the tolerance or between two neighbouring keys. Then the rows move once, to cells between splitters;
a shard is a run of cells, and since the rows of every cell were counted, a row's slot in its shard is
the cell's start plus its rank in the cell, with no task that holds a shard.

The law of this operator is "bytes": shard sizes are near equal.

Defined cases: a null text has no bytes (size 1, crc of the empty string); null ids sort first; rows repeated with
the same id and text get different slots. An empty table gives an empty result. Fewer rows than shards leave some
shards empty. Other columns pass through; columns that bear the name of an output column are replaced.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wavegrid.llm.common import durable

ADDED = ("size", "law", "shard", "slot", "grown_shard")
CELL_BYTES = 1 << 27
LOW, HIGH = -(2**63), 2**63 - 1


@dataclass(frozen=True)
class Cells:
    """Splitters of the order (hash, id) and what lies below each."""

    splitters: list[tuple[int, int]]  # a row belongs to the cell of the number of splitters at or below it
    shard: list[int]  # of each cell
    start: list[int]  # first slot of each cell in its shard
    bytes_below: list[int]
    rounds: int


def _flat(key: tuple[int, int]) -> int:
    return (key[0] - LOW << 64) + (key[1] - LOW)


def _pair(flat: int) -> tuple[int, int]:
    return (flat >> 64) + LOW, (flat & (2**64 - 1)) + LOW


def _cell(hash_: str, id_: str, splitters: list[tuple[int, int]]) -> Column:
    """Number of splitters at or below the key: a balanced tree of comparisons of two columns with numbers."""
    number = lambda v: f"{v}L" if v > LOW else f"({v + 1}L - 1L)"  # noqa: E731  the least long has no literal

    def tree(lo: int, hi: int) -> str:
        if lo == hi:
            return str(lo)
        mid = (lo + hi) // 2
        a, b = map(number, splitters[mid])
        return f"if({hash_} < {a} or ({hash_} = {a} and {id_} < {b}), {tree(lo, mid)}, {tree(mid + 1, hi)})"

    return F.expr(tree(0, len(splitters)))


def find_cells(keys: DataFrame, shards: int, cells_per_shard: int | None, probes: int, tolerance: float, max_rounds: int = 80) -> Cells | None:
    """keys has h, i (longs) and size. None for no rows. Cells of about CELL_BYTES, from 8 to 256 a shard, unless their number is given."""
    span = keys.agg(F.sum("size").alias("b"), F.count(F.lit(1)).alias("n"), F.min(F.struct("h", "i")).alias("lo"), F.max(F.struct("h", "i")).alias("hi")).first()
    if not span.n:
        return None
    total = span.b
    cells_per_shard = cells_per_shard or min(256, max(8, -(-total // (shards * CELL_BYTES))))
    cells = shards * cells_per_shard
    targets = [total * j // cells for j in range(1, cells)]
    # per target: [greatest key known to be at or below it, bytes below that key], [least key known above, bytes below]
    known = {_flat(span.lo): 0, _flat(span.hi) + 1: total}
    rows_below = {_flat(span.lo): 0, _flat(span.hi) + 1: span.n}
    slack = max(1, int(total / shards * tolerance))
    loose = max(1, total // cells // 4)
    chosen: dict[int, int] = {}
    rounds = 0
    while True:
        order = sorted(known)
        gaps: dict[tuple[int, int], list[int]] = {}
        at = 0
        for j, want in enumerate(targets):
            while known[order[at + 1]] <= want and at + 2 < len(order):
                at += 1
            lo, hi = order[at], order[at + 1]
            near = lo if want - known[lo] <= known[hi] - want else hi
            fits = slack if (j + 1) % cells_per_shard == 0 else loose
            if abs(known[near] - want) <= fits or hi - lo <= 1:
                chosen[j] = near
            elif rounds >= max_rounds:  # gaps shrink at least fourfold a round and keys have 128 bits
                raise RuntimeError(f"no splitter within {fits} bytes of {want} after {rounds} rounds")
            else:
                gaps.setdefault((lo, hi), []).append(want)
        if not gaps:
            break
        rounds += 1
        each = max(3, probes // len(gaps))
        fresh = {lo + (hi - lo) * k // (each + 1) for lo, hi in gaps for k in range(1, each + 1)} - set(known)
        points = sorted(fresh | {x for g in gaps for x in g})
        counted = (keys.groupBy(_cell("h", "i", [_pair(x) for x in points]).alias("c"))
                   .agg(F.sum("size").alias("b"), F.count(F.lit(1)).alias("n"), F.min(F.struct("h", "i")).alias("lo"), F.max(F.struct("h", "i")).alias("hi")).collect())
        b = n = 0
        of = {r.c: r for r in counted}
        for k in range(len(points) + 1):
            r = of.get(k)
            if r is not None:  # the data's own ends of the gap are probes for free
                known[_flat(r.lo)], rows_below[_flat(r.lo)] = b, n
                b, n = b + r.b, n + r.n
                known[_flat(r.hi) + 1], rows_below[_flat(r.hi) + 1] = b, n
            if k < len(points):
                known[points[k]], rows_below[points[k]] = b, n
    picks: list[int] = []
    for j in range(cells - 1):
        picks.append(max(chosen[j], picks[-1]) if picks else chosen[j])
    below = [0, *(rows_below[x] for x in picks)]
    shard = [c // cells_per_shard for c in range(cells)]
    start = [below[c] - below[shard[c] * cells_per_shard] for c in range(cells)]
    return Cells([_pair(x) for x in picks], shard, start, [0, *(known[x] for x in picks)], rounds)


def shard_by_bytes(docs: DataFrame, shards: int = 8, id_col: str = "doc_id", text_col: str = "text", cells_per_shard: int | None = None, probes: int = 96, tolerance: float = 0.0005) -> DataFrame:
    """docs with size, law, shard, slot and grown_shard (null under this law)."""
    docs = docs.drop(*[c for c in docs.columns if c.lower() in ADDED])
    text = F.col(text_col)
    size = (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long")
    hash_, id_ = F.xxhash64(text), F.coalesce(F.col(id_col).cast("long"), F.lit(LOW))
    keys = durable(docs.select(hash_.alias("h"), id_.alias("i"), size.alias("size")), "shard-keys")
    cells = find_cells(keys, shards, cells_per_shard, probes, tolerance)
    if cells is None:
        return docs.select("*", size.alias("size"), F.lit("bytes").alias("law"), F.lit(0).alias("shard"), F.lit(0).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
    keyed = docs.withColumns({"h_": hash_, "i_": id_}).withColumn("cell_", _cell("h_", "i_", cells.splitters))
    rank = F.expr("row_number() over (partition by cell_ order by h_, i_)")
    moved = keyed.repartition(len(cells.shard), "cell_").withColumn("rank_", rank)
    pick = lambda values, kind: F.element_at(F.array(*[F.lit(v).cast(kind) for v in values]), F.col("cell_") + 1)
    return moved.select(
        *docs.columns, size.alias("size"), F.lit("bytes").alias("law"), pick(cells.shard, "int").alias("shard"),
        (pick(cells.start, "long") + F.col("rank_") - 1).alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def write_shards(sharded: DataFrame, path: str) -> None:
    """One folder per shard, rows in slot order within each file."""
    sharded.sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
