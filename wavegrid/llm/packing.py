"""Packing into fixed-length sequences as vector bin packing.

Every item has a demand vector: tokens, segments (1) and loss-bearing tokens. A bin is filled by repeatedly taking,
among the waiting items that fit all three limits, the one whose demand has the greatest dot product with what the bin
has left (each dimension scaled by its limit): items that use the plentiful dimensions go first, so no limit
runs out early. Where items may be cut, the gap that remains is closed with a part of a waiting item.

A task packs what it reads, in pools of bounded size; no rows are shuffled, and a lost task is packed again alike.

Defined cases: a null text is an empty text; an empty text still has its end id, so it gets a piece. Null ids, equal
rows and other columns do no harm (only id and text are read). An empty table gives an empty result. A
whole-example item above a limit (`pack_examples`) gets sequence_id null: it cannot be placed, and is reported.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wavegrid.llm.tokens import encode_in_parts

POOL = 512


class Pool:
    """Waiting items as columns: demands, and a number that says whose they are."""

    def __init__(self, limits: tuple[int, int, int]):
        self.limits = np.array(limits, float)
        self.need = np.zeros((0, 3))
        self.items: list = []

    def add(self, items: list, need: np.ndarray) -> None:
        self.items += items
        self.need = np.concatenate([self.need, need]) if len(self.need) else need.astype(float)

    def fill(self) -> tuple[list[int], np.ndarray]:
        """Items for one bin by the dot-product rule, and what the bin has left."""
        left, taken = self.limits.copy(), []
        free = np.ones(len(self.need), bool)
        scaled = self.need / self.limits
        while True:
            fits = free & (self.need <= left).all(axis=1)
            if not fits.any():
                return taken, left
            score = np.where(fits, scaled @ (left / self.limits), -1.0)
            i = int(score.argmax())
            taken.append(i)
            free[i] = False
            left -= self.need[i]

    def drop(self, taken: list[int]) -> list:
        out = [self.items[i] for i in taken]
        keep = np.ones(len(self.items), bool)
        keep[taken] = False
        self.items = [x for x, k in zip(self.items, keep, strict=True) if k]
        self.need = self.need[keep]
        return out


class Sequences:
    """Collects pieces (doc number, start, ids) into output columns."""

    def __init__(self, first: int):
        self.next = first
        self.rows: list[tuple] = []

    def put(self, pieces: list[tuple]) -> None:
        at = 0
        for key, start, ids, total in pieces:
            self.rows.append((key, start, len(ids), total, self.next, at, ids.tobytes()))
            at += len(ids)
        self.next += 1

    def flush(self) -> pa.RecordBatch:
        rows, self.rows = self.rows, []
        cols = list(zip(*rows, strict=True)) if rows else [[] for _ in range(7)]
        kinds = [pa.int64()] * 6 + [pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["doc_id", "start", "length", "doc_tokens", "sequence_id", "offset", "ids"])


def demands(lens: list[int]) -> np.ndarray:
    """Ids, segments and loss-bearing ids of pieces of documents."""
    n = np.array(lens, float)
    return np.stack([n, np.ones(len(n)), n - 1], axis=1)


PIECES = "doc_id long, start long, length long, doc_tokens long, sequence_id long, offset long, ids binary"


def pack_documents(docs: DataFrame, tokenizer_path: str, length: int = 1024, max_segments: int = 256, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: doc_id, start, length, doc_tokens, sequence_id, offset, ids (little-endian 32-bit).

    Texts may be cut anywhere. Every sequence is full but for the last of each task, and where the segment limit binds; these are padded.
    The first id of a piece has nothing before it to be told from, so it bears no loss: a piece's demand is (ids, 1, ids - 1).
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, pool = Sequences(TaskContext.get().partitionId() << 32), Pool((length, max_segments, length))

        def close_bins(last: bool) -> None:
            while pool.items and (last or len(pool.items) > POOL // 2):
                taken, left = pool.fill()
                bin_ = pool.drop(taken)
                gap = int(left[0])
                if gap and pool.items and left[1] >= 1:  # nothing fits whole: cut the largest
                    i = int(pool.need[:, 0].argmax())
                    key, start, ids, total = pool.items[i]
                    bin_.append((key, start, ids[:gap], total))
                    pool.items[i] = (key, start + gap, ids[gap:], total)
                    pool.need[i] = demands([len(ids) - gap])[0]
                    gap = 0
                out.put(bin_)  # with a gap only where the segment limit binds, or as a task's last

        for batch in batches:
            keys, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for a, b, flat, counts in encode_in_parts(tokenizer_path, texts, tail=end_id):
                items, lens, at = [], [], 0
                for key, n in zip(keys[a:b], counts.tolist(), strict=True):
                    full = n - n % length
                    for s in range(0, full, length):
                        out.put([(key, s, flat[at + s : at + s + length], n)])
                    if n > full:
                        items.append((key, full, flat[at + full : at + n].copy(), n))
                        lens.append(n - full)
                    at += n
                    if len(items) >= POOL:
                        pool.add(items, demands(lens))
                        items, lens = [], []
                        close_bins(False)
                if items:
                    pool.add(items, demands(lens))
                    close_bins(False)
                yield out.flush()
        close_bins(True)
        yield out.flush()

    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text")).mapInArrow(run, PIECES)


def pack_examples(examples: DataFrame, max_tokens: int = 1024, max_segments: int = 16, max_loss: int = 512, id_col: str = "id") -> DataFrame:
    """Whole examples (id, tokens, loss_tokens) under all three limits: id, tokens, loss_tokens, sequence_id, offset, segment.

    No example is cut. One that is above a limit by itself gets null for sequence_id, offset and segment.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number, pool, rows = TaskContext.get().partitionId() << 32, Pool((max_tokens, max_segments, max_loss)), []

        def close_bins(last: bool) -> None:
            nonlocal number
            while pool.items and (last or len(pool.items) > POOL // 2):
                taken, _ = pool.fill()
                at = 0
                for k, (key, tokens, loss) in enumerate(pool.drop(taken)):
                    rows.append((key, tokens, loss, number, at, k))
                    at += tokens
                number += 1

        def flush() -> pa.RecordBatch:
            cols = list(zip(*rows, strict=True)) if rows else [[] for _ in range(6)]
            rows.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], ["id", "tokens", "loss_tokens", "sequence_id", "offset", "segment"])

        for batch in batches:
            fit = []
            for x in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                x = (x[0], x[1] or 0, x[2] or 0)
                if x[1] > max_tokens or x[2] > max_loss:
                    rows.append((*x, None, None, None))
                else:
                    fit.append(x)
            for a in range(0, len(fit), POOL):
                part = fit[a : a + POOL]
                pool.add(part, np.array([(t, 1, s) for _, t, s in part], float))
                close_bins(False)
            yield flush()
        close_bins(True)
        yield flush()

    return examples.select(examples[id_col].cast("long"), examples["tokens"].cast("long"), examples["loss_tokens"].cast("long")).mapInArrow(
        run, "id long, tokens long, loss_tokens long, sequence_id long, offset long, segment long")


def conversation_demands(turns: DataFrame, tokenizer_path: str, end_id: int = 0, loss_role: str = "assistant", id_col: str = "conv_id", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """Conversations as examples: id, tokens (each turn with its end id) and loss_tokens (those of turns of `loss_role`).

    A null text is an empty turn, a null role bears no loss; turns without an id are one conversation each by themselves and are left out.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, _, counts in encode_in_parts(tokenizer_path, batch.column(2).to_pylist(), tail=end_id):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), batch.column(1).slice(a, b - a), pa.array(counts, pa.int64())], ["id", "loss", "n"])

    rows = turns.where(turns[id_col].isNotNull()).select(turns[id_col].cast("long").alias("id"), F.coalesce(turns[role_col] == loss_role, F.lit(False)).alias("loss"), turns[text_col].alias("text"))
    counted = rows.mapInArrow(run, "id long, loss boolean, n long")
    return counted.groupBy("id").agg(F.sum("n").alias("tokens"), F.sum(F.when(F.col("loss"), F.col("n")).otherwise(0)).alias("loss_tokens"))
