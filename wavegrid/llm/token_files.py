"""Token-id files: patched frame-of-reference blocks.

A shard is a run of documents in id order, in files of at most about `file_ids` ids (a document is never divided), in blocks of 256. A block stores its minimum and the low
bits of the differences at the width that covers a chosen percentile of them; the few larger differences keep
their high bits in an exception list. All numbers are little-endian:

    "PFR1" | u32 block length | u64 ids | u64 documents | u64 blocks | u64 directory start
    blocks: u32 minimum | u8 width | u16 exceptions | packed low bits | exceptions x u8 position | exceptions x u32 high bits
    directory: i64 id, u8 id is null, u32 ids of each document (three columns) | u64 start of each block in the file

Block starts are indexed, so any document's ids are read without reading or unpacking what stands before: a reader holds the
directory of one file and one run of blocks.

Defined cases: a null text is an empty text and has just the end id; null ids sort first; rows with equal ids are
ordered by the hash of their text and may stand in several shards; a very long text is a file by itself if need be. An empty table gives
no files and an empty result. Other columns are not read.
"""

from __future__ import annotations

import struct
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wavegrid.llm.common import fresh_path, partitions
from wavegrid.llm.tokens import encode_in_parts

BLOCK = 256
HEAD = struct.Struct("<4sIQQQQ")


def _bits(x: np.ndarray) -> np.ndarray:
    """Bit length of each value below 2**32."""
    return np.frexp(x.astype(np.float64))[1].astype(np.int64)


def pack_blocks(ids: np.ndarray, percentile: float = 90.0) -> tuple[bytes, np.ndarray]:
    """ids (a multiple of BLOCK) as blocks in a row, and each block's size in bytes."""
    rows = ids.reshape(-1, BLOCK).astype(np.uint32)
    low = rows.min(axis=1)
    diff = rows - low[:, None]
    rank = min(BLOCK - 1, int(np.ceil(BLOCK * percentile / 100)) - 1)
    width = _bits(np.partition(diff, rank, axis=1)[:, rank])
    over = _bits(diff) > width[:, None]
    exceptions = over.sum(axis=1)
    sizes = 7 + width * (BLOCK // 8) + exceptions * 5
    out = np.zeros(int(sizes.sum()), np.uint8)
    start = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    head = np.zeros(len(rows), np.dtype([("low", "<u4"), ("width", "u1"), ("n", "<u2")]))
    head["low"], head["width"], head["n"] = low, width, exceptions
    out[start[:, None] + np.arange(7)] = head.view(np.uint8).reshape(-1, 7)
    for w in range(1, 33):
        pick = np.flatnonzero(width == w)
        if len(pick):
            bits = np.unpackbits(diff[pick].astype("<u4").view(np.uint8).reshape(len(pick), BLOCK, 4), axis=2, bitorder="little")[:, :, :w]
            out[start[pick][:, None] + 7 + np.arange(w * BLOCK // 8)] = np.packbits(bits.reshape(len(pick), -1), axis=1, bitorder="little")
    b, p = np.nonzero(over)
    if len(b):
        nth = np.arange(len(b)) - np.repeat(np.cumsum(exceptions) - exceptions, exceptions)
        body = start[b] + 7 + width[b] * (BLOCK // 8)
        out[body + nth] = p
        high = (diff[b, p] >> width[b].astype(np.uint32)).astype("<u4").view(np.uint8).reshape(-1, 4)
        out[(body + exceptions[b] + 4 * nth)[:, None] + np.arange(4)] = high
    return out.tobytes(), sizes


def unpack_blocks(data: np.ndarray, start: np.ndarray) -> np.ndarray:
    """ids of the blocks that begin at `start` in data (bytes)."""
    if not len(start):
        return np.zeros(0, np.uint32)
    head = np.ascontiguousarray(data[start[:, None] + np.arange(7)]).view(np.dtype([("low", "<u4"), ("width", "u1"), ("n", "<u2")])).ravel()
    width, n = head["width"].astype(np.int64), head["n"].astype(np.int64)
    diff = np.zeros((len(start), BLOCK), np.uint32)
    for w in np.unique(width):
        if w:
            pick = np.flatnonzero(width == w)
            bits = np.unpackbits(data[start[pick][:, None] + 7 + np.arange(w * BLOCK // 8)], axis=1, bitorder="little").reshape(len(pick), BLOCK, w)
            wide = np.zeros((len(pick), BLOCK, 32), np.uint8)
            wide[:, :, :w] = bits
            diff[pick] = np.packbits(wide, axis=2, bitorder="little").view("<u4")[:, :, 0]
    if n.any():
        b = np.repeat(np.arange(len(start)), n)
        nth = np.arange(len(b)) - np.repeat(np.cumsum(n) - n, n)
        body = start[b] + 7 + width[b] * (BLOCK // 8)
        high = np.ascontiguousarray(data[(body + n[b] + 4 * nth)[:, None] + np.arange(4)]).view("<u4")[:, 0]
        diff[b, data[body + nth]] += high << width[b].astype(np.uint32)
    return (diff + head["low"][:, None]).ravel()


class ShardWriter:
    """Writes one file in pieces; the file appears under its name only when it is whole."""

    def __init__(self, path: str):
        from pyarrow import fs

        self.fs, self.path = fs.FileSystem.from_uri(path)
        self.fs.create_dir(self.path.rpartition("/")[0], recursive=True)
        self.part = f"{self.path}.{uuid.uuid4().hex}.part"
        self.out = self.fs.open_output_stream(self.part)
        self.out.write(bytes(HEAD.size))
        self.at, self.rest, self.ids = HEAD.size, np.zeros(0, np.uint32), 0
        self.starts: list[np.ndarray] = []
        self.docs: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []

    def add(self, keys: list[int | None], counts: np.ndarray, flat: np.ndarray) -> None:
        self.docs.append((np.array([k or 0 for k in keys], "<i8"), np.array([k is None for k in keys], np.uint8), counts.astype("<u4")))
        self.ids += len(flat)
        flat = np.concatenate([self.rest, flat])
        whole = len(flat) - len(flat) % BLOCK
        self._blocks(flat[:whole])
        self.rest = flat[whole:].astype(np.uint32)

    def _blocks(self, flat: np.ndarray) -> None:
        for a in range(0, len(flat), BLOCK * 1024):
            data, sizes = pack_blocks(flat[a : a + BLOCK * 1024])
            self.starts.append(self.at + np.concatenate([[0], np.cumsum(sizes)[:-1]]))
            self.out.write(data)
            self.at += len(data)

    def close(self) -> tuple[int, int]:
        if len(self.rest):
            self._blocks(np.concatenate([self.rest, np.full(BLOCK - len(self.rest), self.rest[-1], np.uint32)]))
        starts = np.concatenate([np.zeros(0, np.int64), *self.starts])
        n = sum(len(k) for k, _, _ in self.docs)
        for column in range(3):
            for d in self.docs:
                self.out.write(d[column].tobytes())
        self.out.write(starts.astype("<u8").tobytes())
        self.out.write(HEAD.pack(b"PFR1", BLOCK, self.ids, n, len(starts), self.at))  # also as a trailer: streams can't seek back
        self.out.close()
        self.fs.move(self.part, self.path)
        return self.ids, n


class ShardReader:
    """One file by its index: the directory is held, ids are read by runs of blocks."""

    def __init__(self, path: str):
        from pyarrow import fs

        store, own = fs.FileSystem.from_uri(path)
        self.file = store.open_input_file(own)
        end = self.file.size() - HEAD.size
        magic, block, self.ids, self.docs, blocks, at = HEAD.unpack(self.file.read_at(HEAD.size, end))
        if magic != b"PFR1" or block != BLOCK:
            raise ValueError("not a token-id file")
        index = self.file.read_at(end - at, at)
        take = lambda kind, n, skip: np.frombuffer(index, kind, n, skip)
        self.keys, self.void = take("<i8", self.docs, 0), take(np.uint8, self.docs, 8 * self.docs)
        self.counts = take("<u4", self.docs, 9 * self.docs).astype(np.int64)
        self.starts = np.append(take("<u8", blocks, 13 * self.docs).astype(np.int64), at)

    def span(self, a: int, b: int) -> np.ndarray:
        """ids a to b of the file, from only the blocks that hold them."""
        first, last = a // BLOCK, -(-b // BLOCK)
        low, high = int(self.starts[first]), int(self.starts[last])
        ids = unpack_blocks(np.frombuffer(self.file.read_at(high - low, low), np.uint8), self.starts[first:last] - low)
        return ids[a - first * BLOCK : b - first * BLOCK]

    def documents(self, most: int = 1_000_000) -> Iterator[tuple[int, int, int, np.ndarray]]:
        """(first document, the one after the last, start of their ids, ids) for runs of documents of bounded size."""
        ends = np.cumsum(self.counts)
        a = 0
        while a < self.docs:
            base = int(ends[a] - self.counts[a])
            b = max(a + 1, int(np.searchsorted(ends, base + most, "right")))
            yield a, b, base, self.span(base, int(ends[b - 1]))
            a = b


def write_token_files(docs: DataFrame, tokenizer_path: str, path: str | None = None, end_id: int = 2, file_ids: int = 32_000_000, id_col: str = "doc_id", text_col: str = "text") -> tuple[str, list[tuple[int, int, int, int]]]:
    """Writes shards of ascending id ranges; returns the folder and (shard, file, ids, documents), a row a file."""
    spark = docs.sparkSession
    path = path or fresh_path(spark, "token-files")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, out, done = TaskContext.get().partitionId(), None, []
        for batch in batches:
            for at in range(0, batch.num_rows, 1000):
                keys, texts = (c.slice(at, 1000).to_pylist() for c in batch.columns)
                for a, b, flat, counts in encode_in_parts(tokenizer_path, texts, tail=end_id):
                    if out and out.ids + len(flat) > file_ids:
                        done.append(out.close())
                        out = None
                    out = out or ShardWriter(file_of(path, part, len(done)))
                    out.add(keys[a:b], counts, flat)
        if out:
            done.append(out.close())
        if done:
            ids, n = zip(*done, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in ([part] * len(done), range(len(done)), ids, n)], ["shard", "file", "ids", "docs"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    order = ["doc_id", F.xxhash64("text"), F.monotonically_increasing_id()]  # rows that are equal are dealt out too
    ranged = rows.withColumns({"h": order[1], "m": order[2]}).repartitionByRange(partitions(spark), "doc_id", "h", "m").sortWithinPartitions("doc_id", "h", "m")
    return path, sorted(tuple(r) for r in ranged.select("doc_id", "text").mapInArrow(run, "shard long, file long, ids long, docs long").collect())


def file_of(path: str, shard: int, number: int) -> str:
    return f"{path}/shard-{shard:06d}-{number:05d}.pfr"


def read_token_files(spark: SparkSession, path: str, files: list[tuple[int, int, int, int]]) -> DataFrame:
    """One row per document: doc_id, start (ids of all documents before it), n_tokens, ids (little-endian 32-bit)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, base in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                file = ShardReader(name)
                for a, b, first, ids in file.documents():
                    n = file.counts[a:b]
                    ends = np.cumsum(n)
                    body = pa.Array.from_buffers(pa.binary(), b - a, [None, pa.py_buffer((np.concatenate([[0], ends]) * 4).astype(np.int32)), pa.py_buffer(np.ascontiguousarray(ids, "<u4"))])
                    yield pa.RecordBatch.from_arrays([pa.array(file.keys[a:b], mask=file.void[a:b].astype(bool)), pa.array(base + first + ends - n), pa.array(n), body], ["doc_id", "start", "n_tokens", "ids"])

    kinds = "doc_id long, start long, n_tokens long, ids binary"
    if not files:
        return spark.createDataFrame([], kinds)
    starts = np.cumsum([0, *(ids for _, _, ids, _ in files)]).tolist()
    each = [(file_of(path, shard, number), start) for (shard, number, _, _), start in zip(files, starts, strict=False)]
    return spark.createDataFrame(each, "name string, base long").repartition(min(len(each), 10_000)).mapInArrow(run, kinds)
