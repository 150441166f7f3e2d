"""Substring deduplication over a log-structured index of window fingerprints.

A window is `window` consecutive words. Of two windows with the same words the one that starts earlier (smaller id,
then smaller start) stays; words covered by a later one go. The work has three parts:

* Index. Each window names an anchor, the 10-word run with the least hash inside it; equal windows name the same anchor
  at the same place, and neighbouring windows share one, so an index of anchors has a sixth of the rows an index of
  windows would have and misses nothing. A batch's anchors are written as one immutable run, bucketed and sorted by
  hash. A new run is merge-joined (bucket to bucket, without a shuffle) with itself and with each historical run;
  anchors seen twice, on either side, are candidates. When more than `fan_in` runs have gathered, they are compacted into one.
* Verification. Only windows whose anchor is a candidate are formed, from the texts, and compared as a whole: by a
  64-bit hash that deals them out and a second, independent 32-bit hash of the same words.
* Removal. Each document gets the starts of its later windows and drops the words they cover.

Hot passages: anchors and windows that repeat within one Arrow batch are settled there and leave it once, so a
passage that stands in a third of all documents has one row per batch, not one per document, in any group.

Defined cases: null and empty texts have no words and are returned with zeros and an empty text. Each row is a document of its
own: null ids come before all others, and rows that share an id are ordered by a hash of their texts (equal ones in any order). An empty
table gives an empty result. Other columns are not read.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wavegrid.llm.common import WordHasher, durable, fresh_path, mix, partitions, rolling, row_keys, words_of

GRAM = 10
ODD_A, ODD_B, ODD_C = 0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9
FIRST, FIRST_OF_MANY, REPEAT = 0, 1, 2


class _Batch:
    """The words of a batch of documents in one row, with the windows that do not cross documents."""

    def __init__(self, hasher: WordHasher, keys: np.ndarray, texts: list[str | None], window: int):
        words = [words_of(t) for t in texts]
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        self.keys, self.sizes = keys, sizes
        self.first = np.cumsum(sizes) - sizes
        self.hashes = hasher([w for ws in words for w in ws])
        self.doc = np.repeat(np.arange(len(sizes)), sizes)
        n = len(self.hashes)
        inside = np.arange(n) - self.first[self.doc]
        self.starts = np.flatnonzero(inside + window <= sizes[self.doc])
        self.window = window
        self.place = inside
        reach = window - GRAM + 1
        if len(self.starts):
            grams = rolling(self.hashes, GRAM, ODD_A)
            view = np.lib.stride_tricks.sliding_window_view(grams, reach)
            self.anchor = np.empty(len(self.starts), np.int64)
            for a in range(0, len(self.starts), 1 << 18):
                part = self.starts[a : a + (1 << 18)]
                self.anchor[a : a + len(part)] = part + view[part].argmin(axis=1)
            self.grams = grams
        else:
            self.anchor, self.grams = np.zeros(0, np.int64), np.zeros(0, np.uint64)


def _in_parts(keys: np.ndarray, texts: list, extra: list | None, most: int = 6_000_000) -> Iterator[tuple]:
    a = 0
    while a < len(texts):
        b, chars = a, 0
        while b < len(texts) and (b == a or chars + len(texts[b] or "") <= most):
            chars += len(texts[b] or "")
            b += 1
        yield keys[a:b], texts[a:b], extra[a:b] if extra is not None else None
        a = b


def _settle(hash_: np.ndarray, check: np.ndarray | None, key: np.ndarray, place: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Order by (hash, check, key, place); marks of rows that begin a group; marks of rows whose group has several (key, place)."""
    order = np.lexsort((place, key, check, hash_) if check is not None else (place, key, hash_))
    h = hash_[order]
    new = np.ones(len(h), bool)
    new[1:] = h[1:] != h[:-1]
    if check is not None:
        c = check[order]
        new[1:] |= c[1:] != c[:-1]
    lead = np.maximum.accumulate(np.where(new, np.arange(len(h)), 0))
    same = (key[order] == key[order][lead]) & (place[order] == place[order][lead])
    return order, new, same


def _anchor_rows(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = WordHasher()
        for batch in batches:
            for keys, texts, _ in _in_parts(batch.column(0).to_numpy(zero_copy_only=False), batch.column(1).to_pylist(), None):
                b = _Batch(hasher, keys, texts, window)
                at = b.anchor[np.concatenate([[True], b.anchor[1:] != b.anchor[:-1]])] if len(b.anchor) else b.anchor
                hash_, key, place = b.grams[at].view(np.int64), keys[b.doc[at]], b.place[at]
                order, new, _ = _settle(hash_, None, key, place)
                size = np.diff(np.append(np.flatnonzero(new), len(order)))
                kind = np.where(new, FIRST, REPEAT).astype(np.int8)
                kind[np.flatnonzero(new)[size > 1]] = FIRST_OF_MANY
                hash_, key, place = hash_[order], key[order], place[order]
                # repeats need no meeting: they are dealt out by their own place, so no bucket is hot
                own = mix(key.view(np.uint64) * np.uint64(ODD_B) + place.astype(np.uint64)).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.where(kind == REPEAT, own, hash_)), pa.array(hash_, mask=kind != REPEAT), pa.array(key), pa.array(place.astype(np.int32)), pa.array(kind)], ["b", "k", "id", "place", "kind"])

    return run


class WindowIndex:
    """Immutable sorted runs of anchors, and the anchors found to repeat so far."""

    def __init__(self, spark: SparkSession, window: int = 20, fan_in: int = 4, buckets: int | None = None):
        if window < GRAM:
            raise ValueError(f"a window has at least {GRAM} words")
        self.spark, self.window, self.fan_in = spark, window, fan_in
        self.buckets = buckets or partitions(spark)
        self.runs: list[str] = []
        self.found: list[DataFrame] = []

    def _write_run(self, rows: DataFrame) -> str:
        name = f"anchor_run_{uuid.uuid4().hex}"
        dealt = rows.repartition(self.buckets, "b")
        dealt.write.bucketBy(self.buckets, "b").sortBy("b").option("compression", "zstd").option("path", fresh_path(self.spark, "anchor-run")).format("parquet").saveAsTable(name)
        return name

    def add(self, docs: DataFrame) -> DataFrame:
        """Indexes a batch (id, text); returns its own and the historical anchors that repeat: k, id, place."""
        rows = docs.mapInArrow(_anchor_rows(self.window), "b long, k long, id long, place int, kind byte")
        name = self._write_run(rows)
        run = self.spark.table(name)
        cols = (F.coalesce("k", "b").alias("k"), "id", "place")  # a first row's hash is its bucket key
        keys = run.where(F.col("kind") < REPEAT)
        often = keys.withColumn("n", F.expr("count(1) over (partition by b)"))
        found = run.where(F.col("kind") == REPEAT).select(*cols).unionByName(often.where((F.col("n") > 1) | (F.col("kind") == FIRST_OF_MANY)).select(*cols))
        for old in self.runs:
            past = self.spark.table(old).where(F.col("kind") < REPEAT)
            found = found.unionByName(keys.join(past.select("b"), "b", "left_semi").select(*cols)).unionByName(past.join(keys.select("b"), "b", "left_semi").select(*cols))
        found = durable(found, "repeated-anchors")
        self.found.append(found)
        self.runs.append(name)
        if len(self.runs) > self.fan_in:
            self.compact()
        return found

    def compact(self) -> None:
        """Merges all runs into one; the old ones are dropped once the new one is whole."""
        merged = self.spark.table(self.runs[0])
        for name in self.runs[1:]:
            merged = merged.unionByName(self.spark.table(name))
        new = self._write_run(merged)
        for name in self.runs:
            self.spark.sql(f"DROP TABLE IF EXISTS {name}")
        self.runs = [new]

    def repeated(self, found: DataFrame | None = None) -> DataFrame:
        """Anchors (id, places) to verify: all that repeat, or those that share an anchor with `found`."""
        all_ = self.found[0]
        for f in self.found[1:]:
            all_ = all_.unionByName(f)
        if found is not None:
            all_ = all_.join(found.select("k").distinct(), "k", "left_semi")
        return all_.groupBy("id").agg(F.collect_set("place").alias("places"))


def _window_rows(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = WordHasher()
        for batch in batches:
            for keys, texts, places in _in_parts(batch.column(0).to_numpy(zero_copy_only=False), batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                b = _Batch(hasher, keys, texts, window)
                wanted = np.zeros(len(b.hashes) + 1, bool)
                for first, own in zip(b.first.tolist(), places, strict=True):
                    if own:
                        wanted[first + np.array(own)] = True
                at = b.starts[wanted[b.anchor]]
                if len(at):
                    hash_ = rolling(b.hashes, window, ODD_B)[at].view(np.int64)
                    check = (rolling(mix(b.hashes), window, ODD_C)[at] >> np.uint64(32)).astype(np.uint32).view(np.int32)
                else:
                    hash_, check = np.zeros(0, np.int64), np.zeros(0, np.int32)
                key, place = keys[b.doc[at]], b.place[at]
                order, new, same = _settle(hash_, check, key, place)
                lead = order[new]
                later = np.sort(order[~same])  # in document order again: neighbours become one range
                if len(later):
                    cut = np.ones(len(later), bool)
                    cut[1:] = (at[later][1:] != at[later][:-1] + 1) | (b.doc[at[later]][1:] != b.doc[at[later]][:-1])
                    begin = later[cut]
                    length = np.diff(np.append(np.flatnonzero(cut), len(later)))
                else:
                    begin, length = later, later
                own = mix(key[begin].view(np.uint64) * np.uint64(ODD_A) + place[begin].astype(np.uint64)).view(np.int64)
                cols = [np.concatenate(x) for x in (
                    (hash_[lead], own), (check[lead], np.zeros(len(begin), np.int32)), (key[lead], key[begin]), (place[lead].astype(np.int32), place[begin].astype(np.int32)),
                    (np.zeros(len(lead), np.int32), length.astype(np.int32)))]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["w", "v", "id", "place", "run"])

    return run


def _removal(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, gone, kept = [], [], []
            for text, spans in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                words = words_of(text)
                n.append(len(words))
                if spans:
                    step = np.zeros(len(words) + 1, np.int64)
                    for s in spans:
                        step[s["place"]] += 1
                        step[s["place"] + s["run"] - 1 + window] -= 1
                    stay = np.cumsum(step[:-1]) == 0
                    gone.append(int(len(words) - stay.sum()))
                    words = [w for w, k in zip(words, stay.tolist(), strict=True) if k]
                else:
                    gone.append(0)
                kept.append(b" ".join(words).decode())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string())], ["id", "n_words", "n_removed", "kept_text"])

    return run


def later_windows(placed: DataFrame, anchors: DataFrame, window: int) -> DataFrame:
    """(id, spans): the starts of windows that also start earlier, as runs of neighbouring starts."""
    formed = placed.join(anchors, "id").select("id", "text", "places").mapInArrow(_window_rows(window), "w long, v int, id long, place int, run int")
    ranked = formed.withColumn("r", F.expr("rank() over (partition by w, v order by id, place)"))
    later = ranked.where((F.col("run") > 0) | (F.col("r") > 1)).select("id", F.struct("place", F.greatest("run", F.lit(1)).alias("run")).alias("span"))
    return later.groupBy("id").agg(F.collect_list("span").alias("spans"))


def substring_dedup(docs: DataFrame, window: int = 20, batches: int = 2, fan_in: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id_col, n_words, n_removed, kept_text (kept words joined by one space).

    The table is loaded as `batches` batches of ascending ids, as it would be over time.
    """
    spark = docs.sparkSession
    keyed, key = row_keys(docs.select(F.col(id_col).cast("long").alias("own"), F.col(text_col).alias("text")), "own", "text")
    own = "id" if key == "own" else "own"  # one column less to shuffle where ids are the keys
    # keys are never null; where Spark knows, both joins below read one exchange of the texts
    rows = keyed.select(F.coalesce(F.col(key), F.lit(0)).alias("id"), "text", *(["own"] if own == "own" else []))
    bounds = rows.approxQuantile("id", [i / batches for i in range(1, batches)], 0.01) if batches > 1 else []
    index, low = WindowIndex(spark, window, fan_in), None
    for high in [*sorted({int(b) for b in bounds}), None]:
        part = rows if low is None else rows.where(F.col("id") >= low)
        index.add((part if high is None else part.where(F.col("id") < high)).select("id", "text"))
        low = high
    placed = rows.repartition(partitions(spark), "id")
    spans = later_windows(placed, index.repeated(), window)
    out = placed.join(spans, "id", "left").select(own, "text", "spans").mapInArrow(_removal(window), "id long, n_words long, n_removed long, kept_text string")
    return out.select(F.col("id").alias(id_col), "n_words", "n_removed", "kept_text")
