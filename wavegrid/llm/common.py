"""What the training-data operators share: durable tables, skew-safe lookups, components, word hashes."""

from __future__ import annotations

import uuid

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, or beside the warehouse where that is unset."""
    place = spark.conf.get("spark.checkpoint.dir", None)
    if not place and spark.sparkContext.master.startswith("local["):
        place = "file:///tmp/checkpoints"
    return (place or spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_shared").rstrip("/")


def fresh_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


def durable(df: DataFrame, label: str) -> DataFrame:
    """df written as Parquet in the shared folder and reread: lineage ends there, and no executor holds the only copy."""
    path = fresh_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def durable_at(df: DataFrame, label: str) -> tuple[DataFrame, str]:
    """As durable, with the table's path, for `discard`."""
    path = fresh_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


def discard(spark: SparkSession, path: str) -> None:
    """Deletes a table from which all that was needed has been written to other tables."""
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def ascii_lower(text: Column) -> Column:
    """Lower-cases A to Z and nothing else."""
    return F.translate(text, UPPER, LOWER)


def free_name(df: DataFrame, stem: str) -> str:
    """A column name that df does not have, in any case of letters."""
    taken = {c.lower() for c in df.columns}
    name = stem
    while name.lower() in taken:
        name += "_"
    return name


def row_keys(docs: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, str]:
    """docs with a column of longs that no two rows share, in the order of ids with null ids first, and that column's name.

    Ids that are all there and all differ are the keys (longs: id_col itself). Otherwise the rows are numbered by id, then by a hash of the text, and written once.
    """
    key, tie, salt = (free_name(docs, stem) for stem in ("row_key", "row_tie", "row_salt"))
    own = F.col(id_col).cast("long")
    if not docs.select(own.alias("id")).groupBy("id").count().where("id IS NULL OR count > 1").count():
        return (docs, id_col) if docs.schema[id_col].dataType == T.LongType() else (docs.withColumn(key, own), key)
    order = [F.asc_nulls_first(key), F.asc(tie), F.asc(salt)]  # the salt spreads rows that are equal
    rows = docs.withColumns({key: own, tie: F.xxhash64(F.col(text_col)), salt: F.rand(0)})
    rows = rows.repartitionByRange(partitions(docs.sparkSession), *order).sortWithinPartitions(*order)
    return durable(rows.withColumn(key, F.monotonically_increasing_id()).drop(tie, salt), "row-keys"), key


def lookup_by_key(rows: DataFrame, facts: DataFrame, key: str, weight: str, parts: int = 1000) -> DataFrame:
    """rows left-joined to facts on key (unique in facts), safe when a few keys hold most of the rows.

    weight is a column of facts: how many rows have that key. A key with more than total/parts rows is hot; there
    are fewer than `parts` of these by arithmetic, whatever the data, so that side is broadcast. All other keys
    hold at most total/parts rows and go through an ordinary shuffled join.
    """
    total = facts.agg(F.sum(weight)).first()[0] or 0
    line = max(total // parts, 16)
    hot = facts.where(F.col(weight) > line)
    gains = [c for c in facts.columns if c != key]
    mark = free_name(rows, "hot_mark")
    near = rows.join(F.broadcast(hot.withColumn(mark, F.lit(True))), key, "left")
    done = near.where(F.col(mark)).drop(mark)
    rest = near.where(F.col(mark).isNull()).drop(mark, *gains)
    return done.unionByName(rest.join(facts.where(F.col(weight) <= line), key, "left"))


def connected_components(edges: DataFrame, label: str = "components") -> DataFrame:
    """edges (a, b) of longs to (id, component): the smallest id that links reach; ids without edges do not occur.

    Alternates two steps until the edge set is a star around each smallest id: every vertex first hands its larger
    neighbours to its smallest one, then its smaller ones. Each round is a written table; nothing goes to the driver
    but whether it is done.
    """
    tidy = edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    now = durable(tidy, label)
    while True:
        ends = now.select("u", F.lit(1).alias("up"), F.lit(0).alias("down")).unionByName(now.select(F.col("v").alias("u"), F.lit(0).alias("up"), F.lit(1).alias("down")))
        if ends.groupBy("u").agg(F.sum("up").alias("up"), F.max("down").alias("down")).where("up > 1 or up + down > 1").isEmpty():
            break  # every vertex has one smaller neighbour or none, and those that have one are nobody's
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        root = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(root, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        now = durable(small.unionByName(root.select("u", F.col("m").alias("v"))).distinct(), label)
    roots = now.select(F.col("v").alias("id")).distinct().select("id", F.col("id").alias("component"))
    return now.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(roots)


class WordHasher:
    """64-bit hashes of words as a numpy array; a bounded dictionary spares hashing frequent words again."""

    def __init__(self, limit: int = 1_000_000):
        self.known: dict[bytes, int] = {}
        self.limit = limit

    def __call__(self, words: list[bytes]) -> np.ndarray:
        known = self.known
        found = list(map(known.get, words))
        if None in found:
            if len(known) > self.limit:
                known.clear()
            for i, h in enumerate(found):
                if h is None:
                    w = words[i]
                    h = known.get(w)
                    found[i] = known.setdefault(w, xxhash.xxh3_64_intdigest(w)) if h is None else h
        return np.fromiter(found, np.uint64, len(found))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers whose output bits all depend on all input bits."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def rolling(words: np.ndarray, size: int, odd: int) -> np.ndarray:
    """Hash of each run of `size` consecutive word hashes; runs are joined by doubling, so that it takes few passes."""
    with np.errstate(over="ignore"):
        power, have, out, done, step = odd, words, None, 0, 1
        left = size
        while left:
            if left & 1:
                if out is None:
                    out, done = have, step
                else:
                    n = len(words) - done - step + 1
                    out = out[: max(n, 0)] * np.uint64(power & (2**64 - 1)) + have[done : done + max(n, 0)]
                    done += step
            left >>= 1
            if left:
                n = len(have) - step
                have = have[: max(n, 0)] * np.uint64(power & (2**64 - 1)) + have[step : step + max(n, 0)]
                power, step = power * power % 2**64, step * 2
        return mix(out)


def words_of(text: str | None) -> list[bytes]:
    """Runs of characters other than space and U+0009 to U+000D, as UTF-8."""
    return text.encode().split() if text else []


def crc_of_ids(ids: np.ndarray) -> int:
    import zlib

    return zlib.crc32(np.ascontiguousarray(ids, dtype="<u4").tobytes())


def schema_of(text: str) -> T.StructType:
    return T._parse_datatype_string(text)
