"""Near-duplicate embeddings by randomly rotated binary codes with stored correction factors.

A unit vector o of D components is turned by a random orthogonal matrix; the signs of the result are its code: the nearest
corner x of the cube with corners (+-1/sqrt D). Stored beside the code is its alignment a = <x, o>. For another unit vector q,
<x, q> / a is an unbiased estimate of <o, q> over rotations, and its error is z * sqrt((1 - a^2) / a^2 / (D - 1)) * sqrt(1 - <o, q>^2) at
most, but for a share of pairs that z sets (5: under one in a million). So a pair whose estimate is below
t - z * sqrt((1 - a^2) / a^2 / (D - 1)) * sqrt(1 - t^2) cannot reach the threshold t. q itself travels turned and rounded to 8 bits, whose
rounding error is added to the bound. Only the pairs that remain are computed from the stored vectors, in double precision.

* Equal vectors of a label are one point from the start, with their number.
* Candidates share a label and a band of code bits of one of several further rotations. At similarity t a sign differs with
  probability arccos(t) / pi; the number of bands is what makes the chance to miss a pair at the threshold less
  than `miss` (pairs above it are missed less). Bands get a bit longer each time the table doubles.
* A band value that more than `block` points share is split into blocks, and blocks meet block by block in tasks of their own.

Defined cases: null labels, null, empty or zero vectors and vectors with null or non-finite components link with nothing. Vectors
of different lengths never link. Very large and very small components are scaled by a power of two first. Each row is a vector of its own, also when
ids are null or repeat: component_id is the least id that links reach; a component without any id has a null component_id, and one of its rows is kept. An
empty table gives an empty result. Other columns are not read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wavegrid.llm.common import connected_components, durable, lookup_by_key, partitions, row_keys

CODED = "point long, k long, code binary, align float, step float, turned binary"


def rotation(dim: int, seed: int) -> np.ndarray:
    """A random orthogonal matrix; the same on every machine."""
    q, r = np.linalg.qr(np.random.default_rng([dim, seed]).standard_normal((dim, dim)))
    return q * np.sign(np.diag(r))


def encode(unit: np.ndarray, turn: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(code bits packed, alignment, rounding step, turned vectors in steps) of unit vectors."""
    turned = unit @ turn
    signs = np.where(turned >= 0, 1.0, -1.0)
    align = (turned * signs).sum(axis=1) / math.sqrt(unit.shape[1])
    step = np.abs(turned).max(axis=1) / 127
    return np.packbits(turned >= 0, axis=1), align.astype(np.float32), step.astype(np.float32), np.rint(turned / step[:, None]).astype(np.int8)


def may_reach(code: np.ndarray, align: np.ndarray, step: np.ndarray, turned: np.ndarray, threshold: float, z: float) -> np.ndarray:
    """For the codes (rows) against the turned vectors (columns): False where the bound rules a link out."""
    dim = turned.shape[1]
    signs = np.unpackbits(code, axis=1, count=dim).astype(np.float32) * 2 - 1
    estimate = (signs @ (turned.astype(np.float32) * step[:, None]).T) / math.sqrt(dim) / align[:, None]
    error = z * np.sqrt((1 - np.minimum(align, 1) ** 2) / align**2 / max(dim - 1, 1)) * math.sqrt(1 - threshold**2)
    rounding = (math.sqrt(dim) / 2 * step[None, :]) / align[:, None]
    return estimate >= threshold - error[:, None] - rounding - 1e-5


def bands_for(count: int, threshold: float, miss: float) -> tuple[int, int]:
    """(bits of a band, number of bands)."""
    agree = 1 - math.acos(threshold) / math.pi
    bits = max(10, math.ceil(math.log2(max(count, 2))) - 6)
    return bits, math.ceil(math.log(miss) / math.log(1 - agree**bits))


def _banded(bits: int, bands: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        turns: dict[tuple[int, int], np.ndarray] = {}

        def turn(dim: int, i: int) -> np.ndarray:
            if (dim, i) not in turns:
                turns[dim, i] = rotation(dim, i)
            return turns[dim, i]

        for batch in batches:
            points, labels, vectors = batch.column(0).to_numpy(), batch.column(1).to_pylist(), batch.column(2)
            sizes = np.diff(np.array(vectors.offsets))
            for dim in np.unique(sizes).tolist():
                own = np.flatnonzero(sizes == dim)
                unit = vectors.take(pa.array(own)).flatten().to_numpy().reshape(-1, dim).astype(float)
                unit /= np.linalg.norm(unit, axis=1)[:, None]
                code, align, step, turned = encode(unit, turn(dim, 0))
                per = max(1, dim // bits)  # bands of one rotation
                for t in range(bands):
                    part = unit @ turn(dim, 1 + t // per)[:, t % per * bits : (t % per + 1) * bits] >= 0
                    value = np.packbits(part, axis=1)
                    keys = [xxhash.xxh3_64_intdigest(b"%d|%d|" % (dim, t) + str(labels[i]).encode() + b"|" + v.tobytes()) - 2**63 for i, v in zip(own.tolist(), value, strict=True)]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(points[own]), pa.array(keys, pa.int64()), pa.array([c.tobytes() for c in code], pa.binary()), pa.array(align), pa.array(step), pa.array([q.tobytes() for q in turned], pa.binary())],
                        ["point", "k", "code", "align", "step", "turned"])

    return run


def _compared(threshold: float, z: float, tile: int = 1024):
    """Rows sorted by (k, i, j): candidate pairs of each group; i == j: within the block, else between the two."""

    def bucket(t: pa.Table) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        point, side = t["point"].to_numpy(), t["side"].to_numpy()
        code = np.frombuffer(b"".join(t["code"].to_pylist()), np.uint8).reshape(len(point), -1)
        turned = np.frombuffer(b"".join(t["turned"].to_pylist()), np.int8).reshape(len(point), -1)
        align, step = t["align"].to_numpy(), t["step"].to_numpy()
        cross = t["i"][0].as_py() != t["j"][0].as_py()
        left = np.flatnonzero(side == 0) if cross else np.arange(len(point))
        right = np.flatnonzero(side == 1) if cross else left
        for a in range(0, len(left), tile):
            for b in range(0 if cross else a, len(right), tile):
                x, y = left[a : a + tile], right[b : b + tile]
                ok = may_reach(code[x], align[x], step[y], turned[y], threshold, z) & may_reach(code[y], align[y], step[x], turned[x], threshold, z).T
                p, q = np.nonzero(ok)
                p, q = point[x[p]], point[y[q]]
                new = p < q if not cross and a == b else p != q
                yield np.minimum(p, q)[new], np.maximum(p, q)[new]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.Table] = []

        def settle(t: pa.Table) -> Iterator[pa.RecordBatch]:
            if t.num_rows > 1:
                k, i, j = (t[c].to_numpy() for c in ("k", "i", "j"))
                cut = np.flatnonzero((k[1:] != k[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])) + 1
                for a, b in zip([0, *cut.tolist()], [*cut.tolist(), t.num_rows], strict=True):
                    if b - a > 1:
                        for x, y in bucket(t.slice(a, b - a)):
                            yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(y)], ["x", "y"])

        for batch in batches:
            if not batch.num_rows:
                continue
            t = pa.Table.from_batches([batch])
            k, i, j = (t[c].to_numpy() for c in ("k", "i", "j"))
            last = int(np.flatnonzero((k != k[-1]) | (i != i[-1]) | (j != j[-1])).max(initial=-1)) + 1
            if last:
                yield from settle(pa.concat_tables([*held, t.slice(0, last)]))
                held = []
            held.append(t.slice(last))
        if held:
            yield from settle(pa.concat_tables(held))

    return run


def usable(df: DataFrame, label_col: str, vector_col: str):
    v = F.col(vector_col)
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.coalesce(F.col(label_col).isNotNull() & (F.size(v) > 0) & fine & F.exists(v, lambda x: x != 0), F.lit(False))


def scaled(vector_col: str):
    """The vector times a power of two, where its squares would leave the range of doubles."""
    v = F.col(vector_col)
    most = F.array_max(F.transform(v, lambda x: F.abs(x)))
    by = F.pow(F.lit(2.0), F.floor(F.log2(most)))
    return F.when((most > 1e100) | (most < 1e-100), F.transform(v, lambda x: x / by)).otherwise(v)


def embedding_links(df: DataFrame, threshold: float = 0.93, miss: float = 1e-4, z: float = 5.0, block: int = 4096, id_col: str = "vec_id", label_col: str = "label", vector_col: str = "embedding") -> DataFrame:
    """One row per vector: id_col, n_links, component_id, kept."""
    spark = df.sparkSession
    df, key = row_keys(df.select(id_col, label_col, vector_col), id_col, vector_col)
    rows = df.select(F.col(key).alias("id"), F.col(label_col).cast("string").alias("label"), F.col(vector_col).cast("array<double>").alias("v"))
    rows = rows.withColumn("fine", usable(rows, "label", "v")).withColumn("v", F.when(F.col("fine"), scaled("v")).otherwise(F.col("v")))
    rows = rows.withColumn("key", F.when(F.col("fine"), F.sha2(F.concat_ws("|", "label", F.col("v").cast("string")), 256)))
    good = rows.where("key IS NOT NULL")
    points = durable(good.groupBy("key").agg(F.min("id").alias("point"), F.count(F.lit(1)).alias("copies"), F.first("label").alias("label"), F.first("v").alias("v")), "vector-points")
    bits, bands = bands_for(points.count(), threshold, miss)
    coded = durable(points.select("point", "label", "v").mapInArrow(_banded(bits, bands), CODED), "vector-codes")
    crowd = coded.groupBy("k").agg(F.count(F.lit(1)).alias("g")).where(F.col("g") > 1)
    crowd = durable(crowd, "vector-bands")
    met = lookup_by_key(coded, crowd, "k", "g").where("g IS NOT NULL")
    blocks = F.ceil(F.col("g") / block).cast("int")
    met = met.withColumn("blocks", blocks).withColumn("own", F.pmod(F.xxhash64("point"), F.col("blocks")).cast("int"))
    met = met.withColumn("other", F.explode(F.expr("sequence(0, blocks - 1)")))
    met = met.withColumns({"i": F.least("own", "other"), "j": F.greatest("own", "other")}).withColumn("side", F.when(F.col("own") == F.col("i"), 0).otherwise(1))
    met = met.select("k", "i", "j", "side", "point", "code", "align", "step", "turned").repartition(partitions(spark), "k", "i", "j").sortWithinPartitions("k", "i", "j")
    maybe = met.mapInArrow(_compared(threshold, z), "x long, y long").distinct()
    a, b = (points.select(F.col("point").alias(p), F.col("copies").alias(f"c{p}"), F.col("v").alias(f"v{p}")) for p in "xy")
    dot = lambda p, q: F.aggregate(F.zip_with(p, q, lambda s, t: s * t), F.lit(0.0), lambda s, t: s + t)
    cosine = dot("vx", "vy") / (F.sqrt(dot("vx", "vx")) * F.sqrt(dot("vy", "vy")))
    links = durable(maybe.join(a, "x").join(b, "y").where(cosine >= threshold).select("x", "y", "cx", "cy"), "vector-links")
    ends = links.select(F.col("x").alias("point"), F.col("cy").alias("n")).unionByName(links.select(F.col("y").alias("point"), F.col("cx").alias("n")))
    degree = ends.groupBy("point").agg(F.sum("n").alias("far_links"))
    component = connected_components(links.select(F.col("x").alias("a"), F.col("y").alias("b")), "vector-components").withColumnRenamed("id", "point")
    facts = points.select("key", "point", "copies").join(degree, "point", "left").join(component, "point", "left")
    facts = durable(facts.select("key", "copies", (F.col("copies") - 1 + F.coalesce("far_links", F.lit(0))).alias("n_links"), F.coalesce("component", "point").alias("component_id")), "vector-facts")
    found = lookup_by_key(rows.select("id", "key").where("key IS NOT NULL"), facts, "key", "copies").select("id", "n_links", "component_id")
    alone = rows.where("key IS NULL").select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"))
    out = found.unionByName(alone).withColumn("kept", F.col("id") == F.col("component_id"))
    if key == id_col:
        return out.select(F.col("id").alias(id_col), "n_links", "component_id", "kept")
    out = durable(out.join(df.select(F.col(key).alias("id"), F.col(id_col).cast("long").alias("own")), "id"), "numbered-vectors")
    least = durable(out.groupBy("component_id").agg(F.min("own").alias("least"), F.count(F.lit(1)).alias("g")), "component-ids")
    kept = F.when(F.col("least").isNull(), F.col("kept")).otherwise(F.col("own").eqNullSafe(F.col("least")))
    return lookup_by_key(out, least, "component_id", "g").select(F.col("own").alias(id_col), "n_links", F.col("least").alias("component_id"), kept.alias("kept"))
