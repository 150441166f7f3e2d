"""Exact self-join of documents by Jaccard distance of their word shingles, as a metric-space join.

Distance is 1 - |A n B| / |A u B|, a metric. Two documents link when it is at most eps.

* Copies first: documents with equal sets become one point.
* What no ball of radius eps can reach leaves. All shingles have an order (rare words before frequent ones, by counts over all documents, then
  by hash). A point shows its first floor(eps n) + L shingles; linked points must show at least min(L) of the same ones. So points
  that share fewer with all others together are done. The others are joined into groups (connected components): in pairs that both show a shingle
  with few others and could share enough, and, where they share none of these, by shingles that more than FEW points show, if these alone
  could be enough. All links lie within groups.
* Large groups are divided by a metric-space join. First once by the same rule with exact counts within the group, where a point
  with more than floor(eps n) shingles of its own is done. Then by pivots: points of the group, with exact distances to all of its points.
  Each point belongs to the region of its nearest pivot, or, if that is further than `reach`, to the outer region. By the
  triangle inequality a point x has links into the region of pivot p only if d(x, p) <= min(least distance of x + 2 eps, reach + eps), and
  into the outer region only if its least distance is above reach - eps; it is replicated there. Regions are groups of the
  next round. Pivots leave, as all their links are known, and so do regions whose points all hang on one pivot.
* Groups of at most `leaf` points, and regions that pivots no longer divide (in blocks, two blocks a task), are compared exactly: local counts rule out
  points, the others meet in products of their membership matrices. Only a spanning forest of the links leaves a task.

Shingles are 64-bit hashes, sets are equal when 128-bit digests of these are; everything else is exact, whatever the counts.

Defined cases: words are runs of characters other than space and U+0009 to U+000D, A to Z lower-cased. Fewer words than
`size`: the whole sequence is one shingle. Null and empty texts have no shingles and link with nothing. Very long texts are used
whole. Each row is a document of its own, also when ids are null or repeat: component_id is the least id among the rows
that links reach, null if none has an id; null ids are returned as null. An empty table gives an empty result. Other columns are not read.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wavegrid.llm.common import WordHasher, connected_components, discard, durable, durable_at, lookup_by_key, mix, partitions, rolling, row_keys

ODD = 0x9E3779B97F4A7C15
BINS = 18  # bits of a word's hash by which words are counted: at most 2**18 counts, whatever the data
CROWD = 16  # shingles that more than 2**CROWD documents could share are dealt out by document too
FEW = 64  # pairs of points are counted for shingles that at most so many points show
FREQUENT = 1 << 14  # fewer shingles than so many are looked up in a table that all tasks have: those with more than this part of all occurrences
LEAF_WORDS = 1 << 20  # elements of all sets of a block


class Shingler:
    """Sorted distinct shingle hashes of texts."""

    def __init__(self, size: int):
        self.size, self.hasher = size, WordHasher(400_000)

    def __call__(self, text: str | None) -> np.ndarray:
        return np.unique(self.windows(text)[0])

    def windows(self, text: str | None) -> tuple[np.ndarray, np.ndarray, int]:
        """(hashes of all shingles in place, hashes of the words, words in a shingle)."""
        words = text.encode().lower().split() if text else []
        if not words:
            return np.zeros(0, np.uint64), np.zeros(0, np.uint64), 1
        hashes = self.hasher(words)
        size = min(self.size, len(words))
        return rolling(hashes, size, ODD + 2 * (self.size - size)), hashes, size


def word_weights(rows: DataFrame) -> np.ndarray:
    """For each bin of word hashes 16 log2(occurrences + 1), over all texts; bins only ever count too much."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, seen = np.zeros(1 << BINS, np.int64), Counter()

        def flush() -> None:
            at = np.fromiter((xxhash.xxh3_64_intdigest(w) >> (64 - BINS) for w in seen), np.int64, len(seen))
            np.add.at(counts, at, np.fromiter(seen.values(), np.int64, len(seen)))
            seen.clear()

        for batch in batches:
            for text in batch.column(0):
                if (text := text.as_py()) is not None:
                    seen.update(text.encode().lower().split())
                    if len(seen) > 200_000:
                        flush()
        flush()
        at = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(counts[at])], ["bin", "n"])

    found = rows.select("text").mapInArrow(run, "bin int, n long").groupBy("bin").agg(F.sum("n").alias("n")).toPandas()
    out = np.zeros(1 << BINS, np.float64)
    out[found["bin"].to_numpy(np.int64)] = found["n"].to_numpy(np.float64)
    return np.rint(16 * np.log2(out + 1)).astype(np.uint16)


def needed(n: int, keep_per_100: int) -> int:
    """Least number of common elements of a set of n with any set that it links with."""
    return -(-n * keep_per_100 // 100)


def shares(n: int, keep_per_100: int) -> int:
    """L of a set of n."""
    need = needed(n, keep_per_100)
    return min(4 + (n - need) // 4, need)


def _points(size: int, keep_per_100: int, weights):
    """Per document its set's size and digest, the shingles it shows, those of them that a crowd may share, and how many must be shared."""
    crowd = 16 * CROWD * size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, weight, least = Shingler(size), weights.value, {}
        for batch in batches:
            for a in range(0, batch.num_rows, 500):
                ids, texts = batch.column(0).slice(a, 500), batch.column(1).slice(a, 500).to_pylist()
                n, nodes, shown, crowded = [], [], [], []
                for text in texts:
                    every, words, own = shingler.windows(text)
                    hashes = np.unique(every)
                    m = len(hashes)
                    n.append(m)
                    nodes.append(xxhash.xxh3_128_digest(hashes.tobytes()) if m else None)
                    some = many = hashes[:0]
                    if m and m * 100 >= (m + 1) * keep_per_100:  # a different set can be near enough
                        ends = np.concatenate([np.zeros(1, np.uint64), np.cumsum(weight[(words >> np.uint64(64 - BINS)).astype(np.int64)], dtype=np.uint64)])
                        order = ((ends[own:] - ends[:-own]) << np.uint64(48)) | (every >> np.uint64(16))
                        first = np.unique(order)
                        last = first[min(m - needed(m, keep_per_100) + shares(m, keep_per_100), len(first)) - 1]
                        pick = order <= last
                        often = pick & (order >= np.uint64(crowd << 48))
                        some, many = np.unique(every[pick & ~often]), np.unique(every[often])
                    shown.append(some)
                    crowded.append(many)
                    if m not in least:
                        least[m] = shares(needed(m, keep_per_100), keep_per_100)
                lists = [pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum([len(x) for x in xs])]).astype(np.int32)), pa.array(np.concatenate([np.zeros(0, np.uint64), *xs]).view(np.int64))) for xs in (shown, crowded)]
                yield pa.RecordBatch.from_arrays([ids, pa.array(n, pa.int64()), pa.array(nodes, pa.binary()), *lists, pa.array([least[m] for m in n], pa.int32())], ["id", "n", "node", "shown", "crowded", "least"])

    return run


def _bits(ids: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Two places of each id in a bitmap of `size` bits (a power of two)."""
    h = mix(ids.view(np.uint64))
    return (h & np.uint64(size - 1)).astype(np.int64), ((h >> np.uint64(32)) & np.uint64(size - 1)).astype(np.int64)


def id_filter(ids: DataFrame, count: int, most: int = 1 << 27) -> np.ndarray:
    """A bitmap that has every id of `ids` (column id) and few others; at most 16 MB whatever the data: past that it lets more through."""
    size = min(most, 1 << max(16, (24 * count).bit_length()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            places = np.unique(np.concatenate(_bits(batch.column(0).to_numpy(), size)))
            word, bit = places >> 6, np.uint64(1) << (places & 63).astype(np.uint64)
            cut = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]])) if len(word) else word
            bits = np.bitwise_or.reduceat(bit, cut) if len(word) else bit
            yield pa.RecordBatch.from_arrays([pa.array(word[cut]), pa.array(bits.view(np.int64))], ["word", "bits"])

    out = np.zeros(size >> 6, np.uint64)
    rows = ids.select("id").mapInArrow(run, "word long, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits")).toPandas()
    out[rows["word"].to_numpy(np.int64)] = rows["bits"].to_numpy(np.int64).view(np.uint64)
    return out


def _sets(size: int, wanted):
    """The sets of documents that the bitmap has; others end here, so that no text is shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, bitmap = Shingler(size), wanted.value
        for batch in batches:
            ids = batch.column(0).to_numpy()
            places = _bits(ids, len(bitmap) << 6)
            pick = np.flatnonzero(np.logical_and(*(((bitmap[p >> 6] >> (p & 63).astype(np.uint64)) & np.uint64(1)).astype(bool) for p in places)))
            texts = batch.column(1)
            for a in range(0, len(pick), 500):
                own = pick[a : a + 500]
                sets = [shingler(texts[i].as_py()) for i in own.tolist()]
                ends = np.concatenate([[0], np.cumsum(np.fromiter(map(len, sets), np.int64, len(sets)))]).astype(np.int32)
                flat = np.concatenate([np.zeros(0, np.uint64), *sets]).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(ids[own]), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))], ["id", "shingles"])

    return run


def _linked(sets: list[np.ndarray], keep_per_100: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(members, their first one) of the components of two and more among sets, by exact comparison."""
    n = np.fromiter(map(len, sets), np.int64, len(sets))
    need = -(-n * keep_per_100 // 100)
    _, at = np.unique(np.concatenate(sets), return_inverse=True)
    own, alive = np.repeat(np.arange(len(sets)), n), n > 0
    while True:  # elements that no other set has can't be common
        count = np.bincount(at[alive[own]], minlength=int(at.max(initial=0)) + 1)
        still = alive & (np.bincount(own, weights=count[at] > 1, minlength=len(sets)) >= need)
        if (still == alive).all():
            break
        alive = still
    points = np.flatnonzero(alive)
    if len(points) < 2:
        return
    keep = alive[own] & (count[at] > 1)
    row, col = (np.cumsum(alive) - 1)[own[keep]], np.unique(at[keep], return_inverse=True)[1]
    order = np.argsort(col, kind="stable")
    row, col = row[order], col[order]
    common = np.zeros((len(points), len(points)), np.float32)
    width = 1 + int(col.max())
    for a in range(0, width, 4096):
        lo, hi = np.searchsorted(col, [a, a + 4096])
        part = np.zeros((len(points), min(4096, width - a)), np.float32)
        part[row[lo:hi], col[lo:hi] - a] = 1
        common += part @ part.T
    common = common.astype(np.int64)
    link = common * 100 >= (n[points][:, None] + n[points][None, :] - common) * keep_per_100
    left = np.ones(len(points), bool)
    for i in range(len(points)):
        if left[i]:
            reached, front = np.zeros(len(points), bool), np.zeros(len(points), bool)
            front[i] = True
            while front.any():
                reached |= front
                front = link[front].any(axis=0) & ~reached
            left &= ~reached
            if reached.sum() > 1:
                yield points[reached], points[i]


def _compared(keep_per_100: int):
    """Rows sorted by (grp, i, j): the links' spanning forest of each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.Table] = []

        def settle(t: pa.Table) -> Iterator[pa.RecordBatch]:
            keys = [t[c].to_numpy() for c in ("grp", "i", "j")]
            cut = np.flatnonzero(np.any([k[1:] != k[:-1] for k in keys], axis=0)) + 1 if t.num_rows > 1 else []
            ids, lists = t["id"].to_numpy(), t["shingles"].combine_chunks()
            flat, ends = lists.values.to_numpy(), lists.offsets.to_numpy()
            one, other = [], []
            for a, b in zip([0, *cut], [*cut, t.num_rows], strict=True):
                if b - a > 1:
                    for members, first in _linked([flat[ends[x] : ends[x + 1]] for x in range(a, b)], keep_per_100):
                        one.append(ids[a + members[members != first]])
                        other.append(np.full(len(members) - 1, ids[a + first]))
            none = np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([none, *one])), pa.array(np.concatenate([none, *other]))], ["a", "b"])

        for batch in batches:
            if batch.num_rows:
                t = pa.Table.from_batches([batch])
                k, i, j = (t[c].to_numpy() for c in ("grp", "i", "j"))
                last = int(np.flatnonzero((k != k[-1]) | (i != i[-1]) | (j != j[-1])).max(initial=-1)) + 1
                if last:
                    yield from settle(pa.concat_tables([*held, t.slice(0, last)]))
                    held = []
                held.append(t.slice(last))
        if held:
            yield from settle(pa.concat_tables(held))

    return run


def _stars(rows: DataFrame, key: str) -> DataFrame:
    """rows (key, id): links (a, b) of each key's points to its least one."""
    hubs = durable(rows.groupBy(key).agg(F.min("id").alias("hub"), F.count(F.lit(1)).alias("g")).where("g > 1"), "region-hubs")
    return lookup_by_key(rows, hubs, key, "g").where("hub < id").select(F.col("hub").alias("a"), F.col("id").alias("b"))


def _split(frequent):
    """(id, keys) to the keys that the table `frequent` has, with their counts in the order of these, and the others."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, counts, order = frequent.value  # by key; order: the places by (count, key)
        rank = np.argsort(order)
        for batch in batches:
            flat, lengths = batch.column(1).flatten().to_numpy(), batch.column(1).value_lengths().to_numpy()
            row, at = np.repeat(np.arange(len(lengths)), lengths), np.searchsorted(keys, flat)
            known = at < len(keys)
            known[known] = keys[at[known]] == flat[known]
            ends = [pa.array(np.concatenate([[0], np.cumsum(np.bincount(row[x], minlength=len(lengths)))]).astype(np.int32)) for x in (known, ~known)]
            own = order[rank[at[known]][np.lexsort((rank[at[known]], row[known]))]]
            often = pa.StructArray.from_arrays([pa.array(counts[own]), pa.array(keys[own])], ["g", "k"])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(ends[0], often), pa.ListArray.from_arrays(ends[1], pa.array(flat[~known]))], ["id", "often", "rare"])

    return run


def _with_counts(rows: DataFrame, counts: DataFrame, parts: int = 1000) -> DataFrame:
    """rows (k, ...) whose k counts (k, g, the rows that have it) has, with g. As `lookup_by_key`, but each row meets one of the two tables only."""
    line = max((counts.agg(F.sum("g")).first()[0] or 0) // parts, FEW)
    hot = counts.where(F.col("g") > line)
    often = F.col("k").isin([x.k for x in hot.select("k").collect()])
    return rows.where(often).join(F.broadcast(hot), "k").unionByName(rows.where(~often).join(counts.where(F.col("g") <= line), "k"))


def _by_frequency(points: DataFrame, counts: DataFrame) -> DataFrame:
    """points (id, keys): per id those of its keys that counts (k, g, the points that have it) has, as an array `common` of (g, k) in that order.

    Near copies share most of their keys. Keys that many points have are looked up within the points' lists, in a table that goes to all tasks (fewer
    than FREQUENT rows by arithmetic); only rarer ones become rows of a join.
    """
    spark = points.sparkSession
    line = max((counts.agg(F.sum("g")).first()[0] or 0) // FREQUENT, FEW)
    table = counts.where(F.col("g") > line).select("k", "g").toPandas().sort_values("k")
    keys, g = (table[c].to_numpy(np.int64) for c in "kg")
    parts = points.select("id", "keys").mapInArrow(_split(spark.sparkContext.broadcast((keys, g, np.lexsort((keys, g))))), "id long, often array<struct<g: long, k: long>>, rare array<long>")
    parts = durable(parts, "split-shingles")
    rare = parts.select("id", F.explode("rare").alias("k")).join(counts.where(F.col("g") <= line).select("k", "g"), "k")
    rare = rare.groupBy("id").agg(F.array_sort(F.collect_list(F.struct("g", "k"))).alias("found"))
    return parts.join(rare, "id", "left").select("id", F.when(F.col("found").isNull(), F.col("often")).otherwise(F.concat("found", "often")).alias("common"))


def _could_link(rows: DataFrame) -> DataFrame:
    """rows (k, id, least, g): links (a, b) that join all points which share enough to be linked.

    Of keys that at most FEW points show, pairs are counted. A pair shares these keys and at most as many others as the one of both with fewer of them shows.
    Linked points without such a key share enough of the other keys alone: at least `least` of each point's, one of which is in both points' first
    more - least + 1 (rarest first). So points that show fewer are not joined by them, and the rest by these only.
    """
    few = rows.where(F.col("g") <= FEW).groupBy("k").agg(F.array_sort(F.collect_list(F.struct("id", "least"))).alias("p"))
    few = few.groupBy("p").agg(F.count(F.lit(1)).alias("w"))  # near copies show many shingles to the same points
    pairs = few.select("w", F.explode(F.expr(f"flatten(transform(p, (x, i) -> transform(slice(p, i + 2, {FEW}), y -> struct(x.id as a, y.id as b, greatest(x.least, y.least) as need))))")).alias("e"))
    pairs = durable(pairs.groupBy("e.a", "e.b").agg(F.sum("w").alias("s"), F.max("e.need").alias("need")), "sharing-pairs")
    rest = rows.where(F.col("g") > FEW)
    able = durable(rest.groupBy("id").agg(F.count(F.lit(1)).alias("more")), "crowd-points")
    rest = rest.withColumns({"more": F.expr("count(1) over (partition by id)"), "r": F.expr("row_number() over (partition by id order by g, k)")})
    rest = durable(rest.where("more >= least and r <= more - least + 1").select("k", "id"), "crowd-shingles")
    for end in "ab":
        pairs = pairs.join(able.select(F.col("id").alias(end), F.col("more").alias(f"more_{end}")), end, "left")
    pairs = pairs.where("s + if(more_a is null or more_b is null, 0, least(more_a, more_b)) >= need").select("a", "b")
    return pairs.unionByName(_stars(rest, "k"))


def _sharing(points: DataFrame) -> DataFrame:
    """Groups (id, grp) of points by the shingles that they show; points that share too few are left out."""
    spark = points.sparkSession
    first = points.where("node IS NOT NULL AND size(shown) + size(crowded) > 0").groupBy("node").agg(F.min("id").alias("id"), F.first("shown").alias("shown"), F.first("crowded").alias("crowded"), F.first("least").alias("least"))
    each = F.concat(F.transform("shown", lambda k: F.struct(k.alias("k"), F.lit(False).alias("hot"))), F.transform("crowded", lambda k: F.struct(k.alias("k"), F.lit(True).alias("hot"))))
    rows = first.select("id", "least", F.explode(each).alias("e")).select("id", "least", "e.k", F.when(F.col("e.hot"), F.col("id")).alias("spread"))
    rows = rows.repartition(partitions(spark), "k", "spread").withColumn("g", F.expr("count(1) over (partition by k, spread)"))
    rows = rows.where("g > 1 OR spread IS NOT NULL").select("k", "id", "least")
    enough = F.expr("count(1) over (partition by id)")
    rows = durable(rows.withColumn("m", enough).where("m >= least").select("k", "id", "least"), "shown-shingles")
    again = durable(rows.groupBy("k").agg(F.count(F.lit(1)).alias("g")).where("g > 1"), "shared-regions")
    rows = _with_counts(rows, again)
    rows = durable(rows.withColumn("m", enough).where("m >= least").select("k", "id", "least", "g"), "shared-shingles")
    return connected_components(_could_link(rows), "sharing").withColumnRenamed("component", "grp")


def _sized(rows: DataFrame, leaf: int) -> DataFrame:
    """Per group its points, and the number of blocks that it takes to compare it."""
    size = rows.groupBy("grp").agg(F.count(F.lit(1)).alias("g"), F.sum(F.size("shingles")).alias("words"))
    blocks = F.ceil(F.greatest(F.col("g") / leaf, F.col("words") / LEAF_WORDS)).cast("int")
    return durable(size.where("g > 1").withColumn("blocks", blocks), "group-sizes")


def _compare(rows: DataFrame, keep_per_100: int) -> DataFrame:
    """rows (grp, id, shingles, blocks): spanning forest of the links within groups; groups of several blocks meet block by block."""
    rows = rows.withColumn("own", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.expr("sequence(0, blocks - 1)")))
    rows = rows.select("grp", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "id", "shingles")
    rows = rows.repartition(partitions(rows.sparkSession), "grp", "i", "j").sortWithinPartitions("grp", "i", "j")
    return rows.mapInArrow(_compared(keep_per_100), "a long, b long")


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """How many rows have each key, batch by batch; column 1 has each row's keys."""
    for batch in batches:
        keys, g = np.unique(batch.column(1).flatten().to_numpy(), return_counts=True)
        yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(g)], ["k", "g"])


def _by_local_counts(rows: DataFrame, keep_per_100: int) -> DataFrame:
    """rows (grp, id, shingles) in smaller groups: points that can share enough within their group, joined by their rarest common shingles there."""
    keyed = durable(rows.select("id", F.transform("shingles", lambda k: F.xxhash64("grp", k)).alias("keys")), "local-keys")
    count = durable(keyed.mapInArrow(_counted, "k long, g long").groupBy("k").agg(F.sum("g").alias("g")).where("g > 1"), "local-counts")
    each = rows.select("id", F.size("shingles").alias("n")).join(_by_frequency(keyed, count), "id").withColumn("m", F.size("common"))
    spare = F.expr(f"cast(n - (cast(n as long) * {keep_per_100} + 99) div 100 as int)")  # elements that may be missing
    show = each.withColumn("show", spare + 1 - (F.col("n") - F.col("m"))).where("show > 0 AND m > 0")
    shown = durable(show.select("id", F.explode(F.expr("slice(common, 1, show)")["k"]).alias("k")), "local-shingles")
    return rows.drop("grp").join(connected_components(_stars(shown, "k"), "sharing").withColumnRenamed("component", "grp"), "id")


def _by_pivots(rows: DataFrame, keep_per_100: int, pivots: int, reach: float, turn: int) -> tuple[DataFrame, DataFrame]:
    """rows (grp, id, shingles) to (regions as rows of new groups with `was`, the size of the group they come from; links of the pivots)."""
    eps = 1 - keep_per_100 / 100 + 1e-9
    order = "row_number() over (partition by grp{} order by xxhash64(id, %d), id)" % turn
    some = rows.select("grp", "id").withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(64)))
    some = some.withColumn("r", F.expr(order.format(", salt"))).where(F.col("r") <= pivots).withColumn("r", F.expr(order.format(""))).where(F.col("r") <= pivots)
    some = some.join(rows.select("grp", "id", "shingles"), ["grp", "id"]).groupBy("grp").agg(F.sort_array(F.collect_list(F.struct("id", "shingles"))).alias("pivots"))
    met = rows.join(durable(some, "group-pivots"), "grp")
    common = F.transform("pivots", lambda p: F.size(F.array_intersect(F.col("shingles"), p["shingles"])))
    met = met.withColumn("common", common).withColumn("union", F.zip_with("pivots", "common", lambda p, c: F.size(p["shingles"]) + F.size("shingles") - c))
    met = met.withColumn("pivots", F.col("pivots")["id"]).withColumn("far", F.zip_with("common", "union", lambda c, u: 1 - c / u))
    hit = F.filter(F.zip_with("pivots", F.zip_with("common", "union", lambda c, u: c * 100 >= u * keep_per_100), lambda p, yes: F.when(yes, p)), lambda p: p.isNotNull())
    met = durable(met.withColumn("near", hit).select("grp", "id", "shingles", "was", "pivots", "far", "near", F.array_min("far").alias("d")), "pivot-distances")
    links = met.select("id", F.explode("near").alias("b")).where("id <> b").select(F.col("id").alias("a"), "b")
    rest = met.where(~F.array_contains("pivots", F.col("id"))).withColumn("c", F.coalesce(F.array_min("near"), "id"))
    inside = F.least(F.col("d") + 2 * eps, F.lit(reach + eps))
    cells = F.filter(F.transform("far", lambda x, j: F.when(x <= inside, j)), lambda j: j.isNotNull())
    cells = F.when(F.col("d") > reach - eps, F.concat(cells, F.array(F.lit(-1)))).otherwise(cells)
    rest = rest.select("id", "shingles", "was", "c", "grp", F.explode(cells).alias("cell")).withColumn("grp", F.xxhash64("grp", "cell", F.lit(turn))).drop("cell")
    mixed = rest.groupBy("grp").agg(F.min("c").alias("lo"), F.max("c").alias("hi"), F.count(F.lit(1)).alias("g")).where("lo < hi")
    rest = lookup_by_key(rest, durable(mixed.select("grp", "g"), "mixed-regions"), "grp", "g").where("g IS NOT NULL")
    return rest.select("grp", "id", "shingles", "was"), links


def jaccard_links(rows: DataFrame, groups: DataFrame, size: int, keep_per_100: int, leaf: int, pivots: int, reach: float) -> DataFrame:
    """Spanning links (a, b) of the points in groups (id, grp); rows has all texts by id."""
    spark = rows.sparkSession
    groups = durable(groups, "point-groups")
    bitmap = spark.sparkContext.broadcast(id_filter(groups, groups.count()))
    sets = rows.mapInArrow(_sets(size, bitmap), "id long, shingles array<long>")
    now, whole = durable_at(sets.join(groups, "id"), "point-sets")
    links, turn = None, 0
    while True:
        sized = _sized(now, leaf)
        now = lookup_by_key(now.drop("g", "words", "blocks"), sized, "grp", "g").where("g IS NOT NULL")
        done = F.col("blocks") == 1
        if turn > 1:  # pivots do not divide these any more
            done = done | (F.col("g") > 0.5 * F.col("was"))
        found = durable(_compare(now.where(done), keep_per_100), "compared-links")
        links = found if links is None else links.unionByName(found)
        small = sized.where("blocks > 1").isEmpty()
        rest = None if small else durable(now.where(~done), "large-groups")
        if whole:
            discard(spark, whole)  # links and large groups are tables of their own now
            whole = None
        if small:
            return links
        now = rest
        if now.isEmpty():
            return links
        if not turn:
            now = durable(_by_local_counts(now.select("grp", "id", "shingles"), keep_per_100), "local-groups")
            now = now.withColumn("was", F.lit(None).cast("long"))
        else:
            now, known = _by_pivots(now.select("grp", "id", "shingles", F.col("g").alias("was")), keep_per_100, pivots, reach, turn)
            now, links = durable(now, "pivot-regions"), links.unionByName(known)
        turn += 1


def jaccard_components(docs: DataFrame, size: int = 3, keep_per_100: int = 90, leaf: int = 1024, pivots: int = 6, reach: float = 0.5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id_col, n_shingles, component_id; links at a Jaccard similarity of keep_per_100 / 100 or more."""
    spark = docs.sparkSession
    docs, key = row_keys(docs.select(id_col, text_col), id_col, text_col)
    rows = docs.select(F.col(key).alias("id"), F.col(text_col).alias("text"))
    weights = spark.sparkContext.broadcast(word_weights(rows))
    points = durable(rows.mapInArrow(_points(size, keep_per_100, weights), "id long, n long, node binary, shown array<long>, crowded array<long>, least int"), "shingle-points")
    links = jaccard_links(rows, _sharing(points), size, keep_per_100, leaf, pivots, reach)
    component = connected_components(links, "joined").withColumnRenamed("id", "rep")
    classes = points.where("node IS NOT NULL").groupBy("node").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("copies"))
    whole = classes.join(component, "rep", "left").select("node", F.coalesce("component", "rep").alias("component"), "copies")
    out = lookup_by_key(points.select("id", "n", "node"), durable(whole, "class-components"), "node", "copies")
    out = out.select(F.col("id").alias(key), F.col("n").alias("n_shingles"), F.coalesce("component", "id").alias("component_id"))
    if key == id_col:
        return out
    out = durable(out.join(docs.select(key, id_col), key), "numbered-components")
    least = durable(out.groupBy("component_id").agg(F.min(F.col(id_col).cast("long")).alias("least"), F.count(F.lit(1)).alias("g")), "component-ids")
    return lookup_by_key(out, least, "component_id", "g").select(id_col, "n_shingles", F.col("least").alias("component_id"))
