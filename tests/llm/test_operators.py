"""Operators against brute force on small tables with nulls, empty texts, ties, repeats and clashing column names."""

import hashlib
import random
import re
import time
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from tokenizers import Tokenizer

from wavegrid.llm import jaccard_join
from wavegrid.llm import queries as Q
from wavegrid.llm.common import connected_components
from wavegrid.llm.embedding_dedup import embedding_links, encode, may_reach, rotation
from wavegrid.llm.exact_dedup import exact_dedup
from wavegrid.llm.html_text import extract_text, render
from wavegrid.llm.jaccard_join import jaccard_components
from wavegrid.llm.packing import conversation_demands, pack_documents, pack_examples
from wavegrid.llm.pieces import MARK, decode_pieces, encode_nbest, pieces_of
from wavegrid.llm.quality import fit, fit_quality, measures, score_quality
from wavegrid.llm.shard import shard_by_bytes
from wavegrid.llm.substring_dedup import WindowIndex, later_windows, substring_dedup
from wavegrid.llm.token_files import BLOCK, pack_blocks, read_token_files, unpack_blocks, write_token_files
from wavegrid.llm.tokens import encode_in_parts, public_path

WORD = re.compile(r"[^\x20\x09-\x0D]+")
UP = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
DOCS = "doc_id long, text string, kept string, size int, score string"


def corpus(n=60, seed=0):
    r = random.Random(seed)
    vocabulary = ["".join(r.choice("abcdeéß日") for _ in range(r.randint(1, 7))) for _ in range(300)]
    passage = " ".join(r.choice(vocabulary) for _ in range(45))
    texts = []
    for i in range(n):
        kind, words = r.random(), [r.choice(vocabulary) for _ in range(r.randint(1, 120))]
        if kind < 0.2 and texts:
            text = r.choice(texts) or ""
            text = text.upper() if r.random() < 0.3 else text
        elif kind < 0.45 and texts:
            words = (r.choice(texts) or "x").split() or ["x"]
            for _ in range(r.randint(1, 3)):
                words[r.randrange(len(words))] = r.choice(vocabulary)
            text = " ".join(words)
        elif kind < 0.65:
            text = " ".join(words[:20]) + "\n" + passage + "\t " + " ".join(words[20:])
        else:
            text = " ".join(words)
        texts.append(text)
    texts += [None, "", " \n ", "one", "two words", "one", " ".join(["same"] * 60), "<|endoftext|> in <|startoftext|>"]
    return [(i, t, "x", 1, "y") for i, t in enumerate(texts)]


@pytest.fixture(scope="module")
def rows():
    return corpus()


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, DOCS).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


def roots(ids, links):
    up = {i: i for i in ids}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        if a != b:
            up[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_components(spark):
    r = random.Random(1)
    links = [(r.randrange(80), r.randrange(80)) for _ in range(60)]
    got = {x.id: x.component for x in connected_components(spark.createDataFrame(links, "a long, b long")).collect()}
    want = roots(range(80), links)
    assert got == {i: want[i] for i in {x for a, b in links if a != b for x in (a, b)}}


def test_shards(spark, docs, rows, none):
    got = shard_by_bytes(docs, shards=4).collect()
    assert sorted(r.doc_id for r in got) == [r[0] for r in rows]
    by = defaultdict(list)
    for r in got:
        assert r["size"] == len((r.text or "").encode()) + 1 and r.law == "bytes" and r.grown_shard is None
        by[r.shard].append(r)
    total = sum(r["size"] for r in got)
    most = max(r["size"] for r in got)
    for part in by.values():
        assert sorted(r.slot for r in part) == list(range(len(part)))
        assert abs(sum(r["size"] for r in part) - total / 4) <= 2 * most
    assert shard_by_bytes(none).count() == 0
    same = spark.createDataFrame([(i % 3, "copy") for i in range(300)] + [(None, None)], "doc_id long, text string")
    sizes = [r.n for r in shard_by_bytes(same, shards=2).groupBy("shard").count().withColumnRenamed("count", "n").collect()]
    assert sum(sizes) == 301


def test_exact(spark, docs, rows, none):
    got = {r.doc_id: r for r in exact_dedup(docs).collect()}
    groups = defaultdict(list)
    for i, t, *_ in rows:
        groups[(t or "").translate(UP)].append(i)
    for text, ids in groups.items():
        for i in ids:
            assert (got[i].keep_id, got[i].group_size, got[i].kept) == (max(ids), len(ids), i == max(ids))
            assert got[i].text_sha256 == hashlib.sha256(text.encode()).hexdigest()
    assert exact_dedup(none).count() == 0
    assert exact_dedup(docs, null_is_empty=False).where("text is null and not kept").count() == 0
    odd = spark.createDataFrame([(None, "a"), (None, "A"), (5, "a"), (5, "a"), (1, "b")], "doc_id long, text string")
    assert sorted((r.doc_id or -1, r.keep_id, r.group_size) for r in exact_dedup(odd).collect()) == [(-1, 5, 4), (-1, 5, 4), (1, 1, 1), (5, 5, 4), (5, 5, 4)]


def brute_substrings(rows, window):
    seen, out = set(), {}
    for i, t, *_ in sorted(rows, key=lambda r: r[0]):
        w = WORD.findall(t or "")
        gone = [False] * len(w)
        for p in range(len(w) - window + 1):
            k = tuple(w[p : p + window])
            if k in seen:
                gone[p : p + window] = [True] * window
            seen.add(k)
        out[i] = (len(w), sum(gone), " ".join(x for x, g in zip(w, gone, strict=True) if not g))
    return out


@pytest.mark.parametrize("batches,fan_in", [(1, 4), (3, 1)])
def test_substrings(docs, rows, none, batches, fan_in):
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_text) for r in substring_dedup(docs, 20, batches, fan_in).collect()}
    want = brute_substrings(rows, 20)
    assert sum(w[1] for w in want.values()) > 100
    assert got == want
    assert substring_dedup(none, batches=1).count() == 0


def test_substrings_of_rows_that_share_ids(spark):
    r = random.Random(5)
    a, b, c, d, e, f = (" ".join(f"{r.randrange(10**6)}" for _ in range(n)) for n in (30, 90, 25, 25, 5, 40))
    rows = [(None, f"{a} {a}"), (None, b), (None, "short"), (None, f"{c} {d}"), (None, f"{c} {e}"), (3, f"{f} {f}"), (3, f"{e} {b[:40]}"), (3, None), (4, f)]
    got = sorted(((x.doc_id, x.n_words, x.n_removed, x.kept_text) for x in substring_dedup(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), 20).collect()), key=str)
    first_loses = next(x for x in got if x[1] == 50)[2] > 0  # one of the two with c keeps it
    cut = {0: a, 5: f, 8: "", 3 if first_loses else 4: d if first_loses else e}
    want = [(i, len((t or "").split()), len((t or "").split()) - len(cut.get(n, t or "").split()), cut.get(n, t or "")) for n, (i, t) in enumerate(rows)]
    assert got == sorted(want, key=str)


def test_index_is_incremental(spark, docs, rows):
    from pyspark.sql import functions as F

    plain = docs.select(F.col("doc_id").alias("id"), "text")
    index = WindowIndex(spark, 20, fan_in=1)
    for lo, hi in ((0, 25), (25, 50)):
        index.add(plain.where(f"id >= {lo} and id < {hi}"))
    assert len(index.runs) == 1  # compacted
    found = index.add(plain.where("id >= 50"))
    new = later_windows(plain, index.repeated(found), 20).where("id >= 50").collect()
    want = {i for i, w in brute_substrings(rows, 20).items() if i >= 50 and w[1]}
    assert {r.id for r in new} == want


@pytest.mark.parametrize("size,keep", [(3, 90), (5, 80)])
def test_jaccard(docs, rows, none, size, keep):
    sets = {}
    for i, t, *_ in rows:
        w = WORD.findall((t or "").translate(UP))
        sets[i] = {tuple(w[p : p + size]) for p in range(max(1, len(w) - size + 1))} if w else set()
    links = [(a, b) for a in sets for b in sets if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= keep * len(sets[a] | sets[b])]
    want = roots(sets, links)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_components(docs, size, keep).collect()}
    assert got == {i: (len(s), want[i]) for i, s in sets.items()}
    if size == 3:
        assert jaccard_components(none).count() == 0


def shingle_links(rows, size, keep):
    sets = []
    for _, t, *_ in rows:
        w = WORD.findall((t or "").translate(UP))
        sets.append({tuple(w[p : p + size]) for p in range(max(1, len(w) - size + 1))} if w else set())
    return sets, [(a, b) for a in range(len(sets)) for b in range(a) if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= keep * len(sets[a] | sets[b])]


@pytest.mark.parametrize("size,keep,leaf,pivots", [(3, 90, 4, 2), (5, 80, 8, 3)])
def test_jaccard_regions_of_pivots(spark, size, keep, leaf, pivots):
    """A group far larger than a leaf: local counts, nearest pivots, windows, blocks."""
    r = random.Random(3)
    base, rows = [f"w{r.randrange(400)}" for _ in range(150)], corpus(80, 1)
    for i in range(90):
        words = list(base)
        for _ in range(r.randint(0, 14)):
            words[r.randrange(150)] = f"w{r.randrange(400)}"
        rows.append((1000 + i, " ".join(words), "x", 1, "y"))
    sets, links = shingle_links(rows, size, keep)
    want = roots(range(len(rows)), links)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_components(spark.createDataFrame(rows, DOCS), size, keep, leaf, pivots).collect()}
    assert got == {rows[i][0]: (len(sets[i]), rows[want[i]][0]) for i in range(len(rows))}


def shown(shows, least):
    """(k, id, least, g) of points that show these keys."""
    crowd = Counter(k for keys in shows for k in keys)
    return [(k, i, least[i], crowd[k]) for i, keys in enumerate(shows) for k in sorted(keys) if crowd[k] > 1]


def test_jaccard_groups_of_pairs_that_share_a_frequent_shingle(spark):
    """Pairs that share much, and with all others one frequent shingle only, are groups of their own, however many they are."""
    for many in (100, 500):
        shows = [{0, *range(3 * (i // 2) + 1, 3 * (i // 2) + 4)} for i in range(many)]
        links = jaccard_join._could_link(spark.createDataFrame(shown(shows, [4] * many), "k long, id long, least int, g long"))
        assert sorted(map(tuple, links.collect())) == [(i, i + 1) for i in range(0, many, 2)]


@pytest.mark.parametrize("seed", [2, 4])
def test_jaccard_groups_lose_no_pair(spark, monkeypatch, seed):
    """Points that share as many keys as both need are in one group, by rare keys, frequent ones, or some of each."""
    monkeypatch.setattr(jaccard_join, "FEW", 3)
    r, shows = random.Random(seed), []
    for i in range(120):
        near = r.choice(shows) if i % 3 == 2 else {*r.sample(range(40), r.randint(0, 4)), *r.sample(range(40, 9000), r.randint(0, 7))}
        shows.append({k for k in near if r.random() < 0.9 and (k >= 40 or i % 2)} | {r.randrange(40)})
    least = [r.randint(3, 5) for _ in shows]
    links = jaccard_join._could_link(spark.createDataFrame(shown(shows, least), "k long, id long, least int, g long"))
    group = roots(range(len(shows)), map(tuple, links.collect()))
    crowd = Counter(k for keys in shows for k in keys)
    kinds = Counter()
    for a in range(len(shows)):
        for b in range(a):
            both = shows[a] & shows[b]
            if len(both) >= max(least[a], least[b]):
                rare = sum(crowd[k] <= 3 for k in both)
                kinds["rare" if rare == len(both) else "some" if rare else "frequent"] += 1
                assert group[a] == group[b]
    assert min(kinds[k] for k in ("rare", "some", "frequent")) > 0
    assert len(set(group.values())) > 3


def joined_rows(spark, run):
    """run() and how many rows its joins by a shingle made, as Spark counts them."""
    store = spark._jsparkSession.sharedState().statusStore()
    spark.range(1).collect()
    last = store.executionsList().last().executionId()
    found, rows = run(), 0
    spark.range(1).collect()  # its end is told after all others
    time.sleep(1)
    for n in range(last + 1, store.executionsList().last().executionId()):
        values, nodes = store.executionMetrics(n), store.planGraph(n).allNodes()
        for node in (nodes.apply(i) for i in range(nodes.size())):
            if re.search(r"Join \[k#", node.desc()):
                own = (node.metrics().apply(i) for i in range(node.metrics().size()))
                told = (values.get(m.accumulatorId()) for m in own if m.name() == "number of output rows")
                rows += sum(int(x.get().replace(",", "")) for x in told if x.isDefined())
    return found, rows


def test_jaccard_joins_no_row_for_each_shingle_of_near_copies(spark):
    """What many near copies share is looked up in their lists: rows of joins are for rare shingles and for the few that group points."""
    r, made = random.Random(6), {}
    for many in (200, 400):
        base, rows = [f"w{i}" for i in range(150)], []
        for i in range(many):
            words = list(base)
            for p in r.sample(range(150), 4):
                words[p] = f"v{r.randrange(10**6)}"
            rows.append((i, " ".join(words), "x", 1, "y"))
        sets, links = shingle_links(rows, 5, 80)
        got, made[many] = joined_rows(spark, lambda rows=rows: jaccard_components(spark.createDataFrame(rows, DOCS), 5, 80, 64, 3).collect())
        want = roots(range(many), links)
        assert {x.doc_id: (x.n_shingles, x.component_id) for x in got} == {i: (len(sets[i]), want[i]) for i in range(many)}
    assert 0 < made[200] < 200 * 150
    assert made[400] < 2.2 * made[200]


def test_jaccard_of_null_and_repeated_ids(spark):
    """Each row is a document of its own; a component has the least id that any of its rows has."""
    r = random.Random(4)
    a, b, c, d = ([f"{x}{r.randrange(900)}" for _ in range(3000 if x == "d" else 60)] for x in "abcd")
    near = lambda w: [*w[:-1], "z"]
    rows = [(5, a), (9, near(a)), (9, b), (12, near(b)), (None, c), (None, c), (1, near(c)), (None, d), (7, d[:10]), (7, d[:10])]
    docs = spark.createDataFrame([(i, " ".join(w), 1) for i, w in rows], "doc_id long, text string, component_id int")
    got = jaccard_components(docs, 3, 90)
    assert got.columns == ["doc_id", "n_shingles", "component_id"]
    key = lambda x: tuple((v is not None, v or 0) for v in x)
    want = [(5, 58, 5), (9, 58, 5), (9, 58, 9), (12, 58, 9), (None, 58, 1), (None, 58, 1), (1, 58, 1), (None, len({*zip(d, d[1:], d[2:])}), None), (7, 8, 7), (7, 8, 7)]
    assert sorted(map(tuple, got.collect()), key=key) == sorted(want, key=key)


def test_embeddings(spark):
    r = np.random.default_rng(0)
    base = r.standard_normal((30, 16))
    rows = [(i, (base[i % 30] + 0.12 * r.standard_normal(16)).tolist() if i > 40 else base[i % 30].tolist(), i % 2) for i in range(90)]
    rows += [(90, None, 1), (91, [], 1), (92, [0.0] * 16, 1), (93, [float("nan")] * 16, 1), (94, base[0].tolist(), None), (95, [None] + [1.0] * 15, 0), (96, [1.0], 0), (97, [2.0], 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    good = [(i, np.array(v), c) for i, v, c in rows if c is not None and v and None not in v and np.isfinite(v).all() and np.any(v)]
    links = [(a[0], b[0]) for a in good for b in good if a[0] < b[0] and a[2] == b[2] and len(a[1]) == len(b[1]) and a[1] @ b[1] / (np.linalg.norm(a[1]) * np.linalg.norm(b[1])) >= 0.93]
    want, degree = roots([x[0] for x in rows], links), defaultdict(int)
    for a, b in links:
        degree[a] += 1
        degree[b] += 1
    got = {x.vec_id: (x.n_links, x.component_id, x.kept) for x in embedding_links(df).collect()}
    assert links and got == {i: (degree[i], want[i], want[i] == i) for i in want}
    assert embedding_links(df.limit(0)).count() == 0


def test_embeddings_without_ids(spark):
    near = [1.0] * 16
    rows = [(None, near, 0), (5, [1.01] + near[1:], 0), (None, [1.0, -1.0] * 8, 0), (None, [1.01, -1.0] + [1.0, -1.0] * 7, 0), (None, [1.0] * 8 + [-1.0] * 8, 0), (None, None, 0)]
    got = sorted(((x.vec_id, x.n_links, x.component_id, x.kept) for x in embedding_links(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")).collect()), key=str)
    want = [(None, 1, 5, False), (5, 1, 5, True), (None, 1, None, True), (None, 1, None, False), (None, 0, None, True), (None, 0, None, True)]
    assert got == sorted(want, key=str)


def test_embeddings_of_repeated_ids_and_extreme_components(spark):
    a, b, c = [1.0] * 16, [1.0, -1.0] * 8, [1.0] * 8 + [-1.0] * 8
    rows = [(5, a), (9, [1e200 * x for x in a]), (9, b), (12, [1e-200 * x for x in b]), (12, [3e-320 * x for x in c])]
    got = embedding_links(spark.createDataFrame([(i, v, 0, 7) for i, v in rows], "vec_id long, embedding array<double>, label int, kept int")).collect()
    assert sorted((x.vec_id, x.n_links, x.component_id, x.kept) for x in got) == [(5, 1, 5, True), (9, 1, 5, False), (9, 1, 9, True), (12, 0, 12, True), (12, 1, 9, False)]


def test_code_estimates_are_unbiased_and_bounded():
    r = np.random.default_rng(3)
    a = r.standard_normal((400, 64))
    b = a + 0.25 * r.standard_normal((400, 64))
    a, b = (x / np.linalg.norm(x, axis=1)[:, None] for x in (a, b))
    code, align, _, _ = encode(a, rotation(64, 0))
    _, _, step, turned = encode(b, rotation(64, 0))
    signs = np.unpackbits(code, axis=1) * 2.0 - 1
    estimate = np.einsum("ij,ij->i", signs, turned * step[:, None]) / 8 / align
    assert abs((estimate - np.einsum("ij,ij->i", a, b)).mean()) < 0.01
    ok = may_reach(code, align, step, turned, 0.93, 5.0)
    exact = a @ b.T >= 0.93
    assert exact.sum() > 100 and ok[exact].all() and ok.mean() < 0.05


def test_quality(spark, docs, none):
    r = random.Random(0)
    rows = [(i, " ".join(r.choice(("ab", "cde", "fghi", "the")) for _ in range(40)) if i % 3 else " ".join(["spam!!"] * 40), "x", 1, "y") for i in range(300)]
    table = spark.createDataFrame(rows, DOCS)
    labels = spark.createDataFrame([(i, int(i % 3 > 0)) for i in range(300)] + [(5000, None)], "doc_id long, quality int")
    model = fit_quality(table, labels)
    got = score_quality(table, model).collect()
    assert all(r.predicted == int(r.doc_id % 3 > 0) for r in got)
    assert all(0 <= r.score <= 1 for r in score_quality(docs, model).collect())
    assert score_quality(none, model).count() == 0
    assert fit(np.zeros((0, 2)), np.zeros(0)).score(np.zeros((1, 2)))[0] == 0.5
    assert (measures(None) == measures("")).all()


def test_pairs_learn_an_interaction():
    r = np.random.default_rng(0)
    x = r.random((3000, 2))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    model = fit(x, y, rounds=10, pairs=1)
    assert ((model.score(x) > 0.5) == y).mean() > 0.95


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_tokens_are_the_tokenizers(name):
    r = random.Random(1)
    letters = " \n\t a.B1'sé́ <|Σ　-ß,"
    texts = ["".join(r.choice(letters) for _ in range(r.randint(0, 30))) for _ in range(3000)] + ["", None, "a<|endoftext|>b", "don't 's", "a\n\nb  c", "日本 x"]
    tok = Tokenizer.from_file(public_path(name))
    want = [tok.encode(t or "", add_special_tokens=False).ids for t in texts]
    got = []
    for _, _, flat, counts in encode_in_parts(public_path(name), texts):
        got += [p.tolist() for p in np.split(flat, np.cumsum(counts)[:-1])]
    assert got == want


def test_packing(docs, rows, none):
    path = public_path("byte_bpe_50k.json")
    tok = Tokenizer.from_file(path)
    ids = {i: tok.encode(t or "", add_special_tokens=False).ids + [0] for i, t, *_ in rows}
    got = pack_documents(docs, path, length=64, max_segments=8).collect()
    of, sequences = defaultdict(list), defaultdict(list)
    for r in got:
        of[r.doc_id].append(r)
        sequences[r.sequence_id].append(r)
    for i, want in ids.items():
        parts = sorted(of[i], key=lambda r: r.start)
        assert [x for r in parts for x in np.frombuffer(r.ids, "<u4").tolist()] == want and {r.doc_tokens for r in parts} == {len(want)}
    for parts in sequences.values():
        at = 0
        for r in sorted(parts, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 64 and len(parts) <= 8
    assert pack_documents(none, path).count() == 0


def test_examples_under_three_limits(spark):
    r = random.Random(0)
    rows = [(i, r.randint(1, 600), r.randint(0, 200)) for i in range(500)] + [(500, 2000, 1), (501, 5, 900), (502, None, None)]
    got = pack_examples(spark.createDataFrame(rows, "id long, tokens long, loss_tokens long"), 1024, 6, 512).collect()
    assert sorted(r.id for r in got) == [r[0] for r in rows]
    bins = defaultdict(list)
    for x in got:
        if x.sequence_id is None:
            assert x.id in (500, 501)
        else:
            bins[x.sequence_id].append(x)
    assert all(sum(x.tokens for x in b) <= 1024 and len(b) <= 6 and sum(x.loss_tokens for x in b) <= 512 for b in bins.values())
    assert len(bins) < 1.25 * max(sum(x.tokens for b in bins.values() for x in b) / 1024, sum(x.loss_tokens for b in bins.values() for x in b) / 512) + 8


def test_blocks_round_trip():
    r = np.random.default_rng(0)
    for ids in (r.integers(0, 50000, BLOCK * 5), np.zeros(BLOCK), r.integers(0, 2**32, BLOCK * 2), np.where(r.random(BLOCK * 3) < 0.03, 2**32 - 1, r.integers(7, 90, BLOCK * 3))):
        ids = ids.astype(np.uint32)
        data, sizes = pack_blocks(ids)
        start = np.concatenate([[0], np.cumsum(sizes)[:-1]])
        raw = np.frombuffer(data, np.uint8)
        assert (unpack_blocks(raw, start) == ids).all()
        assert (unpack_blocks(raw, start[1:2]) == ids[BLOCK : 2 * BLOCK]).all()


def test_token_files(spark, docs, rows, none):
    path = public_path("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 5)
    where, shards = write_token_files(docs, path, file_ids=500)  # several files a shard
    spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert len(shards) > len({s for s, *_ in shards}) and sum(n for *_, n in shards) == docs.count()
    got = read_token_files(spark, where, shards).orderBy("doc_id").collect()
    at = 0
    for r, (i, t, *_) in zip(got, rows, strict=True):
        want = np.array(tok.encode(t or "", add_special_tokens=False).ids + [2], "<u4")
        assert (r.doc_id, r.start, r.n_tokens, zlib.crc32(r.ids)) == (i, at, len(want), zlib.crc32(want.tobytes()))
        at += len(want)
    where, shards = write_token_files(none, path)
    assert read_token_files(spark, where, shards).count() == 0


def all_segmentations(p, text):
    s, found, number = MARK + text.replace(" ", MARK), [], {p.text[i]: i for i in p.score}

    def go(i, ids, cost):
        if i == len(s):
            found.append((-cost, ids))
            return
        one = False
        for j in range(i, len(s)):
            k = number.get(s[i : j + 1])
            if k is not None:
                one = one or j == i
                go(j + 1, [*ids, k], cost - p.score[k])
        if not one:
            raw = s[i].encode()
            go(i + 1, ids + [p.byte_id[b] for b in raw], cost + 25.0 * len(raw))

    go(0, [], 0.0)
    return sorted(found, key=lambda x: -x[0])


@pytest.mark.parametrize("text", ["the cat", "a b c", "  x\ty ", "hélloworld", "日本x", "\U0001f600a", "a. b, c", "x.y\nZ", "(a)."])
def test_nbest_is_exhaustive_search(text):
    p = pieces_of(public_path("piece_bpe_32k.model"))
    want = all_segmentations(p, text)
    for n in (1, 2, 5):
        got = p.nbest(text, n)
        assert [round(s, 9) for s, _ in got] == [round(s, 9) for s, _ in want[:n]]
        assert all(p.decode(np.frombuffer(i, "<u4").tolist()) == text for _, i in got)


def test_pieces_round_trip(docs, rows, none):
    model = public_path("piece_bpe_32k.model")
    got = decode_pieces(encode_nbest(docs, model, n=2), model).collect()
    text = {i: t or "" for i, t, *_ in rows}
    assert all(r.decoded_text == text[r.doc_id] for r in got) and {r.doc_id for r in got} == set(text)
    assert {(r.doc_id, r["rank"], r.decoded_text) for r in encode_nbest(docs, model, n=2, decode=True).collect()} == {(r.doc_id, r["rank"], r.decoded_text) for r in got}
    assert encode_nbest(none, model, decode=True).count() == 0


@pytest.mark.parametrize("html,want", [
    ("", ""), ("plain &amp; text", "plain & text"), ("<p>a<p>b", "a\n\nb"), ("a<br>b", "a\nb"), ("x<div>y</div>z", "x\ny\nz"),
    ("<head><title>t</title></head><body>b<script>var x='</p>'</script><style>p{}</style>", "b"),
    ("<div hidden>no</div><p style='display: none'>no</p><span style=\"visibility:hidden\">no</span>yes", "yes"),
    ("<ul><li>a<li>b<ol start=3><li>c<li value=9>d</ol></ul>", "- a\n- b\n  3. c\n  9. d"),
    ("<table><tr><th>k<th>value<tr><td>long key<td>1</table>", "k         value\nlong key  1"),
    ("<table><td>a<td colspan=2>b</table>c", "a  b\n\nc"), ("<pre> a\n  b</pre>", " a\n  b"), ("<details><summary>s</summary>no</details>", "s"), ("a < b <3 </nope>", "a < b <3"),
    ("<p>un<b>cl</p>osed", "uncl\n\nosed"), ("<!-- no --><!doctype html>x<![CDATA[", "x")])
def test_rendering(html, want):
    assert render(html)[0].rstrip() == want


@pytest.mark.parametrize("html,want", [
    ("<!doctype html><head><title>t</title><p>whole article", "whole article"), ("<html><head><meta charset=utf-8><h1>h</h1>x", "h\n\nx"), ("<head><title>t</title> words <b>x</b>", "words x"),
    ("<head><noscript><img src=i></noscript><style>a{}</style>\n<link rel=x><template><p>no</template></head>y", "y"), ("<ul><li>a<head><li>b</ul>", "- a\n- b"), ("<head>&#32;<title>t</title></br>x", "x"),
    ("a<svg/>b", "ab"), ("<p>a<svg viewBox='0 0 1 1'><path d='M0 0'/><title/><style/></svg>b", "ab"), ("<svg><path><p>after", "after"), ("<svg><title>abc</svg><p>after", "after"),
    ("a<svg><title>no</title>no<g><text>label <tspan>one</tspan></text></g><text><![CDATA[2 < 3 &amp;]]></text><defs><text>no</text></defs></svg>b", "a label one 2 < 3 &amp; b"),
    ("<p><svg><foreignObject><p>in</p><div/>side</foreignObject></svg>out", "in\n\nside\nout"), ("<svg><text display='none'>no</text><text>a<text>b</text></text>no</svg>c", "a b c"),
    ("so <math><mi>x</mi><mo>=</mo><mn>1</mn><mspace/><annotation>no</annotation></math>, then", "so x=1, then"), ("<math><mtext>a<b>b</b></mtext></math>c", "abc"), ("<math/>x", "x"), ("<div><math><mrow>a</div>b", "a\nb"), ("<svg><text id=a/>in</text></svg>", "in"),
    ("<map name=m><area href=x><p>list</map>", "list"), ("<details><summary>s</summary><svg><text>no</text></svg><math><mi>no</mi></math></details>z", "s\nz"), ("<svg hidden><text>no</text></svg><p hidden><svg><text>no</text></svg></p>y", "y")])
def test_implied_head_and_foreign_elements(html, want):
    assert render(html)[0].strip() == want


@pytest.mark.parametrize("part", ["<b", '<a "', "<!--", "a<b ", "</script", "<ul><li>a", "<p><table><td><b>", "<a 'x\">", "<!-- -->"])
def test_hostile_pages_take_linear_time(part):
    """200 KB each, by a scanner that was once cubic; far above what a linear one needs."""
    began = time.time()
    render(part * (200_000 // len(part)))
    render("<svg>" + part * (100_000 // len(part)) + "<div></x>" * 10_000)
    assert time.time() - began < 20


@pytest.mark.parametrize("html,want", [("a <b", "a <b"), ('<i title="x>y">z</i>', "z"), ('<i title="x>y</i>z', "yz"), ("1 < 2 <3>", "1 < 2 <3>"), ("a<!-- b --!>c<!-- d", "ac"), ("a</ b>c<?d>e", "ace"), ("<script>x</script y>z", "z")])
def test_broken_markup(html, want):
    assert render(html)[0] == want


def test_pages(spark):
    deep = "<div>" * 20000 + "x"
    rows = [(1, "<p>a", "t"), (2, None, "t"), (3, "", "t"), (None, deep, "t")]
    got = {r.page_id: r for r in extract_text(spark.createDataFrame(rows, "page_id long, html string, text string")).collect()}
    assert (got[1].text, got[2].text, got[3].text, got[None].text) == ("a", None, "", "x")
    assert extract_text(spark.createDataFrame([], "page_id long, html string")).count() == 0


def test_registered():
    assert sorted(int(re.match(r"op(\d+)_", n)[1]) for n in {k: v for k, v in Q.queries().items() if k != "conversation_packing"}) == list(range(1, 11))


def test_conversations_under_three_limits(spark):
    turns = [(c, t, role, "word " * (40 * (c % 5 + 1))) for c in range(30) for t, role in enumerate(("user", "assistant"))] + [(30, 0, None, None), (None, 0, "user", "x")]
    need = conversation_demands(spark.createDataFrame(turns, "conv_id long, turn int, role string, text string"), public_path("byte_bpe_50k.json"))
    got = pack_examples(need, 512, 3, 256).collect()
    assert {r.id for r in got} == set(range(31))
    by = {r.id: r for r in got}
    assert (by[30].tokens, by[30].loss_tokens) == (1, 0) and all(by[c].tokens == 2 * by[c].loss_tokens for c in range(30))
    bins = defaultdict(list)
    for r in got:
        bins[r.sequence_id].append(r)
    assert all(sum(x.tokens for x in b) <= 512 and len(b) <= 3 and sum(x.loss_tokens for x in b) <= 256 for b in bins.values())
