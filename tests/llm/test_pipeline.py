"""The corpus pipeline on a small corpus: each stage's decisions take effect, clean documents stay."""

import random

import corpus_pipeline as P


SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def table(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], SCHEMA).repartition(3)


def test_near_copies_without_ids(spark, tmp_path):
    r = random.Random(1)
    one, two, alone, other, ninth = ([f"{r.randrange(10**6)}" for _ in range(120)] for _ in range(5))
    near = lambda w, at: " ".join([*w[:at], "zzz", *w[at + 1 :]])
    docs = [(None, " ".join(alone)), (None, " ".join(other)), (None, " ".join(one)), (5, near(one, 0)), (9, near(one, 119)), (7, " ".join(two)), (7, " ".join(two)), (8, near(two, 0)), (9, " ".join(ninth))]
    got = [(x.doc_id, x.text) for x in P.near_stage(spark, table(spark, docs), str(tmp_path)).collect()]
    assert sorted(got, key=str) == sorted([docs[i] for i in (0, 1, 2, 5, 8)], key=str)


def test_passages_of_shared_ids(spark, tmp_path):
    r = random.Random(2)
    passage, *rest = (" ".join(f"{r.randrange(10**6)}" for _ in range(60)) for _ in range(9))
    docs = [(None, f"{rest[0]} {passage}"), (None, rest[1]), (7, f"{rest[2]} {passage} {rest[3]}"), (7, rest[4]), (8, passage), (9, rest[5])]
    got = [(x.doc_id, x.text, x.n_chars) for x in P.passage_stage(spark, table(spark, docs), str(tmp_path)).collect()]
    want = [docs[0], docs[1], (7, f"{rest[2]} {rest[3]}"), docs[3], docs[5]]
    assert sorted(got, key=str) == sorted([(i, t, len(t)) for i, t in want], key=str)


def test_stages_on_odd_input(spark, tmp_path):
    """No labels: nothing is rejected. Null and empty texts, null and repeated ids and an empty table pass through every stage."""
    long = " ".join(f"w{i}" for i in range(30_000))
    rows = [(None, None, "en", "s", None), (1, "", "en", "s", 0), (1, "one", "en", None, 3), (2, long, None, "s", len(long)), (3, "two words", "en", "s", 9)]
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    assert P.quality_stage(spark, spark.createDataFrame(rows, SCHEMA), str(tmp_path)).count() == 5
    docs = spark.createDataFrame(rows, SCHEMA)
    for n, (_, stage) in enumerate(P.STAGES):
        empty = stage(spark, docs.limit(0), str(tmp_path))
        got = stage(spark, docs, str(tmp_path))
        assert empty.count() == 0 and (n == 4 or got.columns == docs.columns)
        if n == 4:
            assert {x.doc_id for x in got.collect()} >= {1, 2, 3}
        elif n:  # null and empty texts are equal: the row with an id stays
            assert sorted((x.doc_id, x.text) for x in got.collect()) == sorted([(1, ""), (1, "one"), (2, long), (3, "two words")])
            got.write.parquet(f"{tmp_path}/odd{n}")
            docs = spark.read.parquet(f"{tmp_path}/odd{n}")


def test_pipeline(spark, tmp_path):
    r = random.Random(0)
    words = ["".join(r.choice("abcdefgh") for _ in range(r.randint(2, 8))) for _ in range(2000)]
    clean = [" ".join(r.choice(words) for _ in range(150)) + "." for _ in range(80)]
    passage = " ".join(r.choice(words) for _ in range(60))
    docs = [(i, t) for i, t in enumerate(clean)]
    docs += [(100 + i, "BAD!!! " * 80) for i in range(20)]
    docs += [(200, clean[0]), (201, clean[0].upper()), (202, clean[1].replace(clean[1].split()[70], "zzz", 1))]
    docs += [(300 + i, " ".join(r.choice(words) for _ in range(100)) + " " + passage + " " + " ".join(r.choice(words) for _ in range(100))) for i in range(2)]
    spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in docs], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, int(not t.startswith("BAD")), 0) for i, t in docs], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    got = spark.read.parquet(f"{tmp_path}/documents.parquet")
    columns = got.columns
    for n, (name, stage) in enumerate(P.STAGES):
        got = stage(spark, got, str(tmp_path))
        if n < 4:
            assert got.columns == columns
            got.write.parquet(f"{tmp_path}/{n}")
            got = spark.read.parquet(f"{tmp_path}/{n}")
        if name == "passage_dedup":
            texts = {x.doc_id: x.text for x in got.collect()}
    assert set(texts) == (set(range(80)) | {201, 300, 301}) - {0}
    assert passage in texts[300] and passage not in texts[301]
    assert all(texts[i] == clean[i] for i in range(1, 80))
    assert {x.doc_id for x in got.collect()} == set(texts)
