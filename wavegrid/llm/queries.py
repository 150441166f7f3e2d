"""The queries of the training-data operators, over whole tables, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wavegrid.llm.embedding_dedup import embedding_links
from wavegrid.llm.exact_dedup import exact_dedup
from wavegrid.llm.html_text import extract_text
from wavegrid.llm.jaccard_join import jaccard_components
from wavegrid.llm.packing import conversation_demands, pack_documents, pack_examples
from wavegrid.llm.pieces import encode_nbest
from wavegrid.llm.quality import fit_quality, score_quality
from wavegrid.llm.shard import shard_by_bytes
from wavegrid.llm.substring_dedup import substring_dedup
from wavegrid.llm.token_files import read_token_files, write_token_files
from wavegrid.llm.tokens import public_path


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = shard_by_bytes(table(spark, sf_dir, "documents"), shards=8)
    crc = F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary"))
    return out.select("doc_id", "size", crc.alias("text_crc32"), "law", "shard", "slot", "grown_shard")


def op2_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_links(table(spark, sf_dir, "embeddings"), threshold=0.93)


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit_quality(docs, table(spark, sf_dir, "labels"))
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))
    return score_quality(docs, model).select("doc_id", held_out.alias("held_out"), "score", "predicted")


def op4_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = exact_dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


def op5_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two best segmentations of every document, each decoded again."""
    model = public_path("piece_bpe_32k.model")
    out = encode_nbest(table(spark, sf_dir, "documents"), model, n=2, decode=True)
    return out.select("doc_id", "rank", "score", "n_pieces", F.crc32("ids").alias("ids_crc32"), F.crc32(F.col("decoded_text").cast("binary")).alias("text_crc32"))


def op6_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_text(table(spark, sf_dir, "pages").select("page_id", "html"))


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = substring_dedup(table(spark, sf_dir, "documents"), window=20)
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept_text", 256).alias("kept_sha256"))


def op8_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(table(spark, sf_dir, "documents"), size=3, keep_per_100=90)


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = pack_documents(table(spark, sf_dir, "documents"), public_path("byte_bpe_50k.json"))
    return out.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def conversation_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole conversations under limits on tokens, conversations and tokens of the assistant."""
    return pack_examples(conversation_demands(table(spark, sf_dir, "conversations"), public_path("byte_bpe_50k.json")), max_tokens=4096, max_segments=16, max_loss=2048)


def op10_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, shards = write_token_files(table(spark, sf_dir, "documents"), public_path("word_bpe_49k.json"))
    return read_token_files(spark, path, shards).select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_sharding, op2_embedding_dedup, op3_quality, op4_exact_dedup, op5_pieces, op6_html, op7_substring_dedup, op8_jaccard_join, op9_packing, op10_token_files, conversation_packing)}


OP4_SQL = """
WITH n AS (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t FROM documents)
SELECT doc_id, max(doc_id) OVER (PARTITION BY t) AS keep_id, count(*) OVER (PARTITION BY t) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY t) AS kept, sha256(t) AS text_sha256 FROM n
"""


OP2_SQL = """
WITH RECURSIVE e AS (SELECT vec_id, label, embedding::double[] AS v FROM embeddings),
u AS (SELECT * FROM e WHERE label IS NOT NULL AND v IS NOT NULL AND len(list_filter(v, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(v, lambda x: x <> 0)) > 0),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM u a JOIN u b ON a.label = b.label AND a.vec_id < b.vec_id AND len(a.v) = len(b.v) WHERE list_inner_product(a.v, b.v) / (sqrt(list_inner_product(a.v, a.v)) * sqrt(list_inner_product(b.v, b.v))) >= 0.93),
two AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
reach(a, b) AS (SELECT vec_id, vec_id FROM e UNION SELECT reach.a, two.b FROM reach JOIN two ON two.a = reach.b)
SELECT e.vec_id, coalesce(n.n, 0)::bigint AS n_links, c.c AS component_id, e.vec_id = c.c AS kept
FROM e LEFT JOIN (SELECT a, count(*) AS n FROM two GROUP BY a) n ON n.a = e.vec_id JOIN (SELECT a, min(b) AS c FROM reach GROUP BY a) c ON c.a = e.vec_id
"""

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP7_SQL = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents),
win AS (SELECT doc_id, p, list_slice(words, p, p + 19) AS k FROM (SELECT doc_id, words, unnest(range(1, len(words) - 18)) AS p FROM w) x),
late AS (SELECT doc_id, p FROM (SELECT doc_id, p, row_number() OVER (PARTITION BY k ORDER BY doc_id, p) AS r FROM win) y WHERE r > 1),
gone AS (SELECT DISTINCT doc_id, unnest(range(p, p + 20)) AS p FROM late),
kept AS (SELECT x.doc_id, list(x.word ORDER BY x.p) AS words FROM (SELECT doc_id, unnest(words) AS word, unnest(range(1, len(words) + 1)) AS p FROM w) x ANTI JOIN gone g ON g.doc_id = x.doc_id AND g.p = x.p GROUP BY x.doc_id)
SELECT w.doc_id, len(w.words)::bigint AS n_words, (len(w.words) - coalesce(len(k.words), 0))::bigint AS n_removed, sha256(coalesce(array_to_string(k.words, ' '), '')) AS kept_sha256
FROM w LEFT JOIN kept k ON k.doc_id = w.doc_id
"""

OP8_SQL = rf"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all({_LOWER}, '[^\x20\x09-\x0D]+') AS words FROM documents),
sets AS (SELECT doc_id, unnest(CASE WHEN len(words) = 0 THEN [] WHEN len(words) < 3 THEN [words] ELSE list_distinct(list_transform(range(1, len(words) - 1), lambda p: list_slice(words, p, p + 2))) END) AS s FROM w),
n AS (SELECT doc_id, count(*) AS n FROM sets GROUP BY doc_id),
ids AS (SELECT doc_id, dense_rank() OVER (ORDER BY s) AS s FROM sets),
common AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM ids a JOIN ids b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM common JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 90 * (x.n + y.n - c)),
two AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
reach(a, b) AS (SELECT doc_id, doc_id FROM documents UNION SELECT reach.a, two.b FROM reach JOIN two ON two.a = reach.b)
SELECT w.doc_id, coalesce(n.n, 0)::bigint AS n_shingles, c.c AS component_id
FROM w LEFT JOIN n ON n.doc_id = w.doc_id JOIN (SELECT a, min(b) AS c FROM reach GROUP BY a) c ON c.a = w.doc_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op2_embedding_dedup": OP2_SQL, "op4_exact_dedup": OP4_SQL, "op7_substring_dedup": OP7_SQL, "op8_jaccard_join": OP8_SQL}
