"""A corpus pipeline of the training-data operators: quality, exact copies, near copies, repeated passages, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written and reread as the next stage's docs. All but the last
return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wavegrid.llm.common import durable, row_keys
from wavegrid.llm.exact_dedup import exact_dedup
from wavegrid.llm.jaccard_join import jaccard_components
from wavegrid.llm.packing import pack_documents
from wavegrid.llm.quality import fit_quality, score_quality
from wavegrid.llm.substring_dedup import substring_dedup
from wavegrid.llm.tokens import public_path


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go; it learns from the labelled documents that are not held out.

    Without usable labels of both kinds there is nothing to learn from: no document is rejected.
    """
    model = fit_quality(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    if not model.single:
        return docs
    return score_quality(docs, model).where("predicted = 1").select(*docs.columns)


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the document with the largest id stays."""
    return exact_dedup(docs).where("kept").select(*docs.columns)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies (five-word shingles, similarity 0.8 or more) the document with the least id stays.

    Each row is a document of its own, whatever its id; null ids come before all others, and rows that share an id are ordered by their texts' hashes.
    """
    rows, key = row_keys(docs, "doc_id", "text")
    out = jaccard_components(rows, size=5, keep_per_100=80, id_col=key)
    return rows.join(out.where(F.col(key) == F.col("component_id")).select(key), key, "left_semi").select(*docs.columns)


def passage_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of 40 words or more that an earlier document, or the same one, already has are cut out; texts that lose none stay as they are."""
    rows, key = row_keys(docs, "doc_id", "text")
    cut = substring_dedup(rows, window=40, id_col=key).where("n_removed > 0").select(key, "kept_text")
    text = F.coalesce("kept_text", "text")
    found = rows.join(cut, key, "left").where((F.col("kept_text").isNull()) | (F.col("kept_text") != ""))
    return found.withColumn("n_chars", F.when(F.col("kept_text").isNull(), F.col("n_chars")).otherwise(F.length(text).cast("long"))).withColumn("text", text).select(*docs.columns)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """What remains, as token sequences: one row per piece."""
    out = pack_documents(docs, public_path("byte_bpe_50k.json"))
    return out.select("doc_id", "start", "length", "ids", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


STAGES = [("quality", quality_stage), ("exact_dedup", exact_stage), ("near_dedup", near_stage), ("passage_dedup", passage_stage), ("packing", packing_stage)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = durable(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
