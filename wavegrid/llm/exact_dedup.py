"""Exact deduplication by skew-safe combining, with DataFrame functions only.

Three combining stages, each of which groups by the digest *and* the full normalised text, so that a digest
collision can't merge two texts:

1. every task combines the copies it read (the map side of the first aggregate);
2. (digest, salt) groups merge what the tasks kept; the salt comes from the task, so a text that makes up a third
   of all rows is merged in `salts` places at once and each place gets one row of it a task;
3. the salt winners, at most `salts` a text, are combined globally.

What leaves stage 3 is narrow (no text). Rows find their group by digest: a digest that stands for one text (known
from stage 3) is enough; if two texts ever share a digest, those rows are compared by text again. Groups above a
thousandth of the rows are looked up by broadcast (fewer than a thousand by arithmetic), the rest by a shuffled join.

Defined cases: a null text counts as empty when `null_is_empty` (default), else null texts are never equal to
anything and stay. Empty texts are equal to each other. Null ids lose against any id; when a group has only null
ids, keep_id is null and those rows stay. Rows repeated with the same id and text are indistinguishable and share
one verdict. An empty table gives an empty result. Other columns pass through; a column of the input that bears the
name of an output column is replaced.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wavegrid.llm.common import ascii_lower, durable, lookup_by_key

ADDED = ("keep_id", "group_size", "kept", "text_sha256")


def text_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "largest", salts: int = 16) -> DataFrame:
    """One row per different normalised text: digest, keep_id, group_size, and the text itself only where two texts share a digest."""
    best = F.max if keep == "largest" else F.min
    norm = ascii_lower(F.coalesce(F.col(text_col), F.lit("")))
    rows = docs.select(F.col(id_col).alias("id"), norm.alias("norm"), F.pmod(F.spark_partition_id(), F.lit(salts)).alias("salt"))
    rows = rows.withColumn("digest", F.sha2("norm", 256))
    salted = rows.groupBy("digest", "salt", "norm").agg(best("id").alias("id"), F.count(F.lit(1)).alias("n"))
    whole = salted.groupBy("digest", "norm").agg(best("id").alias("keep_id"), F.sum("n").alias("group_size"))
    return whole


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "largest", salts: int = 16, null_is_empty: bool = True) -> DataFrame:
    """docs with keep_id, group_size, kept and text_sha256 for every row, dropped ones too."""
    docs = docs.drop(*[c for c in docs.columns if c.lower() in ADDED])
    if not null_is_empty:
        void = docs.where(F.col(text_col).isNull())
        docs = docs.where(F.col(text_col).isNotNull())
    whole = text_classes(docs, id_col, text_col, keep, salts)
    # the text goes no further unless its digest is shared: a digest with one text has equal first and last text
    by_digest = whole.groupBy("digest").agg(
        F.count(F.lit(1)).alias("texts"), F.max("keep_id").alias("keep_id"), F.sum("group_size").alias("group_size"))
    narrow = durable(by_digest, "text-classes")
    digest = F.sha2(ascii_lower(F.coalesce(F.col(text_col), F.lit(""))), 256)
    rows = docs.withColumn("text_sha256", digest)
    found = lookup_by_key(rows, narrow.withColumnRenamed("digest", "text_sha256"), "text_sha256", "group_size")
    clean = found.where("texts = 1").drop("texts")
    if not narrow.where("texts > 1").isEmpty():
        shared = whole.join(narrow.where("texts > 1").select("digest"), "digest", "left_semi")
        odd = rows.join(narrow.where("texts > 1").select(F.col("digest").alias("text_sha256")), "text_sha256", "left_semi")
        odd = odd.withColumn("norm_", ascii_lower(F.coalesce(F.col(text_col), F.lit(""))))
        odd = odd.join(shared.select(F.col("digest").alias("text_sha256"), F.col("norm").alias("norm_"), "keep_id", "group_size"), ["text_sha256", "norm_"])
        clean = clean.unionByName(odd.drop("norm_"))
    out = clean.withColumn("kept", F.col(id_col).eqNullSafe(F.col("keep_id")))
    if not null_is_empty:
        void = void.withColumns({"keep_id": F.col(id_col), "group_size": F.lit(1).cast("long"), "kept": F.lit(True), "text_sha256": F.lit(None).cast("string")})
        out = out.unionByName(void)
    return out.select(*docs.columns, *ADDED)
