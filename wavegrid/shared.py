"""Tables in the folder that all executors share."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where it is unset, a folder beside the warehouse, or in local mode under /tmp."""
    place = spark.conf.get("spark.checkpoint.dir", None)
    if not place and spark.sparkContext.master.startswith("local["):
        place = "file:///tmp/checkpoints"
    return (place or spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_shared").rstrip("/")


def durable(df: DataFrame, label: str, by: str | None = None) -> DataFrame:
    """df written as Parquet and reread: lineage ends there, and a lost executor loses nothing. by: a column whose values get folders of their own."""
    path = f"{shared_dir(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
