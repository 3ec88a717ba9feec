"""The folder that all executors share, and tables written there to cut lineage."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_path(spark: SparkSession, what: str) -> str:
    """A fresh path below spark.checkpoint.dir, or (unset, as in tests) below a folder of our own."""
    base = spark.conf.get("spark.checkpoint.dir", None) or f"/tmp/topicspark-shared/{spark.sparkContext.applicationId}"
    return f"{base.rstrip('/')}/{what}-{uuid.uuid4().hex}"


def stored(df: DataFrame, what: str, partition_by: list[str] | None = None) -> DataFrame:
    """Write as Parquet and read again."""
    path = shared_path(df.sparkSession, what)
    writer = df.write.partitionBy(*partition_by) if partition_by else df.write
    writer.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
