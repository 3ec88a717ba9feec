"""A matrix made while a job runs, shared by all its workers: rows add up."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.shared import shared_path


class SharedMatrix:
    """Additions are appended Parquet; reading sums them."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    @classmethod
    def create(cls, spark: SparkSession, name: str) -> SharedMatrix:
        return cls(spark, shared_path(spark, f"matrix-{name}"))

    def add(self, rows: DataFrame) -> None:
        """rows (key, value)"""
        rows.select("key", "value").write.mode("append").parquet(self.path)

    def get(self) -> DataFrame:
        return self.spark.read.parquet(self.path).groupBy("key").agg(F.sum("value").alias("value"))
