"""Helpers shared by the operators: inputs, shared folders, partition counts, row hashes."""

from __future__ import annotations

import gc
import math
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; only Spark's reader opens it, so any store it knows will do."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, or (unset, as in tests) one of our own."""
    sc = spark.sparkContext
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured is None and not sc.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(configured or f"/tmp/topicspark-shared/{uuid.uuid4().hex}")
    return configured or sc.getCheckpointDir()


def scratch(spark: SparkSession, what: str) -> str:
    """A fresh path below the shared folder."""
    return f"{shared_dir(spark).rstrip('/')}/{what}-{uuid.uuid4().hex}"


def drop_path(spark: SparkSession, path: str) -> None:
    """Remove a path through the file system that Spark would use for it."""
    jvm = spark._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def materialise(df: DataFrame, what: str) -> DataFrame:
    """Write to the shared folder and read back: cuts lineage, survives lost executors."""
    path = scratch(df.sparkSession, what)
    df.write.parquet(path)
    ease(df.sparkSession)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def release(spark: SparkSession) -> None:
    """Let go of the shuffle files of finished work: Spark removes them once the driver's garbage is collected."""
    gc.collect()
    spark._jvm.System.gc()


def ease(spark: SparkSession) -> None:
    """Release once over half of the driver's heap is in use, so that many small plans don't pile up there."""
    heap = spark._jvm.java.lang.Runtime.getRuntime()
    if 2 * (heap.totalMemory() - heap.freeMemory()) > heap.maxMemory():
        release(spark)


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


#: Keys that hold over 1/HOT of all rows are joined apart; there are fewer than HOT of them.
HOT = 512


def join_unique(left: DataFrame, right: DataFrame, key: str) -> DataFrame:
    """left join of a stored table with a table of one row a key, without one task for a frequent key.

    The few frequent keys (fewer than HOT, by arithmetic) meet left's rows by broadcast where those are; all
    others go by shuffle. left is read three times, so it should be stored.
    """
    rows = left.count()
    hot = left.groupBy(key).agg(F.count("*").alias("_n")).where((F.col("_n") > 1000) & (F.col("_n") > rows / HOT)).select(key)
    few = right.join(F.broadcast(hot), key, "left_semi")
    rest = left.join(F.broadcast(hot), key, "left_anti").join(right.hint("shuffle_merge"), key, "left")
    often = left.join(F.broadcast(hot), key).join(F.broadcast(few), key, "left")
    return often.select(*rest.columns).unionByName(rest)


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def crc_mod(key: str, n: int) -> Column:
    """crc32 of the key as text, mod n; a null key counts as the empty text."""
    return F.crc32(F.coalesce(F.col(key).cast("string"), F.lit("")).cast("binary")) % n


def slots_for(rows: int, per_slot: int, least: int = 1) -> int:
    return max(least, math.ceil(rows / per_slot))
