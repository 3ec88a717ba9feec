"""Snapshots of topic assignments, and everything rebuilt from them.

Only assignments are stored, counts follow from them. manifest/ holds what never changes in a run
(configuration of the model and of the engine), progress/ the last epoch, the step counters and a checksum that a
reader verifies.
"""

from __future__ import annotations

import json
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import TopicConfig
from ..operators.state import doc_topic, flat, topic_totals, word_topic


def checksum(state: DataFrame) -> dict:
    r = state.agg(F.count("*").alias("docs"), F.sum(F.size("w")).alias("tokens"), F.sum(F.xxhash64("doc_id", "z").cast("decimal(38,0)")).cast("string").alias("hash")).first()
    return {"docs": r["docs"], "tokens": r["tokens"] or 0, "hash": r["hash"]}


def _put(spark: SparkSession, path: str, value: dict) -> None:
    spark.createDataFrame([(json.dumps(value, sort_keys=True),)], "value string").coalesce(1).write.mode("overwrite").text(path)


def _get(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.text(path).first()[0])


def snapshot(state: DataFrame, path: str, epoch: int, cfg: TopicConfig, engine=None) -> None:
    """Write epoch `epoch`; progress is only moved on when the data are whole. With the engine, its settings and steps too."""
    spark = state.sparkSession
    z = state.withColumn("z", F.col("z").cast("array<int>"))
    z.select("doc_id", "w", "z", "props", "proposed", "accepted").write.mode("overwrite").parquet(f"{path}/epoch={epoch}")
    _put(spark, f"{path}/manifest", asdict(cfg))
    steps = {}
    if engine is not None:
        _put(spark, f"{path}/engine", asdict(engine.engine))
        steps = {"accept": engine.steps.accept, "generate": engine.steps.generate}
        if engine.sizes is not None:
            engine.sizes.write.mode("overwrite").parquet(f"{path}/sizes={epoch}")
            steps["sizes"] = epoch
    _put(spark, f"{path}/progress", {"epoch": epoch, **steps, **checksum(z)})


def latest(spark: SparkSession, path: str) -> tuple[DataFrame, int, TopicConfig]:
    """The state, epoch and configuration of the last whole snapshot."""
    progress = _get(spark, f"{path}/progress")
    state = spark.read.parquet(f"{path}/epoch={progress['epoch']}")
    if checksum(state) != {k: progress[k] for k in ("docs", "tokens", "hash")}:
        raise RuntimeError(f"snapshot {path} epoch {progress['epoch']} does not match its checksum")
    return state, progress["epoch"], TopicConfig(**_get(spark, f"{path}/manifest"))


def rebuild(state: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Word, document and topic counts of a snapshot."""
    tokens = flat(state)
    return word_topic(tokens), doc_topic(tokens), topic_totals(tokens)


def rebuild_slice(state: DataFrame, lo: int, hi: int) -> DataFrame:
    """Word counts of the words lo to hi alone, as after the loss of their owner."""
    return word_topic(flat(state).where(F.col("word_id").between(lo, hi)))


def resume(spark: SparkSession, path: str):
    """(engine, state, next epoch) of the last whole snapshot that was written with its engine: steps and sizes go on where they were."""
    from .engine import EngineConfig, TopicEngine

    state, epoch, cfg = latest(spark, path)
    progress = _get(spark, f"{path}/progress")
    engine = TopicEngine(cfg, EngineConfig(**_get(spark, f"{path}/engine")))
    engine.steps.accept, engine.steps.generate = progress["accept"], progress["generate"]
    if "sizes" in progress:
        engine.sizes = spark.read.parquet(f"{path}/sizes={progress['sizes']}")
    return engine, state, epoch + 1
