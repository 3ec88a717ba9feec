"""Streaming forms around the batch methods. Training stays batch; streams count, fold in and watch for drift.

Each form takes a streaming DataFrame and gives one; `drain` runs one to the end over the files at hand and
returns its table, which is how the batch twins check it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..config import TopicConfig
from ..functions.draws import initial_topic, uniform
from ..functions.md5 import uniforms
from ..functions.shared import shared_path
from ..operators.samplers_sql import first_reaching, running_total
from ..operators.state import HeldRows, in_steps
from ..operators.tokens import ids_of, words


def stream_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table's files as a stream."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    files = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1)
    if spark.read.format("binaryFile").option("pathGlobFilter", f"{name}.parquet").load(sf_dir).select("path").limit(1).count():
        return files.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)
    return files.parquet(f"{sf_dir}/{name}.parquet")  # a folder of part files


def drain(stream: DataFrame, mode: str, name: str) -> DataFrame:
    """Run over what is there and read the result from a Parquet sink written batch by batch."""
    spark = stream.sparkSession
    out, seen = shared_path(spark, f"stream-{name}"), shared_path(spark, f"progress-{name}")
    spark.createDataFrame([], stream.schema).write.parquet(f"{out}/batch=-1")

    def keep(batch: DataFrame, number: int) -> None:
        # each batch has a folder of its own, so a retried one replaces itself; complete mode restates all rows each time
        batch.write.mode("overwrite").parquet(f"{out}/batch={0 if mode == 'complete' else number}")

    stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", seen).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).option("basePath", out).parquet(f"{out}/batch=*").select(*stream.columns)


def word_frequency(docs: DataFrame) -> DataFrame:
    """Running degree of every word (complete mode)."""
    return docs.select(F.explode(words(F.col("text"))).alias("word")).groupBy("word").agg(F.count("*").alias("d_w"))


def fold_in(docs: DataFrame, rows: DataFrame, cfg: TopicConfig, epoch: int = 1) -> DataFrame:
    """Stream of documents joined with static factors (word, row: K numbers): a topic a token, one frozen draw.

    The draw is keyed by document and place, so a replayed batch gives the same topics.
    """
    t = docs.select("doc_id", F.posexplode(words(F.col("text"))).alias("pos", "word")).join(rows, "word")
    first = initial_topic(cfg.seed, F.col("doc_id"), F.col("pos"), cfg.topics)
    w = F.transform("row", lambda p: p * cfg.a)
    t = t.withColumn("topic", first).withColumn("w", w).withColumn("x", uniform(cfg.seed, epoch, F.col("doc_id"), F.col("pos"), 0) * running_total(F.col("w")) * (1 - 1e-15))
    return t.select("doc_id", "pos", "word", first_reaching(F.col("w"), F.col("x")).alias("topic"))


def fold_in_held(docs: DataFrame, keyed: tuple[np.ndarray, np.ndarray], rows: HeldRows, vocab: int, cfg: TopicConfig, epoch: int = 1) -> DataFrame:
    """fold_in with the words' count rows held by the tasks: documents (doc_id, text) stay whole, no token is shuffled."""
    held = docs.sparkSession.sparkContext.broadcast((keyed, rows))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (keys, ids), counts = held.value
        for b in in_steps(batches, "words"):
            n = pc.fill_null(pc.list_value_length(b.column("words")), 0).to_numpy(zero_copy_only=False).astype(np.int64)
            word = pc.list_flatten(b.column("words"))
            known = ids_of(word, keys, ids)
            go = np.flatnonzero(known >= 0)
            doc = np.repeat(b.column("doc_id").to_numpy(), n)[go]
            pos = (np.arange(len(word)) - np.repeat(np.cumsum(n) - n, n))[go]
            own, of = np.unique(known[go], return_inverse=True)
            sums = np.cumsum((counts.opened(own) + cfg.beta) / (counts.totals + vocab * cfg.beta) * cfg.a, axis=1)[of]
            x = uniforms(cfg.seed, epoch, doc, pos, 0) * sums[:, -1] * (1 - 1e-15)
            topic = np.minimum((sums < x[:, None]).sum(axis=1), cfg.topics - 1)
            yield pa.RecordBatch.from_arrays([pa.array(doc), pa.array(pos.astype(np.int32)), word.take(pa.array(go)), pa.array(topic.astype(np.int32))], ["doc_id", "pos", "word", "topic"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), words(F.col("text")).alias("words")).mapInArrow(run, "doc_id long, pos int, word string, topic int")


def user_topics(events: DataFrame, cfg: TopicConfig, delay: str = "1 hour") -> DataFrame:
    """Counts by user and topic, state by user; users quiet past the watermark leave their last counts."""
    rows = events.select("user_id", F.col("ts").cast("timestamp").alias("ts"), "event_id").withWatermark("ts", delay)
    rows = rows.withColumn("topic", initial_topic(cfg.seed, F.col("user_id"), F.col("event_id"), cfg.topics))

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        counts = list(state.get[0]) if state.exists else [0] * cfg.topics
        if state.hasTimedOut:
            state.remove()
            return
        latest = 0
        for p in parts:
            for k, n in p["topic"].value_counts().items():
                counts[int(k)] += int(n)
            latest = max(latest, int(p["ts"].max().timestamp() * 1000))
        state.update((counts,))
        if latest > state.getCurrentWatermarkMs():
            state.setTimeoutTimestamp(latest + 3_600_000)
        yield pd.DataFrame({"user_id": [key[0]] * cfg.topics, "topic": range(cfg.topics), "n": counts})

    return rows.groupBy("user_id").applyInPandasWithState(step, "user_id long, topic int, n long", "counts array<long>", "update", GroupStateTimeout.EventTimeTimeout)


def windowed(events: DataFrame, kind: str, delay: str = "10 minutes") -> DataFrame:
    """Tumbling (1 h), sliding (2 h by 30 min) or session (30 min gap, by user) counts behind a watermark."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    if kind == "session":
        return e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("events")).select("user_id", F.col("w.start").alias("start"), "events")
    w = F.window("ts", "1 hour") if kind == "tumbling" else F.window("ts", "2 hours", "30 minutes")
    return e.groupBy(w.alias("w")).agg(F.count("*").alias("events")).select(F.col("w.start").alias("start"), "events")


def deduplicated(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """One row an event id within the watermark."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    return e.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")


def drift(mix: DataFrame) -> DataFrame:
    """(window, topic, n) of finished windows -> Hellinger distance of each window's topic mix to the one before."""
    total = F.sum("n").over(W.partitionBy("window"))
    rows = mix.withColumn("r", F.sqrt(F.col("n") / total)).groupBy("window").agg(F.map_from_entries(F.collect_list(F.struct("topic", "r"))).alias("row"))
    before = F.lag("row").over(W.orderBy("window"))  # one row a window
    same = F.aggregate(F.map_keys("row"), F.lit(0.0), lambda s, k: s + F.coalesce(F.try_element_at("row", k), F.lit(0.0)) * F.coalesce(F.try_element_at("before", k), F.lit(0.0)))
    return rows.withColumn("before", before).where("before is not null").select("window", F.sqrt(1 - F.least(F.lit(1.0), same)).alias("drift"))
