"""The timed experiments: samplers to a level, crossovers, systems, lesions, scaling, exchange."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import TopicConfig
from ..functions.shared import stored
from ..operators.exchange import volumes
from ..operators.placement import named_degrees
from ..operators.quality import cumulative_traffic, time_to_level
from ..operators.tokens import build_vocab, encode
from ..sources.corpora import corpus
from .engine import PRESETS, EngineConfig, TopicEngine, start
from .exchange_pass import bytes_moved
from .meter import metered

RESULT = "workload string, corpus string, topics int, variant string, seconds double, tokens long, proposed long, accepted long, loglik double"


def documents(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    words = corpus(spark, sf_dir, key)
    return stored(encode(words, build_vocab(words)), "workload-docs")


def run(docs: DataFrame, topics: int, engine: EngineConfig, epochs: int, **topic) -> tuple:
    """(seconds of all epochs, tokens, proposed, accepted, likelihood)."""
    e = TopicEngine(TopicConfig(topics=topics, topic_threshold=min(600, topics - 1), **topic), engine)
    state = e.fit(docs, epochs)
    h = e.history
    return sum(r.seconds for r in h), state.agg(F.sum(F.size("w"))).first()[0], sum(r.proposed for r in h), sum(r.accepted for r in h), h[-1].loglik


def rows_of(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, RESULT)


def sampler_matrix(spark: SparkSession, d: str, keys=("docs_short", "docs_long"), topics=(50,), samplers=("sa_tree", "mh_twopass", "hybrid"), epochs: int = 5, kernel: str = "vector") -> DataFrame:
    """Every sampler on every corpus and number of topics."""
    out = []
    for key in keys:
        docs = documents(spark, d, key)
        out += [("samplers", key, k, s, *run(docs, k, EngineConfig(sampler=s, kernel=kernel, eval_every=epochs), epochs)) for k in topics for s in samplers]
    return rows_of(spark, out)


def level_race(spark: SparkSession, d: str, key: str = "docs", topics: int = 100, samplers=("sa_tree", "mh_twopass", "hybrid"), epochs: int = 10, slack: float = 0.002) -> DataFrame:
    """(corpus, topics, sampler, level, epoch, seconds): when each sampler first reaches a level that all of them reach.

    The level is `slack` below the least of the likelihoods that the samplers end with. Likelihoods are not in the seconds.
    """
    docs, runs = documents(spark, d, key), {}
    for name in samplers:
        e = TopicEngine(TopicConfig(topics=topics, topic_threshold=min(600, topics - 1)), EngineConfig(sampler=name, kernel="vector", blocks=0))
        e.fit(docs, epochs)
        runs[name] = e.history
    level = min(max(r.loglik for r in h) for h in runs.values()) * (1 + slack)
    rows = [(name, r.epoch, sum(x.seconds for x in h[: i + 1]), r.loglik) for name, h in runs.items() for i, r in enumerate(h)]
    history = spark.createDataFrame(rows, "sampler string, epoch int, seconds double, loglik double")
    return time_to_level(history, F.lit(level)).select(F.lit(key).alias("corpus"), F.lit(topics).alias("topics"), "sampler", F.lit(level).alias("level"), "epoch", "seconds")


def traffic_by_epoch(spark: SparkSession, d: str, key: str = "baskets", topics: int = 1000, parts: int = 64, epochs: int = 3, codec: str = "compact") -> DataFrame:
    """(epoch, pull, moved): bytes of a real run's epochs if all rows are pulled, and with pushing by the sizes of the epoch before."""
    docs, rows = documents(spark, d, key), []
    engine = TopicEngine(TopicConfig(topics=topics, topic_threshold=topics), EngineConfig(sampler="sa_tree", kernel="vector", blocks=parts, exchange="asymmetric", placement="skew", codec=codec, eval_every=epochs + 1))
    state = stored(start(docs, engine.cfg), "traffic-start")
    engine.prepare(state)
    for epoch in range(1, epochs + 1):
        both = [bytes_moved(state, state, engine.exchange(pushed=p)).first() for p in (False, True)]
        rows.append((epoch, float(both[0]["bytes_pulled"]), float(both[1]["bytes_pulled"] + both[1]["bytes_pushed"])))
        state = engine.epoch(state, epoch)[0]
    return cumulative_traffic(spark.createDataFrame(rows, "epoch int, pull double, moved double"))


def epoch_meter(spark: SparkSession, d: str, key: str = "docs", topics: int = 100, presets=("full", "lesion_no_asymmetric", "lesion_no_slices", "all_off")) -> DataFrame:
    """What one epoch of a system moves by Spark's own counters."""
    docs, rows = documents(spark, d, key), []
    for name in presets:
        engine = TopicEngine(TopicConfig(topics=topics, topic_threshold=min(600, topics - 1)), PRESETS[name])
        state = stored(start(docs, engine.cfg), "meter-start")
        engine.prepare(state)
        with metered(spark) as got:
            engine.epoch(state, 1)
        t = got[0]
        rows.append((key, name, t.stages, t.tasks, t.run_ms, t.shuffle_write, t.shuffle_read, t.spilled))
    return spark.createDataFrame(rows, "corpus string, system string, stages long, tasks long, task_ms long, shuffle_written long, shuffle_read long, spilled long")


def length_crossover(spark: SparkSession, d: str, topics: int = 200, edges=(0, 200, 400, 600, 1200, 2000), epochs: int = 2) -> DataFrame:
    """Seconds of both samplers by band of document length."""
    docs, out = documents(spark, d, "docs"), []
    for lo, hi in zip(edges[:-1], edges[1:], strict=True):
        part = stored(docs.where((F.size("w") >= lo) & (F.size("w") < hi)), "band")
        out += [("length", f"[{lo},{hi})", topics, s, *run(part, topics, EngineConfig(sampler=s, kernel="vector", eval_every=epochs), epochs)) for s in ("sa_tree", "mh_twopass")]
    return rows_of(spark, out)


def topic_crossover(spark: SparkSession, d: str, topics=(50, 200, 800), epochs: int = 2) -> DataFrame:
    """Seconds of both samplers on long documents by number of topics."""
    docs = documents(spark, d, "docs_long")
    return rows_of(spark, [("topics", "docs_long", k, s, *run(docs, k, EngineConfig(sampler=s, kernel="vector", eval_every=epochs), epochs)) for k in topics for s in ("sa_tree", "mh_twopass")])


def systems(spark: SparkSession, d: str, key: str = "turns", topics: int = 50, epochs: int = 2) -> DataFrame:
    """All optimisations against the two systems compared with, and with single ones off."""
    docs = documents(spark, d, key)
    return rows_of(spark, [("systems", key, topics, name, *run(docs, topics, e, epochs)) for name, e in PRESETS.items()])


def balance_effect(spark: SparkSession, d: str, topics: int = 50, epochs: int = 5) -> DataFrame:
    """The hybrid with and without step counts that follow the acceptance rate."""
    docs = documents(spark, d, "docs")
    return rows_of(spark, [("balance", "docs", topics, str(b), *run(docs, topics, EngineConfig(sampler="hybrid", kernel="vector", eval_every=epochs), epochs, balance=b)) for b in (True, False)])


def scaling(spark: SparkSession, d: str, key: str = "docs", topics: int = 50, copies=(1, 2, 4), epochs: int = 1) -> DataFrame:
    """Seconds over copies of a corpus with shifted ids."""
    docs, out = documents(spark, d, key), []
    top = docs.agg(F.max("doc_id")).first()[0] + 1
    for n in copies:
        big = stored(docs.select(F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("c"), "doc_id", "w").select((F.col("doc_id") + F.col("c") * top).alias("doc_id"), "w"), "scaled")
        out.append(("scaling", f"{key} x{n}", topics, "hybrid", *run(big, topics, EngineConfig(sampler="hybrid", kernel="vector", blocks=16), epochs)))
    return rows_of(spark, out)


def exchange_effect(spark: SparkSession, d: str, topics: int = 1000, parts: int = 300, keys=("baskets", "shoppers", "clicks", "docs")) -> DataFrame:
    """Entries an epoch moves with and without pushing, by corpus."""
    out = None
    for key in keys:
        words = corpus(spark, d, key)
        v = volumes(named_degrees(words), parts, topics).select(F.lit(key).alias("corpus"), "*")
        out = v if out is None else out.unionByName(v)
    return out
