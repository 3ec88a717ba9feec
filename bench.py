"""Headline queries and epochs at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

python bench.py            the queries and one epoch of each sampler, timed
python bench.py --lesion   every system and every variant with one optimisation off (more runs, more lines)
python bench.py --columns  the column forms of the samplers too
"""

from __future__ import annotations

import json
import os
import sys
import time

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", str(os.cpu_count()))
QUERIES = (
    "log_joint", "asymmetric_volume", "word_costs", "skew_slices", "placement_imbalance", "encoding_ratio",
    "w_dataset_table", "w_length_distribution", "w_traffic_by_band", "vocab_top", "encoded_docs", "fold_in", "stream_word_freq",
)


def session():
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("topicspark-bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    return s


def timed(fn) -> float:
    began = time.perf_counter()
    fn()
    return time.perf_counter() - began


#: Column forms of the samplers: checks of the kernels, over all documents since round 2 (over 200 benchmark items before).
COLUMNS = ("dense_epoch", "sa_tree_sql", "word_pass", "doc_pass")
#: Documents by number of words; the corpora of the samplers are parts of one encoded table.
PARTS = {"docs": (0, 1 << 31), "docs_short": (0, 200), "docs_long": (600, 1 << 31)}


def encoded(spark, key: str = "docs"):
    from topicspark.functions.shared import stored
    from topicspark.operators.tokens import build_vocab, encode
    from topicspark.sources.corpora import corpus

    words = corpus(spark, SF, key)
    return stored(encode(words, build_vocab(words)), "bench-docs")


def epochs(docs, key: str, topics: int, sampler: str, n: int = 2, **options) -> dict:
    """Seconds of the best epoch, tokens a second and core, likelihood reached."""
    from pyspark.sql import functions as F

    from topicspark.config import TopicConfig
    from topicspark.plans.engine import EngineConfig, TopicEngine

    lo, hi = PARTS[key]
    docs = docs.where((F.size("w") >= lo) & (F.size("w") < hi))
    tokens = docs.agg(F.sum(F.size("w"))).first()[0]
    cfg = TopicConfig(topics=topics, topic_threshold=min(600, topics - 1), **options.pop("topic", {}))
    engine = TopicEngine(cfg, EngineConfig(sampler=sampler, blocks=2 * int(CPUS), eval_every=n, **options))
    engine.fit(docs, n)
    best = min(r.seconds for r in engine.history)
    return {"seconds": round(best, 3), "tokens": tokens, "tokens_per_s_core": round(tokens / best / int(CPUS)), "loglik": engine.history[-1].loglik}


def main() -> None:
    from topicspark.queries import all_queries

    spark, known, took = session(), all_queries(), {}
    for name in QUERIES + COLUMNS * ("--columns" in sys.argv):
        took[name] = round(timed(lambda n=name: known[n](spark, SF).write.format("noop").mode("overwrite").save()), 3)
        print(name, took[name], file=sys.stderr, flush=True)
    runs, docs = {}, encoded(spark)
    for key, sampler in (("docs_short", "sa_tree"), ("docs_short", "mh_twopass"), ("docs_long", "sa_tree"), ("docs_long", "mh_twopass"), ("docs", "hybrid")):
        r = epochs(docs, key, 200, sampler, kernel="vector")
        runs[f"{key}/{sampler}"] = r
        took[f"epoch_{key}_{sampler}"] = r["seconds"]
        print(key, sampler, r, file=sys.stderr, flush=True)
    if "--lesion" in sys.argv:
        from topicspark.config import TopicConfig
        from topicspark.plans.engine import PRESETS, TopicEngine

        turns = encoded(spark, "turns")
        for name, preset in PRESETS.items():
            engine = TopicEngine(TopicConfig(topics=200), preset)
            engine.fit(turns, 2)
            runs[f"lesion/{name}"] = {"seconds": round(min(r.seconds for r in engine.history), 3), "loglik": engine.history[-1].loglik}
            print(name, runs[f"lesion/{name}"], file=sys.stderr, flush=True)
    print(json.dumps({"metric": "headline queries and epochs", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF.rsplit("sf", 1)[-1], "epochs": runs}))


if __name__ == "__main__":
    main()
