"""Topics of unseen documents under frozen counts of a trained corpus."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import TopicConfig
from ..functions.draws import uniform
from .samplers_sql import first_reaching, running_total
from .state import count_rows, doc_topic, totals_row, word_topic


def fold(held: DataFrame, trained: DataFrame, cfg: TopicConfig, epoch: int) -> DataFrame:
    """held, trained (doc_id, pos, word_id, topic) -> (doc_id, pos, word_id, new_topic); words never trained on leave."""
    cw = count_rows(word_topic(trained), "word_id", cfg.topics, "cw")
    held = held.join(cw.select("word_id"), "word_id", "left_semi")
    cd = count_rows(doc_topic(held), "doc_id", cfg.topics, "cd")
    frozen = totals_row(trained, cfg.topics).crossJoin(trained.agg(F.count_distinct("word_id").alias("v")))
    rows = held.join(cw, "word_id").join(cd, "doc_id").crossJoin(F.broadcast(frozen))
    own = lambda k: F.get("cd", k) - F.when(k == F.col("topic"), 1).otherwise(0)
    w = F.transform(F.sequence(F.lit(0), F.lit(cfg.topics - 1)), lambda k: (F.get("cw", k) + cfg.beta) / (F.get("ck", k) + F.col("v") * cfg.beta) * (own(k) + cfg.a))
    rows = rows.withColumn("w", w).withColumn("x", uniform(cfg.seed, epoch, F.col("doc_id"), F.col("pos"), 0) * running_total(F.col("w")) * (1 - 1e-15))
    return rows.select("doc_id", "pos", "word_id", first_reaching(F.col("w"), F.col("x")).alias("new_topic"))
