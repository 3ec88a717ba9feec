"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..config import TopicConfig
from ..functions.special import lgamma


def doc_part(cd: DataFrame, cfg: TopicConfig) -> DataFrame:
    """One row: the document side of the log joint likelihood, over non-zeros."""
    ka = cfg.topics * cfg.a
    entries = cd.agg(F.sum(lgamma(F.col("n") + cfg.a) - lgamma(F.lit(cfg.a))).alias("x"))
    docs = cd.groupBy("doc_id").agg(F.sum("n").alias("length")).agg(F.sum(lgamma(F.lit(ka)) - lgamma(F.col("length") + ka)).alias("y"))
    return entries.crossJoin(docs).select((F.col("x") + F.col("y")).alias("doc_part"))


def word_part(cw: DataFrame, ck: DataFrame, vocab: Column, cfg: TopicConfig) -> DataFrame:
    """One row: the word side; `vocab` is a column of one-row tables joined in by the caller."""
    entries = cw.agg(F.sum(lgamma(F.col("n") + cfg.beta) - lgamma(F.lit(cfg.beta))).alias("x"), F.count_distinct("word_id").alias("v"))
    vb = vocab * cfg.beta
    totals = ck.crossJoin(F.broadcast(entries)).groupBy("x").agg(F.sum(lgamma(vb) - lgamma(vb + F.col("n"))).alias("y"))
    return totals.select((F.col("x") + F.col("y")).alias("word_part"))


def log_joint(cw: DataFrame, cd: DataFrame, ck: DataFrame, cfg: TopicConfig) -> DataFrame:
    """(doc_part, word_part, log_joint). The vocabulary is the words of cw."""
    both = doc_part(cd, cfg).crossJoin(word_part(cw, ck, F.col("v"), cfg))
    return both.withColumn("log_joint", F.col("doc_part") + F.col("word_part"))


def word_loglik(cw: DataFrame, cfg: TopicConfig) -> Column:
    return F.sum(lgamma(F.col("n") + cfg.beta) - lgamma(F.lit(cfg.beta)))


def time_to_level(history: DataFrame, level: Column) -> DataFrame:
    """(sampler, epoch, seconds, loglik) -> first epoch and time at or above a level."""
    return history.where(F.col("loglik") >= level).groupBy("sampler").agg(F.min("epoch").alias("epoch"), F.min("seconds").alias("seconds"))


def speedups(times: DataFrame, by: tuple[str, ...] = ("corpus", "topics"), name: str = "sampler", cost: str = "seconds", own: str = "hybrid") -> DataFrame:
    """(by, name, cost) -> ratios of each to the one called `own` of its group, and of the best other one to it."""
    w = W.partitionBy(*by)
    single = F.min(F.when(F.col(name) != own, F.col(cost))).over(w)
    mine = F.max(F.when(F.col(name) == own, F.col(cost))).over(w)
    return times.select(*by, name, cost, (F.col(cost) / mine).alias("against_own"), (single / mine).alias("best_single"))


def cumulative_traffic(per_epoch: DataFrame) -> DataFrame:
    """(epoch, pull, moved) -> running sums and the share saved so far."""
    w = W.orderBy("epoch").rowsBetween(W.unboundedPreceding, 0)
    return per_epoch.select("epoch", F.sum("pull").over(w).alias("pull"), F.sum("moved").over(w).alias("moved")).withColumn("saved", 1 - F.col("moved") / F.col("pull"))


def npmi(tokens: DataFrame, top: DataFrame) -> DataFrame:
    """(topic, word pairs) by normalised pointwise mutual information over documents.

    top (topic, word_id) is a bounded list; only its words take part in the co-occurrence join.
    """
    docs = tokens.join(F.broadcast(top.select("word_id").distinct()), "word_id").select("doc_id", "word_id").distinct()
    n = tokens.agg(F.count_distinct("doc_id").alias("docs"))
    single = docs.groupBy("word_id").agg(F.count("*").alias("df"))
    a, b = docs.alias("a"), docs.alias("b")
    pairs = a.join(b, (F.col("a.doc_id") == F.col("b.doc_id")) & (F.col("a.word_id") < F.col("b.word_id"))).groupBy(F.col("a.word_id").alias("w1"), F.col("b.word_id").alias("w2")).agg(F.count("*").alias("both"))
    in_topic = top.alias("x").join(top.alias("y"), (F.col("x.topic") == F.col("y.topic")) & (F.col("x.word_id") < F.col("y.word_id"))).select(F.col("x.topic").alias("topic"), F.col("x.word_id").alias("w1"), F.col("y.word_id").alias("w2"))
    joined = in_topic.join(pairs, ["w1", "w2"]).join(single.select(F.col("word_id").alias("w1"), F.col("df").alias("d1")), "w1").join(single.select(F.col("word_id").alias("w2"), F.col("df").alias("d2")), "w2").crossJoin(F.broadcast(n))
    p = F.col("both") / F.col("docs")
    value = F.when(F.col("both") == F.col("docs"), 1.0).otherwise(F.ln(F.col("both") * F.col("docs") / (F.col("d1") * F.col("d2"))) / -F.ln(p))
    return joined.select("topic", "w1", "w2", "both", value.alias("npmi"))


def perplexity(held: DataFrame, phi: DataFrame, theta: DataFrame) -> DataFrame:
    """One row: exp of minus the mean log probability of held-out tokens (doc_id, word_id).

    phi (topic, word_id, phi) and theta (doc_id, topic, theta) must list every pair with mass that counts.
    """
    words = held.groupBy("doc_id", "word_id").agg(F.count("*").alias("n"))
    p = words.join(theta, "doc_id").join(phi, ["topic", "word_id"]).groupBy("doc_id", "word_id").agg(F.first("n").alias("n"), F.sum(F.col("theta") * F.col("phi")).alias("p"))
    return p.agg(F.exp(-F.sum(F.col("n") * F.ln("p")) / F.sum("n")).alias("perplexity"), F.sum("n").alias("tokens"))


def topic_diversity(cw: DataFrame, top: int = 10) -> DataFrame:
    """One row: share of distinct words among the `top` words of all topics."""
    rank = F.row_number().over(W.partitionBy("topic").orderBy(F.desc("n"), "word_id"))
    best = cw.withColumn("r", rank).where(F.col("r") <= top)
    return best.agg((F.count_distinct("word_id") / F.count("*")).alias("diversity"))
