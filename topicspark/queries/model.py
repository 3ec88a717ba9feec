"""Model primitives: tokens, vocabulary, counts, conditional, estimates."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..config import TopicConfig
from ..functions.shared import stored
from ..operators import samplers_sql as S
from ..operators.generate import generate_like
from ..operators.state import doc_topic, doc_topic_rows, identities, theta
from ..operators.tokens import band_of, build_vocab, doc_lengths, encode, frequency_band, words
from ..plans.engine import EngineConfig, TopicEngine
from ..sources.corpora import spread
from .base import ALPHA, BETA, CFG, K, base_sql, corpus, dense_sql, model, table, tok_sql, weights_sql

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLES[fn.__name__] = sql
        return fn

    return add


@query(f"WITH {tok_sql('items')} SELECT doc_id, pos, word FROM tok")
def tokens_flat(spark: SparkSession, d: str) -> DataFrame:
    return corpus(spark, d, "items")


@query(base_sql("docs") + " SELECT word, word_id, d_w, df FROM vocab ORDER BY d_w DESC, word LIMIT 100")
def vocab_top(spark: SparkSession, d: str) -> DataFrame:
    return build_vocab(corpus(spark, d, "docs")).orderBy(F.desc("d_w"), "word").limit(100)


@query(base_sql("docs") + " SELECT doc_id, count(*) AS length, string_agg(word_id::VARCHAR, ' ' ORDER BY pos) AS ids FROM z GROUP BY doc_id")
def encoded_docs(spark: SparkSession, d: str) -> DataFrame:
    words = corpus(spark, d, "docs")
    return encode(words, build_vocab(words)).select("doc_id", F.size("w").cast("long").alias("length"), F.array_join(F.col("w").cast("array<string>"), " ").alias("ids"))


BAND_SQL = "CASE WHEN length >= 2000 THEN 5 WHEN length >= 1200 THEN 4 WHEN length >= 600 THEN 3 WHEN length >= 400 THEN 2 WHEN length >= 200 THEN 1 ELSE 0 END"


@query(f"WITH {tok_sql('docs')}, len AS (SELECT doc_id, count(*) AS length FROM tok GROUP BY ALL) SELECT {BAND_SQL} AS band, count(*) AS docs, sum(length)::BIGINT AS tokens FROM len GROUP BY ALL")
def doc_length_hist(spark: SparkSession, d: str) -> DataFrame:
    return doc_lengths(corpus(spark, d, "docs")).groupBy(band_of(F.col("length")).alias("band")).agg(F.count("*").alias("docs"), F.sum("length").alias("tokens"))


@query(f"WITH {tok_sql('docs')} SELECT count(DISTINCT doc_id) AS docs, count(DISTINCT word) AS words, count(*) AS tokens, round(count(*) / count(DISTINCT doc_id), 6) AS mean_length FROM tok")
def corpus_stats(spark: SparkSession, d: str) -> DataFrame:
    t = corpus(spark, d, "docs")
    return t.agg(F.count_distinct("doc_id").alias("docs"), F.count_distinct("word").alias("words"), F.count("*").alias("tokens")).withColumn("mean_length", F.round(F.col("tokens") / F.col("docs"), 6))


@query()
def corpus_stats_approx(spark: SparkSession, d: str) -> DataFrame:
    t = corpus(spark, d, "docs")
    return t.agg(F.approx_count_distinct("doc_id", 0.02).alias("docs"), F.approx_count_distinct("word", 0.02).alias("words"), F.count("*").alias("tokens"))


@query(f"WITH {tok_sql('docs')}, w AS (SELECT word, count(*) AS d_w FROM tok GROUP BY ALL) SELECT (length(d_w::VARCHAR) - 1)::INT AS band, count(*) AS words, sum(d_w)::BIGINT AS tokens FROM w GROUP BY ALL")
def word_freq_bands(spark: SparkSession, d: str) -> DataFrame:
    w = corpus(spark, d, "docs").groupBy("word").agg(F.count("*").alias("d_w"))
    return w.groupBy(frequency_band(F.col("d_w")).alias("band")).agg(F.count("*").alias("words"), F.sum("d_w").alias("tokens"))


@query(base_sql() + " SELECT doc_id, pos, word_id, topic FROM z")
def init_topics(spark: SparkSession, d: str) -> DataFrame:
    return model(spark, d).tokens


@query(base_sql() + " SELECT word_id, topic, n FROM cw")
def word_topic_counts(spark: SparkSession, d: str) -> DataFrame:
    return model(spark, d).cw


@query(base_sql() + " SELECT doc_id, topic, n FROM cd")
def doc_topic_counts(spark: SparkSession, d: str) -> DataFrame:
    return doc_topic_rows(model(spark, d).docs)


@query(base_sql() + " SELECT topic, n FROM ck")
def topic_totals(spark: SparkSession, d: str) -> DataFrame:
    return model(spark, d).ck


@query(
    base_sql()
    + """ SELECT 'topic by word' AS identity, count(*) AS checked, 0::BIGINT AS violations FROM ck UNION ALL SELECT 'topic by document', count(*), 0 FROM ck
    UNION ALL SELECT 'word degree', count(*), (SELECT count(*) FROM (SELECT word_id, sum(n) AS s FROM cw GROUP BY ALL) JOIN vocab USING (word_id) WHERE s <> d_w) FROM vocab
    UNION ALL SELECT 'document length', count(*), (SELECT count(*) FROM (SELECT doc_id, sum(n) AS s FROM cd GROUP BY ALL) JOIN len USING (doc_id) WHERE s <> length) FROM len"""
)
def count_identities(spark: SparkSession, d: str) -> DataFrame:
    """Each identity's rows are counted and compared in one pass; the count tables are stored, as two identities read each."""
    m = model(spark, d)
    cw, ck = stored(m.cw, "word-counts"), stored(m.ck, "totals")
    row = lambda name, j: j.agg(F.count("want").alias("checked"), F.count_if(~F.col("got").eqNullSafe(F.col("want"))).alias("violations")).select(F.lit(name).alias("identity"), "checked", "violations")
    return reduce(DataFrame.unionByName, [row(name, j) for name, _key, j in identities(m.tokens, cw, m.cd, ck)])


@query(base_sql("items") + weights_sql() + f", t AS (SELECT doc_id, pos, sum(phi * (cdk + {ALPHA})) AS total FROM wts GROUP BY ALL) SELECT doc_id, pos, k AS topic, round(phi * (cdk + {ALPHA}) / total, 9) AS p FROM wts JOIN t USING (doc_id, pos)")
def eq1_weights(spark: SparkSession, d: str) -> DataFrame:
    """All weights of all tokens, written out: on the smallest corpus."""
    rows = model(spark, d, "items").counted().withColumn("weights", S.conditional("topic", CFG, F.col("v"))).withColumn("total", S.running_total(F.col("weights")))
    return rows.select("doc_id", "pos", "total", F.posexplode("weights").alias("topic", "x")).select("doc_id", "pos", "topic", F.round(F.col("x") / F.col("total"), 9).alias("p"))


@query(base_sql() + f", p AS (SELECT cw.topic, word_id, (cw.n + {BETA}) / (ck.n + v.v * {BETA}) AS phi FROM cw JOIN ck USING (topic) CROSS JOIN v), r AS (SELECT *, row_number() OVER (PARTITION BY topic ORDER BY phi DESC, word_id) AS rank FROM p) SELECT topic, rank::INT AS rank, word_id, round(phi, 9) AS phi FROM r WHERE rank <= 5")
def phi_top(spark: SparkSession, d: str) -> DataFrame:
    rows = _phi(model(spark, d))
    rank = F.row_number().over(W.partitionBy("topic").orderBy(F.desc("phi"), "word_id"))
    return rows.withColumn("rank", rank).where("rank <= 5").select("topic", "rank", "word_id", F.round("phi", 9).alias("phi"))


def _phi(m) -> DataFrame:
    ck = m.ck.withColumnRenamed("n", "nk").crossJoin(m.size)
    return m.cw.join(F.broadcast(ck), "topic").select("topic", "word_id", ((F.col("n") + BETA) / (F.col("nk") + F.col("v") * BETA)).alias("phi"))


@query(base_sql() + f", t AS (SELECT cd.doc_id, topic, (n + {ALPHA}) / (length + {K} * {ALPHA}) AS theta FROM cd JOIN len USING (doc_id)) SELECT doc_id, arg_min(topic, (-theta, topic)) AS topic, round(max(theta), 9) AS theta FROM t GROUP BY doc_id")
def theta_dominant(spark: SparkSession, d: str) -> DataFrame:
    best = F.min(F.struct(-F.col("theta"), F.col("topic")))
    return theta(model(spark, d).cd, CFG).groupBy("doc_id").agg(best.alias("b")).select("doc_id", F.col("b.topic").alias("topic"), F.round(-F.col("b").getField("col1"), 9).alias("theta"))


@query(
    base_sql() + weights_sql() + dense_sql()
    + f""", e AS (SELECT 0 AS epoch, doc_id, topic FROM z UNION ALL SELECT 1, doc_id, new_topic FROM dense), c AS (SELECT epoch, doc_id, topic, count(*) AS n FROM e GROUP BY ALL)
    SELECT doc_id, topic, round(sum((n + {ALPHA}) / (length + {K} * {ALPHA})) / 2 + (2 - count(*)) * {ALPHA} / (any_value(length) + {K} * {ALPHA}) / 2, 6) AS theta FROM c JOIN len USING (doc_id) GROUP BY ALL"""
)
def posterior_mean(spark: SparkSession, d: str) -> DataFrame:
    m = model(spark, d)
    after = S.dense_epoch(m.counted(), F.col("v"), CFG, 1).select("doc_id", F.col("new_topic").alias("topic"))
    return average_theta([m.tokens.select("doc_id", "topic"), after], CFG)


def average_theta(samples: list[DataFrame], cfg: TopicConfig) -> DataFrame:
    """Mean of theta over sampled states (after burn-in, thinned); pairs in no sample keep the prior share."""
    counts = None
    for i, s in enumerate(samples):
        c = doc_topic(s).withColumn("sample", F.lit(i))
        counts = c if counts is None else counts.unionByName(c)
    length = samples[0].groupBy("doc_id").agg(F.count("*").alias("length"))
    n = len(samples)
    share = lambda x: (x + cfg.a) / (F.col("length") + cfg.topics * cfg.a)
    seen = counts.join(length, "doc_id").groupBy("doc_id", "topic").agg(F.sum(share(F.col("n"))).alias("s"), F.count("*").alias("c"), F.first("length").alias("length"))
    return seen.select("doc_id", "topic", F.round(F.col("s") / n + (F.lit(n) - F.col("c")) * share(F.lit(0)) / n, 6).alias("theta"))


@query()
def generated_corpus(spark: SparkSession, d: str) -> DataFrame:
    """Planted documents as long as the given ones, under their ids."""
    docs = spread(table(spark, d, "documents").select("doc_id", "text"))
    lengths = docs.select("doc_id", F.size(words(F.coalesce("text", F.lit("")))).alias("length"))
    return generate_like(lengths, vocab=200, topics=5, seed=42)


@query()
def fit_smoke(spark: SparkSession, d: str) -> DataFrame:
    m = model(spark, d)
    engine = TopicEngine(TopicConfig(topics=10, topic_threshold=9), EngineConfig(sampler="hybrid", kernel="vector", blocks=0))
    engine.fit(m.docs.select("doc_id", "w"), 2)
    return spark.createDataFrame([(r.epoch, r.proposed, r.accepted, r.loglik) for r in engine.history], "epoch int, proposed long, accepted long, loglik double")
