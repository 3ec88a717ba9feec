"""The experiments on the given tables, as result tables."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import TopicConfig
from ..operators import placement as P
from ..operators.encoding import csr_size
from ..operators.exchange import size_cache
from ..operators.quality import cumulative_traffic
from ..operators.state import doc_topic, theta
from ..operators.tokens import band_of, doc_lengths
from ..functions.shared import stored
from ..plans.baselines import builtin_variational
from ..plans.engine import EngineConfig, TopicEngine
from ..plans.workloads import epoch_meter, exchange_effect, length_crossover, level_race, traffic_by_epoch
from ..sources.corpora import CORPORA
from .base import CFG, K, _texts, base_sql, corpus, model, table, tok_sql
from .exchange import BAND_TAIL, CUMULATIVE, IMBALANCE, _imbalance, _methods, _per_epoch, by_band, cost_sql, degrees, epoch_sql, methods_sql
from .model import BAND_SQL
from .samplers import WORD_PASS, _word_pass

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLES[fn.__name__] = sql
        return fn

    return add


def _each(sql: str) -> str:
    return " UNION ALL ".join(sql.format(key=k, texts=_texts(k)) for k in CORPORA)


@query(_each("SELECT '{key}' AS corpus, count(DISTINCT doc_id) AS docs, count(DISTINCT word) AS words, count(*) AS tokens, round(count(*) / count(DISTINCT doc_id), 4) AS mean_length FROM (SELECT doc_id, unnest(w) AS word FROM ({texts}))"))
def w_dataset_table(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for k in CORPORA:
        t = corpus(spark, d, k).agg(F.count_distinct("doc_id").alias("docs"), F.count_distinct("word").alias("words"), F.count("*").alias("tokens"))
        t = t.select(F.lit(k).alias("corpus"), "docs", "words", "tokens", F.round(F.col("tokens") / F.col("docs"), 4).alias("mean_length"))
        out = t if out is None else out.unionByName(t)
    return out


@query(
    "WITH len AS (" + _each("SELECT '{key}' AS corpus, len(w) AS length FROM ({texts}) WHERE len(w) > 0")
    + ") SELECT corpus, count(*) AS docs, round(avg((length > 1000)::INT), 6) AS long_docs, round(sum(CASE WHEN length > 1000 THEN length ELSE 0 END) / sum(length), 6) AS long_tokens, round(avg((length >= 600)::INT), 6) AS over_threshold FROM len GROUP BY ALL"
)
def w_length_distribution(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for k in CORPORA:
        t = doc_lengths(corpus(spark, d, k)).select(F.lit(k).alias("corpus"), "length")
        out = t if out is None else out.unionByName(t)
    share = lambda c: F.round(F.avg(F.when(c, 1).otherwise(0)), 6)
    n = F.col("length")
    return out.groupBy("corpus").agg(F.count("*").alias("docs"), share(n > 1000).alias("long_docs"), F.round(F.sum(F.when(n > 1000, n).otherwise(0)) / F.sum(n), 6).alias("long_tokens"), share(n >= 600).alias("over_threshold"))


@query()
def w_sampler_matrix_smoke(spark: SparkSession, d: str) -> DataFrame:
    """Likelihood after two epochs of every sampler on whole conversations, whole-block kernels where there are any."""
    m, rows = model(spark, d, "threads"), []
    docs = stored(m.docs.select("doc_id", "w"), "matrix-docs")
    for name in ("dense", "sa_tree", "sa_alias", "mh_interleaved", "mh_twopass", "hybrid"):
        fast = name in ("sa_tree", "mh_twopass", "hybrid")
        engine = TopicEngine(TopicConfig(topics=K, topic_threshold=K - 1), EngineConfig(sampler=name, kernel="vector" if fast else "sequential", blocks=0, eval_every=2))
        began = time.perf_counter()
        engine.fit(docs, 2)
        rows.append((name, time.perf_counter() - began, engine.history[-1].loglik))
    return spark.createDataFrame(rows, "sampler string, seconds double, loglik double")


@query(
    WORD_PASS
    + f", acc AS (SELECT doc_id, sum(accepted) / sum(proposed) AS pi FROM wp GROUP BY ALL), kd AS (SELECT doc_id, count(*) AS k_d FROM cd GROUP BY ALL) SELECT {K} AS topics, round(avg(k_d), 6) AS k_d, round(avg(pi), 6) AS acceptance, round(avg(k_d * pi), 6) AS lambda FROM acc JOIN kd USING (doc_id)"
)
def w_lambda(spark: SparkSession, d: str) -> DataFrame:
    m = model(spark, d)
    pi = _word_pass(m).groupBy("doc_id").agg((F.sum("accepted") / F.sum("proposed")).alias("pi"))
    kd = doc_topic(m.tokens).groupBy("doc_id").agg(F.count("*").alias("k_d"))
    r = pi.join(kd, "doc_id").agg(F.round(F.avg("k_d"), 6).alias("k_d"), F.round(F.avg("pi"), 6).alias("acceptance"), F.round(F.avg(F.col("k_d") * F.col("pi")), 6).alias("lambda"))
    return r.select(F.lit(K).alias("topics"), "k_d", "acceptance", "lambda")


@query(
    f"WITH {tok_sql('docs')}, len AS (SELECT doc_id, count(*) AS length FROM tok GROUP BY ALL), b AS (SELECT {BAND_SQL} AS band, length FROM len)"
    " SELECT band, count(*) AS docs, sum(length)::BIGINT AS tokens, sum(length * least(length, 8000))::BIGINT AS sa_cost, sum(2 * length)::BIGINT AS mh_cost, CASE WHEN max(band) <= 2 THEN 'sa' ELSE 'mh' END AS routed FROM b GROUP BY band"
)
def w_length_bands(spark: SparkSession, d: str) -> DataFrame:
    """The bands of the length experiment with both cost models at 8000 topics (bench.py times them)."""
    n = F.col("length")
    b = doc_lengths(corpus(spark, d, "docs")).withColumn("band", band_of(n))
    g = b.groupBy("band").agg(F.count("*").alias("docs"), F.sum(n).alias("tokens"), F.sum(n * F.least(n, F.lit(8000))).alias("sa_cost"), F.sum(n * 2).alias("mh_cost"))
    return g.withColumn("routed", F.when(F.col("band") <= 2, "sa").otherwise("mh"))


_KS = (100, 200, 400, 600, 800, 1000)


@query(
    f"WITH {tok_sql('docs_long')}, len AS (SELECT doc_id, count(*) AS length FROM tok GROUP BY ALL), ks AS (SELECT unnest([{', '.join(map(str, _KS))}])::INT AS topics)"
    " SELECT topics, sum(length * least(length, topics))::BIGINT AS sa_cost, sum(length * 600)::BIGINT AS mh_cost, CASE WHEN topics <= 600 THEN 'sa' ELSE 'mh' END AS routed FROM len, ks GROUP BY ALL"
)
def w_k_crossover(spark: SparkSession, d: str) -> DataFrame:
    """Cost models on long documents over the number of topics; a proposal weighs as 600 traversed entries."""
    n = F.col("length")
    ks = spark.createDataFrame([(k,) for k in _KS], "topics int")
    rows = doc_lengths(corpus(spark, d, "docs_long")).crossJoin(F.broadcast(ks))
    return rows.groupBy("topics").agg(F.sum(n * F.least(n, F.col("topics").cast("long"))).alias("sa_cost"), F.sum(n * 600).alias("mh_cost")).withColumn("routed", F.when(F.col("topics") <= 600, "sa").otherwise("mh"))


@query(epoch_sql("baskets", 300) + CUMULATIVE)
def w_comm_saved(spark: SparkSession, d: str) -> DataFrame:
    c = cumulative_traffic(_per_epoch(degrees(spark, d, "baskets"), 300))
    return c.select("epoch", F.round("pull", 3).alias("pull"), F.round("moved", 3).alias("moved"), F.round("saved", 6).alias("saved"))


@query(methods_sql(96, 8, "docs", 1000, 64) + IMBALANCE.format(n=8))
def w_partition_balance(spark: SparkSession, d: str) -> DataFrame:
    return _imbalance(_methods(spark, P.word_costs(degrees(spark, d, "docs"), 1000, 64), 96, 8), 8)


@query(
    base_sql("suppliers")
    + f", r AS (SELECT word_id, count(*) AS nnz, max(n) AS largest, sum(n) AS d_w FROM cw GROUP BY ALL), s AS (SELECT *, CASE WHEN nnz = {K} THEN 5 + nnz * (CASE WHEN largest <= 255 THEN 1 ELSE 2 END) ELSE 5 + nnz * (1 + CASE WHEN largest <= 255 THEN 1 ELSE 2 END) END AS bytes FROM r)"
    " SELECT sum(bytes * least(64, d_w))::BIGINT AS compact, sum((8 * nnz + 8) * least(64, d_w))::BIGINT AS csr, round(sum((8 * nnz + 8) * least(64, d_w)) / sum(bytes * least(64, d_w)), 6) AS ratio FROM s"
)
def w_encoding_effect(spark: SparkSession, d: str) -> DataFrame:
    """Bytes pulled in an epoch by 64 sharers, compact and plain."""
    m = model(spark, d, "suppliers")
    cache = size_cache(m.cw, K).join(m.cw.groupBy("word_id").agg(F.sum("n").alias("d_w")), "word_id")
    times = F.least(F.lit(64), F.col("d_w"))
    return cache.agg(F.sum(F.col("bytes") * times).alias("compact"), F.sum(csr_size(F.col("nnz")) * times).alias("csr")).withColumn("ratio", F.round(F.col("csr") / F.col("compact"), 6))


@query(cost_sql("docs", 8000, 1000) + BAND_TAIL)
def w_traffic_by_band(spark: SparkSession, d: str) -> DataFrame:
    return by_band(P.word_costs(degrees(spark, d, "docs"), 8000, 1000))


@query(base_sql("docs") + ", c AS (SELECT lang, z.topic, count(*) AS tokens FROM z JOIN documents USING (doc_id) GROUP BY ALL) SELECT lang, arg_min(topic, (-tokens, topic)) AS topic, max(tokens) AS tokens FROM c GROUP BY lang")
def w_topics_by_lang(spark: SparkSession, d: str) -> DataFrame:
    m = model(spark, d, "docs")
    rows = m.cd.join(table(spark, d, "documents").select("doc_id", "lang"), "doc_id").groupBy("lang", "topic").agg(F.sum("n").alias("tokens"))
    return rows.groupBy("lang").agg(F.min(F.struct((-F.col("tokens")).alias("t"), F.col("topic").alias("k"))).alias("b")).select("lang", F.col("b.k").alias("topic"), (-F.col("b.t")).alias("tokens"))


@query(base_sql("shoppers") + ", d AS (SELECT z.topic, c_mktsegment, r_name FROM z JOIN customer ON doc_id = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey) SELECT coalesce(c_mktsegment, '*') AS segment, coalesce(r_name, '*') AS region, coalesce(topic, -1) AS topic, count(*) AS tokens FROM d GROUP BY CUBE (c_mktsegment, r_name, topic)")
def w_topic_cube(spark: SparkSession, d: str) -> DataFrame:
    t = lambda n: table(spark, d, n)
    cd = model(spark, d, "shoppers").cd
    place = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    rows = cd.join(place, F.col("doc_id") == F.col("c_custkey"))
    cube = rows.cube("c_mktsegment", "r_name", "topic").agg(F.sum("n").alias("tokens"))
    return cube.select(F.coalesce("c_mktsegment", F.lit("*")).alias("segment"), F.coalesce("r_name", F.lit("*")).alias("region"), F.coalesce("topic", F.lit(-1)).alias("topic"), "tokens")


@query(base_sql("docs") + f", t AS (SELECT cd.doc_id, topic, (n + {CFG.a}) / (length + {K * CFG.a}) AS theta FROM cd JOIN len USING (doc_id)) SELECT quality, toxic, topic, count(*) AS docs, round(avg(theta), 6) AS theta FROM t JOIN labels USING (doc_id) GROUP BY ALL")
def w_topic_quality(spark: SparkSession, d: str) -> DataFrame:
    rows = theta(model(spark, d, "docs").cd, CFG).join(table(spark, d, "labels"), "doc_id")
    return rows.groupBy("quality", "toxic", "topic").agg(F.count("*").alias("docs"), F.round(F.avg("theta"), 6).alias("theta"))


@query()
def w_builtin_baseline(spark: SparkSession, d: str) -> DataFrame:
    """Spark's own variational model on the same small corpus, as an outside reference."""
    m = model(spark, d)
    r = builtin_variational(m.docs, m.vocab.count(), K)
    return spark.createDataFrame([(r["log_likelihood"], r["log_perplexity"])], "log_likelihood double, log_perplexity double")


@query(
    " UNION ALL ".join(f"SELECT '{k}' AS corpus, * FROM ({cost_sql(k, 1000, 300)} SELECT round(sum(pull), 3) AS pull, round(sum(push), 3) AS push, round(sum(cost), 3) AS asymmetric, round(1 - sum(cost) / sum(pull), 6) AS saved FROM costs)" for k in ("baskets", "shoppers", "clicks", "docs"))
)
def w_exchange_effect(spark: SparkSession, d: str) -> DataFrame:
    """Entries an epoch moves with and without pushing, by corpus."""
    return exchange_effect(spark, d).select("corpus", *[F.round(c, 3).alias(c) for c in ("pull", "push", "asymmetric")], F.round("saved", 6).alias("saved"))


@query()
def w_time_to_level(spark: SparkSession, d: str) -> DataFrame:
    """Seconds until each sampler reaches a level that all reach, measured on the documents."""
    return level_race(spark, d, topics=50, epochs=4)


@query()
def w_traffic_epochs(spark: SparkSession, d: str) -> DataFrame:
    """Bytes of the epochs of a real run on baskets, all pulled and with pushing, summed so far."""
    return traffic_by_epoch(spark, d)


@query()
def w_epoch_meter(spark: SparkSession, d: str) -> DataFrame:
    """Shuffle and spill of an epoch by system, from Spark's counters."""
    return epoch_meter(spark, d, topics=50)


@query()
def w_length_race(spark: SparkSession, d: str) -> DataFrame:
    """Seconds of both families by band of document length."""
    return length_crossover(spark, d, topics=100, epochs=1)
