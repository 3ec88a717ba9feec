"""Samplers: column forms with exact SQL, kernels in frozen mode against the same SQL, sequential kernels by rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import TopicConfig
from ..functions.special import complexity_ratio as ratio_of
from ..functions.special import mixing_time_bound, sa_cost
from ..operators import layouts
from ..operators import samplers_sql as S
from ..operators.state import count_rows, doc_topic, flat, totals_row
from ..operators.structures import AliasTable
from ..operators.tokens import band_of, build_vocab, doc_lengths, encode
from ..functions.shared import stored
from ..plans.engine import EngineConfig, TopicEngine, block_pass, start, totals_of, vector_doc_pass, vector_pass
from ..plans.engine import doc_pass as engine_doc_pass
from .base import ALPHA, BETA, CFG, K, base_sql, corpus, dense_sql, model, on, table, tok_sql, uniform_sql, weights_sql
from .model import BAND_SQL

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
#: Few topics route all documents to one sampler; with this threshold their length decides, as it does with many topics.
BY_LENGTH = TopicConfig(topics=K, topic_threshold=K - 1)


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLES[fn.__name__] = sql
        return fn

    return add


DENSE = base_sql() + weights_sql() + dense_sql()


@query(DENSE + " SELECT doc_id, pos, word_id, topic, new_topic FROM dense")
def dense_epoch(spark: SparkSession, d: str) -> DataFrame:
    return S.dense_epoch(model(spark, d).counted(), F.col("v"), CFG, 1)


#: The corpus of the sequential kernels, which go token by token in Python; column forms and whole-block kernels run on `docs`.
SEQUENTIAL = "threads"


def _state_of(spark: SparkSession, d: str):
    m = model(spark, d, SEQUENTIAL)
    state = start(m.docs.select("doc_id", "w"), CFG)
    return m, state, m.vocab.count(), totals_of(state, K)


def _compare(m, state: DataFrame) -> DataFrame:
    new = flat(state).select("doc_id", "pos", F.col("topic").alias("new_topic"))
    return m.tokens.join(new, ["doc_id", "pos"]).select("doc_id", "pos", "word_id", "topic", "new_topic")


@query(on(DENSE + " SELECT doc_id, pos, word_id, topic, new_topic FROM dense", SEQUENTIAL))
def dense_kernel(spark: SparkSession, d: str) -> DataFrame:
    """The sequential kernel with frozen counts must equal the column form."""
    m, state, v, ck = _state_of(spark, d)
    return _compare(m, block_pass(state, state, CFG, "dense", 1, v, ck, 4, rng="md5", freeze=True))


@query(
    base_sql() + weights_sql()
    + f" SELECT doc_id, pos, round(sum(CASE WHEN cdk > 0 THEN cdk * phi ELSE 0 END), 9) AS doc_mass, round(sum({ALPHA} * phi), 9) AS prior_mass, round(sum(phi * (cdk + {ALPHA})), 9) AS total FROM wts GROUP BY doc_id, pos"
)
def sa_split_mass(spark: SparkSession, d: str) -> DataFrame:
    m = S.sa_masses(model(spark, d).held(), F.col("v"), CFG)
    return m.select("doc_id", "pos", F.round("doc_mass", 9).alias("doc_mass"), F.round("prior_mass", 9).alias("prior_mass"), F.round(F.col("doc_mass") + F.col("prior_mass"), 9).alias("total"))


SA_TREE = (
    base_sql() + weights_sql()
    + f""", parts AS (SELECT *, sum(CASE WHEN cdk > 0 THEN cdk * phi ELSE 0 END) OVER w AS s, sum({ALPHA} * phi) OVER w AS p FROM wts WINDOW w AS (PARTITION BY doc_id, pos ORDER BY k ROWS UNBOUNDED PRECEDING)),
    tot AS (SELECT doc_id, pos, max(s) AS dm, max(p) AS pm FROM parts GROUP BY ALL),
    x AS (SELECT *, {uniform_sql(1, 1)} * (dm + pm) * (1 - 1e-15) AS x FROM parts JOIN tot USING (doc_id, pos))
    SELECT doc_id, pos, word_id, topic, coalesce(min(CASE WHEN x < dm AND cdk > 0 AND s >= x THEN k END), min(CASE WHEN x >= dm AND p >= x - dm THEN k END)) AS new_topic FROM x GROUP BY ALL"""
)


@query(SA_TREE)
def sa_tree_sql(spark: SparkSession, d: str) -> DataFrame:
    return S.sa_tree_epoch(model(spark, d).held(), F.col("v"), CFG, 1)


@query(on(SA_TREE, SEQUENTIAL))
def sa_tree_kernel(spark: SparkSession, d: str) -> DataFrame:
    """The tree kernel with frozen counts must equal the column form."""
    m, state, v, ck = _state_of(spark, d)
    return _compare(m, block_pass(state, state, CFG, "sa_tree", 1, v, ck, 4, rng="md5", freeze=True))


def _vectors(spark: SparkSession, d: str, **options):
    """An engine's word counts, state and blocks for one pass of the whole-block kernels under the draws of the column forms."""
    m = model(spark, d)
    engine = TopicEngine(CFG, EngineConfig(sampler="sa_tree", kernel="vector", draws="md5", blocks=0, **options))
    state = stored(start(m.docs.select("doc_id", "w"), CFG), "vector-start")
    engine.prepare(state)
    return m, engine, state


@query(SA_TREE)
def sa_tree_vector(spark: SparkSession, d: str) -> DataFrame:
    """The whole-block kernel under the draws of the column form must equal it token by token."""
    m, engine, state = _vectors(spark, d)
    return _compare(m, engine.epoch(state, 1)[0])


@query(SA_TREE)
def asymmetric_engine(spark: SparkSession, d: str) -> DataFrame:
    """The engine's epoch with words pushed to the owners of their rows, rows placed by skew and sent encoded: the same topics."""
    m, engine, state = _vectors(spark, d, exchange="asymmetric", placement="skew", codec="compact")
    return _compare(m, engine.epoch(state, 1)[0])


def _sequential(sampler: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        _m, state, v, ck = _state_of(spark, d)
        out = block_pass(state, state, CFG, sampler, 1, v, ck, 4, rng="philox", mh_steps=2)
        return flat(out)

    run.__name__ = f"{sampler}_epoch"
    return run


for _name in ("sa_alias", "sa_tree", "mh_interleaved"):
    QUERIES[f"{_name}_epoch"] = _sequential(_name)


@query(
    f"WITH {tok_sql('docs')}, len AS (SELECT doc_id, count(*) AS length FROM tok GROUP BY ALL), c AS (SELECT least(length, 1000) AS cap, length FROM len WHERE length <= 600)"
    " SELECT CASE WHEN cap <= 256 THEN 1 ELSE 2 END AS entry_bytes, count(*) AS docs, sum(2 * cap * CASE WHEN cap <= 256 THEN 1 ELSE 2 END)::BIGINT AS index_bytes FROM c GROUP BY ALL"
)
def index_width_bytes(spark: SparkSession, d: str) -> DataFrame:
    """Memory of the index and position arrays over short documents, 1000 topics."""
    cap = F.least("length", F.lit(1000))
    wide = F.when(cap <= 256, 1).otherwise(2)
    return doc_lengths(corpus(spark, d, "docs")).where("length <= 600").groupBy(wide.alias("entry_bytes")).agg(F.count("*").alias("docs"), F.sum(cap * 2 * wide).cast("long").alias("index_bytes"))


@query(
    base_sql() + weights_sql()
    + f""", p AS (SELECT doc_id, pos, topic, k, phi * (cdk + {ALPHA}) AS p FROM wts), c AS (SELECT doc_id, pos, topic, floor({uniform_sql(1, 10)} * {K})::INT AS candidate FROM z)
    SELECT c.doc_id, c.pos, c.topic, candidate, ({uniform_sql(1, 11, 'c')} <= least(1.0, n.p / o.p))::INT AS accepted, CASE WHEN {uniform_sql(1, 11, 'c')} <= least(1.0, n.p / o.p) THEN candidate ELSE c.topic END AS new_topic
    FROM c JOIN p n ON n.doc_id = c.doc_id AND n.pos = c.pos AND n.k = candidate JOIN p o ON o.doc_id = c.doc_id AND o.pos = c.pos AND o.k = c.topic"""
)
def mh_step_accept(spark: SparkSession, d: str) -> DataFrame:
    return S.mh_chain(model(spark, d).counted(), F.col("v"), CFG, 1)


def _doc_candidate_sql(epoch: int, i: int) -> str:
    return f"CASE WHEN {uniform_sql(epoch, 400 + 2 * i, 't')} * (length + {K} * {ALPHA}) < length THEN zs[floor({uniform_sql(epoch, 401 + 2 * i, 't')} * length)::INT + 1] ELSE floor({uniform_sql(epoch, 401 + 2 * i, 't')} * {K})::INT END"


PRIMED = base_sql() + f""", lists AS (SELECT doc_id, list(topic ORDER BY pos) AS zs FROM z GROUP BY ALL),
    primed AS (SELECT t.doc_id, t.pos, t.word_id, t.topic, {_doc_candidate_sql(0, 0)} AS c0, {_doc_candidate_sql(0, 1)} AS c1 FROM z t JOIN len USING (doc_id) JOIN lists USING (doc_id))"""


def _primed(m) -> DataFrame:
    """Candidates are drawn at the documents, before tokens meet the rows of their words."""
    tokens = flat(m.docs.withColumn("length", F.size("z")), extra=(), keep=("z", "length"))
    return m.with_word_rows(S.prime(tokens, CFG).drop("z", "length"))


@query(PRIMED + " SELECT doc_id, pos, c0, c1 FROM primed")
def doc_proposals(spark: SparkSession, d: str) -> DataFrame:
    m = model(spark, d)
    rows = S.prime(flat(m.docs.withColumn("length", F.size("z")), keep=("z", "length")), CFG)
    return rows.select("doc_id", "pos", F.get("candidates", F.lit(0)).alias("c0"), F.get("candidates", F.lit(1)).alias("c1"))


WORD_CDF = f""", ks AS (SELECT unnest(range({K}))::INT AS k),
    ww AS (SELECT w.word_id, k, (coalesce(cw.n, 0) + {BETA}) / (coalesce(ck.n, 0) + v.v * {BETA}) AS phi FROM (SELECT DISTINCT word_id FROM z) w CROSS JOIN ks CROSS JOIN v LEFT JOIN cw ON cw.word_id = w.word_id AND cw.topic = k LEFT JOIN ck ON ck.topic = k),
    cdf AS (SELECT *, sum(phi) OVER (PARTITION BY word_id ORDER BY k ROWS UNBOUNDED PRECEDING) AS s FROM ww), mass AS (SELECT word_id, max(s) AS total FROM cdf GROUP BY ALL)"""


def _word_draw_sql(epoch: int, i: int, rows: str) -> str:
    return f"(SELECT t.doc_id, t.pos, min(k) AS c{i} FROM {rows} t JOIN cdf USING (word_id) JOIN mass USING (word_id) WHERE s >= {uniform_sql(epoch, 200 + i, 't')} * total * (1 - 1e-15) GROUP BY ALL)"


@query(base_sql() + WORD_CDF + f" SELECT doc_id, pos, c0, c1 FROM {_word_draw_sql(1, 0, 'z')} JOIN {_word_draw_sql(1, 1, 'z')} USING (doc_id, pos)")
def word_proposals(spark: SparkSession, d: str) -> DataFrame:
    m = model(spark, d)
    rows = S.running_sums(m.with_word_rows(m.tokens).withColumn("pw", S.word_weights(F.col("v"), CFG)), "pw", "sums", K)
    return rows.select("doc_id", "pos", *[S.word_proposal("sums", CFG, 1, 200 + i).alias(f"c{i}") for i in range(2)])


WORD_PASS = (
    PRIMED + WORD_CDF
    + f""", first AS (SELECT p.*, CASE WHEN {uniform_sql(1, 100, 'p')} <= least(1.0, n.phi / o.phi) THEN c0 ELSE p.topic END AS t0, ({uniform_sql(1, 100, 'p')} <= least(1.0, n.phi / o.phi))::INT AS a0
        FROM primed p JOIN ww n ON n.word_id = p.word_id AND n.k = c0 JOIN ww o ON o.word_id = p.word_id AND o.k = p.topic),
    wp AS (SELECT f.doc_id, f.pos, f.word_id, f.topic, 2 AS proposed, a0 + ({uniform_sql(1, 101, 'f')} <= least(1.0, n.phi / o.phi))::INT AS accepted,
        CASE WHEN {uniform_sql(1, 101, 'f')} <= least(1.0, n.phi / o.phi) THEN c1 ELSE t0 END AS new_topic FROM first f JOIN ww n ON n.word_id = f.word_id AND n.k = c1 JOIN ww o ON o.word_id = f.word_id AND o.k = t0),
    wc AS (SELECT doc_id, pos, c0, c1 FROM {_word_draw_sql(1, 0, 'z')} JOIN {_word_draw_sql(1, 1, 'z')} USING (doc_id, pos))"""
)


def _word_pass(m) -> DataFrame:
    return S.word_pass(_primed(m), F.col("v"), CFG, 1, 2, pending=CFG.mh_init)


@query(WORD_PASS + " SELECT doc_id, pos, topic, new_topic, proposed, accepted, c0, c1 FROM wp JOIN wc USING (doc_id, pos)")
def word_pass(spark: SparkSession, d: str) -> DataFrame:
    rows = _word_pass(model(spark, d))
    return rows.select("doc_id", "pos", "topic", "new_topic", "proposed", "accepted", F.get("candidates", F.lit(0)).alias("c0"), F.get("candidates", F.lit(1)).alias("c1"))


@query(on(WORD_PASS + " SELECT doc_id, pos, word_id, topic, new_topic FROM wp", SEQUENTIAL))
def word_pass_kernel(spark: SparkSession, d: str) -> DataFrame:
    """The kernel's word pass under the same draws must equal the column form."""
    m, state, v, ck = _state_of(spark, d)
    return _compare(m, block_pass(state, state, CFG, "word_pass", 1, v, ck, 4, rng="md5", generate=2))


@query(WORD_PASS + " SELECT doc_id, pos, word_id, topic, new_topic FROM wp")
def word_pass_vector(spark: SparkSession, d: str) -> DataFrame:
    """The whole-block word pass under the same draws must equal the column form."""
    m, engine, state = _vectors(spark, d)
    return _compare(m, vector_pass(state, state, CFG, "word", 1, engine.vocab, totals_of(state, K), engine.blocks, 2, "md5"))


DOC_PASS = (
    WORD_PASS
    + f""", cd2 AS (SELECT doc_id, new_topic AS topic, count(*) AS n FROM wp GROUP BY ALL),
    g AS (SELECT wp.doc_id, wp.pos, wp.new_topic AS s, c0, c1 FROM wp JOIN wc USING (doc_id, pos)),
    d0 AS (SELECT g.*, {uniform_sql(1, 300, 'g')} <= least(1.0, (coalesce(n.n, 0) + {ALPHA}) / (coalesce(o.n, 0) + {ALPHA})) AS ok FROM g LEFT JOIN cd2 n ON n.doc_id = g.doc_id AND n.topic = c0 LEFT JOIN cd2 o ON o.doc_id = g.doc_id AND o.topic = s),
    d1 AS (SELECT doc_id, pos, s, c1, ok::INT AS a0, CASE WHEN ok THEN c0 ELSE s END AS t0 FROM d0),
    d2 AS (SELECT d1.*, {uniform_sql(1, 301, 'd1')} <= least(1.0, (coalesce(n.n, 0) + {ALPHA}) / (coalesce(o.n, 0) + {ALPHA})) AS ok FROM d1 LEFT JOIN cd2 n ON n.doc_id = d1.doc_id AND n.topic = c1 LEFT JOIN cd2 o ON o.doc_id = d1.doc_id AND o.topic = t0)
    SELECT doc_id, pos, s AS topic, CASE WHEN ok THEN c1 ELSE t0 END AS new_topic, 2 AS proposed, a0 + ok::INT AS accepted FROM d2"""
)


@query(DOC_PASS)
def doc_pass(spark: SparkSession, d: str) -> DataFrame:
    """After the word pass: document counts from the new assignments, word candidates settled."""
    w = _word_pass(model(spark, d)).select("doc_id", "pos", F.col("new_topic").alias("topic"), "candidates")
    rows = w.join(count_rows(doc_topic(w), "doc_id", K, "cd"), "doc_id")
    return S.doc_pass(rows, CFG, 1).select("doc_id", "pos", "topic", "new_topic", "proposed", "accepted")


@query(on(DOC_PASS.rpartition("SELECT")[0] + "SELECT doc_id, pos, CASE WHEN ok THEN c1 ELSE t0 END AS new_topic FROM d2", SEQUENTIAL))
def doc_pass_kernel(spark: SparkSession, d: str) -> DataFrame:
    _m, state, v, ck = _state_of(spark, d)
    after = block_pass(state, state, CFG, "word_pass", 1, v, ck, 4, rng="md5", generate=2)
    return flat(engine_doc_pass(after, CFG, 1, "md5", 2, ck, v)).select("doc_id", "pos", F.col("topic").alias("new_topic"))


@query(DOC_PASS.rpartition("SELECT")[0] + "SELECT doc_id, pos, CASE WHEN ok THEN c1 ELSE t0 END AS new_topic FROM d2")
def doc_pass_vector(spark: SparkSession, d: str) -> DataFrame:
    _m, engine, state = _vectors(spark, d)
    ck = totals_of(state, K)
    after = vector_pass(state, state, CFG, "word", 1, engine.vocab, ck, engine.blocks, 2, "md5")
    # no word pass comes after it, so no candidates are drawn for one
    return flat(vector_doc_pass(after, CFG, 1, 0, ck, engine.vocab, "md5")).select("doc_id", "pos", F.col("topic").alias("new_topic"))


@query(base_sql() + " SELECT word_id, count(*) AS tokens, sum(topic)::BIGINT AS topic_sum, 0::BIGINT AS missing FROM z GROUP BY ALL")
def two_layouts_agree(spark: SparkSession, d: str) -> DataFrame:
    """Word-major and document-major layouts hold the same tokens; (doc_id, pos) links them."""
    docs = model(spark, d).docs
    parts = layouts.groups(docs)
    return layouts.compared(docs, layouts.to_documents(layouts.to_words(docs, parts), parts), parts)


@query(base_sql() + WORD_CDF + " SELECT word_id, k AS topic, round(phi / total, 9) AS p FROM ww JOIN mass USING (word_id)")
def global_alias_mass(spark: SparkSession, d: str) -> DataFrame:
    """Law of an alias table built from the global count row of each word: what the table would draw."""
    m = model(spark, d)
    rows = count_rows(m.cw, "word_id", K, "cw").crossJoin(F.broadcast(totals_row(m.tokens, K))).crossJoin(F.broadcast(m.size))

    def build(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for w, cw, ck, v in zip(b["word_id"], b["cw"], b["ck"], b["v"], strict=True):
                p = AliasTable((np.asarray(cw) + BETA) / (np.asarray(ck) + v * BETA)).probabilities()
                out += [(w, k, round(float(x), 9)) for k, x in enumerate(p)]
            yield pd.DataFrame(out, columns=["word_id", "topic", "p"])

    return rows.mapInPandas(build, "word_id int, topic int, p double")


@query(f"WITH {tok_sql('suppliers')}, len AS (SELECT doc_id, count(*) AS length FROM tok GROUP BY ALL) SELECT doc_id, length, CASE WHEN length <= 600 THEN 'sa' ELSE 'mh' END AS many_topics, 'sa' AS few_topics, CASE WHEN length < 600 THEN 'sa' ELSE 'mh' END AS exclusive FROM len")
def route_documents(spark: SparkSession, d: str) -> DataFrame:
    n = F.col("length")
    strict = TopicConfig(topics=1000, inclusive=False)
    return doc_lengths(corpus(spark, d, "suppliers")).select("doc_id", "length", S.route(n, TopicConfig(topics=1000)).alias("many_topics"), S.route(n, TopicConfig(topics=600)).alias("few_topics"), S.route(n, strict).alias("exclusive"))


@query("SELECT user_id, event_type, proposed, accepted, (CASE WHEN accepted <= 0 THEN 16 ELSE least(16, ceil(proposed / accepted)) END)::INT AS steps FROM (SELECT user_id, event_type, count(*) AS proposed, count(*) FILTER (value >= 100) AS accepted FROM events GROUP BY ALL)")
def mh_step_schedule(spark: SparkSession, d: str) -> DataFrame:
    """A user's events of a kind stand for a pass; those of a value of 100 or more are accepted."""
    passes = table(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("proposed"), F.count_if(F.col("value") >= 100).alias("accepted"))
    return S.step_schedule(passes, 16)


@query()
def hybrid_epoch(spark: SparkSession, d: str) -> DataFrame:
    m = model(spark, d)
    engine = TopicEngine(BY_LENGTH, EngineConfig(sampler="hybrid", kernel="vector", blocks=0))
    return flat(engine.fit(m.docs.select("doc_id", "w"), 1))


@query(
    WORD_PASS
    + f""", acc AS (SELECT doc_id, sum(accepted) / sum(proposed) AS pi FROM wp GROUP BY ALL), kd AS (SELECT doc_id, count(*) AS k_d FROM cd GROUP BY ALL)
    SELECT doc_id, length, k_d, least(length, {K}) AS sa_cost, round(pi, 9) AS acceptance, round(k_d * pi, 6) AS lambda FROM acc JOIN kd USING (doc_id) JOIN len USING (doc_id)"""
)
def complexity_ratio(spark: SparkSession, d: str) -> DataFrame:
    m = model(spark, d)
    pi = _word_pass(m).groupBy("doc_id").agg((F.sum("accepted") / F.sum("proposed")).alias("pi"), F.count("*").alias("length"))
    kd = m.cd.groupBy("doc_id").agg(F.count("*").alias("k_d"))
    return pi.join(kd, "doc_id").select("doc_id", "length", "k_d", sa_cost(F.col("length"), F.lit(K).cast("long")).alias("sa_cost"), F.round("pi", 9).alias("acceptance"), F.round(ratio_of(F.col("k_d"), F.col("pi")), 6).alias("lambda"))


_CHAINS = [(0.25, 0.5), (0.01, 0.2), (0.25, 1.0)]
_CHAIN_VALUES = ", ".join(f"({eps}::DOUBLE, {gap}::DOUBLE)" for eps, gap in _CHAINS)


@query(
    "WITH c AS (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL), p AS (SELECT user_id, min(n) / sum(n) AS pi_min FROM c GROUP BY ALL)"
    f" SELECT user_id, eps, round(pi_min, 9) AS pi_min, gap, round(ln(1.0 / (eps * pi_min)) / gap, 6) AS bound FROM p, (VALUES {_CHAIN_VALUES}) t(eps, gap)"
)
def mixing_bound(spark: SparkSession, d: str) -> DataFrame:
    """Chains over the kinds of a user's events that redraw from their shares with probability `gap`, which is the spectral gap."""
    kinds = table(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    shares = kinds.groupBy("user_id").agg((F.min("n") / F.sum("n")).alias("pi_min"))
    rows = shares.crossJoin(F.broadcast(spark.createDataFrame(_CHAINS, "eps double, gap double")))
    return rows.select("user_id", "eps", F.round("pi_min", 9).alias("pi_min"), "gap", F.round(mixing_time_bound(F.col("eps"), F.col("pi_min"), F.col("gap")), 6).alias("bound"))


@query()
def calibration_table(spark: SparkSession, d: str) -> DataFrame:
    """Seconds of a sparsity-aware and of a two-pass epoch by length band, and the counts the cost models use: where to set the threshold."""
    return calibrate_threshold(spark, corpus(spark, d, "docs"), topics=100)


def calibrate_threshold(spark: SparkSession, words: DataFrame, topics: int, epochs: int = 2) -> DataFrame:
    """Both samplers over all documents of each band, by the distributed passes; seconds of the faster of `epochs` epochs."""
    docs = stored(encode(words, build_vocab(words)).withColumn("band", band_of(F.size("w"))), "calibration")
    cfg, rows = TopicConfig(topics=topics), []
    for band in sorted(r["band"] for r in docs.select("band").distinct().collect()):
        own = docs.where(F.col("band") == band).select("doc_id", "w")
        n = own.agg(F.count("*").alias("docs"), F.sum(F.size("w")).alias("tokens")).first()
        for name in ("sa_tree", "mh_twopass"):
            engine = TopicEngine(cfg, EngineConfig(sampler=name, kernel="vector", blocks=0, eval_every=epochs + 1))
            state = engine.fit(own, epochs)
            topics_of = state.select((F.size("w") * F.size(F.array_distinct("z"))).alias("x")).agg(F.sum("x")).first()[0]
            rows.append((int(band), name, n["docs"], n["tokens"], min(r.seconds for r in engine.history), int(topics_of or 0), sum(r.proposed for r in engine.history)))
    return spark.createDataFrame(rows, "band int, sampler string, docs long, tokens long, seconds double, traversed long, proposals long")


__all__ = ["BAND_SQL", "ORACLES", "QUERIES", "BY_LENGTH", "calibrate_threshold"]
