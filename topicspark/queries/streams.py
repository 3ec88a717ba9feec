"""Streams run to their end, with the SQL of their batch twins where the result is the same table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.draws import initial_topic
from ..functions.shared import stored
from ..operators import state
from ..operators.state import count_rows, flat, held_rows, totals_row, word_topic
from ..operators.tokens import encode_keyed, keyed_vocab, single_ids, vocab_of_lists
from ..sources.corpora import corpus_lists
from ..streaming import streams as S
from .base import ALPHA, BETA, CFG, K, base_sql, model, tok_sql, uniform_sql

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLES[fn.__name__] = sql
        return fn

    return add


@query(f"WITH {tok_sql('docs')} SELECT word, count(*) AS d_w FROM tok GROUP BY ALL")
def stream_word_freq(spark: SparkSession, d: str) -> DataFrame:
    return S.drain(S.word_frequency(S.stream_table(spark, d, "documents")), "complete", "words")


FACTORS = (
    base_sql()
    + f""", ks AS (SELECT unnest(range({K}))::INT AS k), f AS (SELECT word, k, (coalesce(cw.n, 0) + {BETA}) / (coalesce(ck.n, 0) + v.v * {BETA}) * {ALPHA} AS x FROM vocab CROSS JOIN ks CROSS JOIN v LEFT JOIN cw ON cw.word_id = vocab.word_id AND cw.topic = k LEFT JOIN ck ON ck.topic = k),
    r AS (SELECT *, sum(x) OVER (PARTITION BY word ORDER BY k ROWS UNBOUNDED PRECEDING) AS s FROM f), t AS (SELECT word, max(s) AS total FROM r GROUP BY ALL)
    SELECT doc_id, pos, word, min(k) AS topic FROM tok JOIN r USING (word) JOIN t USING (word) WHERE s >= {uniform_sql(1, 0)} * total * (1 - 1e-15) GROUP BY ALL"""
)


@query(FACTORS)
def stream_fold_in(spark: SparkSession, d: str) -> DataFrame:
    """Documents as a stream against the factors of the initial state."""
    docs, held = S.stream_table(spark, d, "documents").select("doc_id", "text"), _held(corpus_lists(spark, d, "docs"))
    if held is not None:
        return S.drain(S.fold_in_held(docs, *held, CFG), "append", "fold-in")
    m = model(spark, d)
    rows = count_rows(m.cw, "word_id", K, "cw").crossJoin(F.broadcast(totals_row(m.tokens, K))).crossJoin(F.broadcast(m.size)).join(m.vocab.select("word", "word_id"), "word_id")
    factors = rows.select("word", F.zip_with("cw", "ck", lambda n, c: (n + BETA) / (c + F.col("v") * BETA)).alias("row"))
    return S.drain(S.fold_in(docs, factors, CFG), "append", "fold-in")


def _held(lists: DataFrame) -> tuple | None:
    """The vocabulary's keys, the initial count rows and the vocabulary's size, if tasks can hold them; encoded documents are not stored."""
    if not single_ids(lists):
        return None
    vocab = stored(vocab_of_lists(lists), "fold-in-vocab")
    if (keyed := keyed_vocab(vocab)) is None:
        return None
    cw = stored(word_topic(flat(state.init_topics(encode_keyed(lists, keyed), CFG))), "fold-in-counts")
    rows = held_rows(cw, K, len(keyed[0]))
    return None if rows is None else (keyed, rows, len(keyed[0]))


@query(f"WITH z AS (SELECT user_id, (('0x' || substr(md5('42:0:' || user_id || ':' || event_id || ':0'), 1, 8))::BIGINT % {K})::INT AS topic FROM events), ks AS (SELECT unnest(range({K}))::INT AS topic), u AS (SELECT DISTINCT user_id FROM events), c AS (SELECT user_id, topic, count(*) AS n FROM z GROUP BY ALL) SELECT user_id, topic, coalesce(n, 0) AS n FROM u CROSS JOIN ks LEFT JOIN c USING (user_id, topic)")
def stream_user_topics(spark: SparkSession, d: str) -> DataFrame:
    got = S.drain(S.user_topics(S.stream_table(spark, d, "events"), CFG), "update", "users")
    return got.groupBy("user_id", "topic").agg(F.max("n").alias("n"))  # counts only grow: the last statement of each


#: A window leaves the stream once its end is not after the watermark, ten minutes before the latest event.
PAST = "(SELECT max(ts) - INTERVAL 10 MINUTE FROM events)"


def _windows(spark: SparkSession, d: str, kind: str) -> DataFrame:
    got = S.drain(S.windowed(S.stream_table(spark, d, "events"), kind), "append", kind)
    return got.withColumn("start", F.col("start").cast("timestamp_ntz"))


@query(f"WITH w AS (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, count(*) AS events FROM events GROUP BY ALL) SELECT start, events FROM w WHERE start + INTERVAL 1 HOUR <= {PAST}")
def stream_tumbling(spark: SparkSession, d: str) -> DataFrame:
    return _windows(spark, d, "tumbling")


@query(f"WITH e AS (SELECT time_bucket(INTERVAL 30 MINUTE, ts) - to_minutes(30 * unnest(range(4))) AS start FROM events), w AS (SELECT start, count(*) AS events FROM e GROUP BY ALL) SELECT start, events FROM w WHERE start + INTERVAL 2 HOUR <= {PAST}")
def stream_sliding(spark: SparkSession, d: str) -> DataFrame:
    return _windows(spark, d, "sliding")


@query(
    f"""WITH g AS (SELECT user_id, ts, (ts > lag(ts) OVER w + INTERVAL 30 MINUTE)::INT AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
    s AS (SELECT user_id, ts, sum(coalesce(fresh, 1)) OVER (PARTITION BY user_id ORDER BY ts) AS n FROM g), t AS (SELECT user_id, n, min(ts) AS start, max(ts) AS latest, count(*) AS events FROM s GROUP BY user_id, n)
    SELECT user_id, start, events FROM t WHERE latest + INTERVAL 30 MINUTE <= {PAST}"""
)
def stream_session(spark: SparkSession, d: str) -> DataFrame:
    return _windows(spark, d, "session")


@query("SELECT DISTINCT event_id, user_id FROM events")
def stream_dedup(spark: SparkSession, d: str) -> DataFrame:
    return S.drain(S.deduplicated(S.stream_table(spark, d, "events")), "append", "dedup")


@query(
    f"""WITH z AS (SELECT time_bucket(INTERVAL 1 DAY, ts) AS day, (('0x' || substr(md5('42:0:' || user_id || ':' || event_id || ':0'), 1, 8))::BIGINT % {K})::INT AS topic FROM events),
    c AS (SELECT day, topic, count(*) AS n FROM z GROUP BY ALL), r AS (SELECT day, topic, sqrt(n / sum(n) OVER (PARTITION BY day)) AS r FROM c), d AS (SELECT day, lag(day) OVER (ORDER BY day) AS before FROM (SELECT DISTINCT day FROM c))
    SELECT d.day AS "window", round(sqrt(1 - least(1.0, coalesce(sum(a.r * b.r), 0))), 6) AS drift FROM d JOIN r a ON a.day = d.day LEFT JOIN r b ON b.day = d.before AND b.topic = a.topic WHERE d.before IS NOT NULL GROUP BY d.day"""
)
def stream_drift(spark: SparkSession, d: str) -> DataFrame:
    """Distance between the topic mixes of successive days, from streamed counts."""
    e = S.stream_table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).withColumn("topic", initial_topic(42, F.col("user_id"), F.col("event_id"), K))
    mix = S.drain(e.groupBy(F.window("ts", "1 day").alias("w"), "topic").agg(F.count("*").alias("n")).select(F.col("w.start").alias("window"), "topic", "n"), "complete", "mix")
    return S.drift(mix).select(F.col("window").cast("timestamp_ntz").alias("window"), F.round("drift", 6).alias("drift"))
