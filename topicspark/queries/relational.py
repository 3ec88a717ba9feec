"""Surrounding operators that a user of the methods needs: sources, sinks, joins, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.shared import shared_path, stored
from ..functions.special import lgamma
from ..operators.nearest import nearest
from ..operators import placement as P
from ..operators import samplers_sql as S
from ..operators.encoding import decode_rows, encode_rows
from ..operators.fold_in import fold
from ..operators.state import count_rows, held_rows
from ..operators.tokens import build_vocab, doc_lengths
from ..plans.engine import dense_counts
from ..plans.sql_surface import register_functions, register_views
from ..sources.corpora import read_corpus, strip_tags
from .base import ALPHA, BETA, CFG, K, WORDS, base_sql, corpus, dense_sql, model, table, tok_sql, uniform_sql, weights_sql
from .exchange import _HISTORY_SQL, cost_sql, degrees, history

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLES[fn.__name__] = sql
        return fn

    return add


TEXT_STATS = " SELECT count(*) AS docs, sum(length(text))::BIGINT AS chars, sum(doc_id)::BIGINT AS ids FROM "


def _text_stats(df: DataFrame) -> DataFrame:
    return df.agg(F.count("*").alias("docs"), F.sum(F.length("text")).alias("chars"), F.sum("doc_id").alias("ids"))


@query(TEXT_STATS + "documents")
def src_parquet(spark: SparkSession, d: str) -> DataFrame:
    return _text_stats(read_corpus(spark, "parquet", f"{d}/documents.parquet"))


def _roundtrip(spark: SparkSession, d: str, fmt: str, **options) -> DataFrame:
    path = shared_path(spark, f"corpus-{fmt}")
    table(spark, d, "documents").select("doc_id", "text").write.options(**options).format(fmt).save(path)
    return _text_stats(read_corpus(spark, fmt, path, **options))


@query(TEXT_STATS + "documents")
def src_csv_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    return _roundtrip(spark, d, "csv", header=True, multiLine=True, escape='"', ignoreLeadingWhiteSpace=False, ignoreTrailingWhiteSpace=False)


@query(TEXT_STATS + "documents")
def src_json_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    return _roundtrip(spark, d, "json")


@query(TEXT_STATS + "documents")
def src_orc_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    return _roundtrip(spark, d, "orc")


@query("SELECT lang, count(*) AS docs FROM documents WHERE lang IN ('de', 'fr') GROUP BY ALL")
def sink_partitioned(spark: SparkSession, d: str) -> DataFrame:
    """Written by language, read with partition pruning."""
    path = shared_path(spark, "by-lang")
    table(spark, d, "documents").write.partitionBy("lang").parquet(path)
    return spark.read.parquet(path).where(F.col("lang").isin("de", "fr")).groupBy("lang").agg(F.count("*").alias("docs"))


LEN = f"WITH {tok_sql('docs')}, len AS (SELECT doc_id, count(*) AS length FROM tok GROUP BY ALL)"
VOC = f"WITH {tok_sql('docs')}, voc AS (SELECT word, count(*) AS d_w, count(DISTINCT doc_id) AS df FROM tok GROUP BY ALL)"


@query(LEN + " SELECT doc_id, length FROM len WHERE length BETWEEN 600 AND 1999")
def filter_long_docs(spark: SparkSession, d: str) -> DataFrame:
    return doc_lengths(corpus(spark, d, "docs")).where(F.col("length").between(600, 1999))


@query(VOC + " SELECT word, d_w, df FROM voc WHERE df >= 3 AND d_w < 1000 AND regexp_matches(word, '^[a-m]')")
def filter_vocab(spark: SparkSession, d: str) -> DataFrame:
    return build_vocab(corpus(spark, d, "docs"), min_df=3).where((F.col("d_w") < 1000) & F.col("word").rlike("^[a-m]")).select("word", "d_w", "df")


@query(base_sql() + " SELECT doc_id, sum(d_w)::BIGINT AS degree FROM z JOIN vocab USING (word_id) GROUP BY ALL")
def join_broadcast_vocab(spark: SparkSession, d: str) -> DataFrame:
    m = model(spark, d)
    return m.tokens.join(F.broadcast(m.vocab.select("word_id", "d_w")), "word_id").groupBy("doc_id").agg(F.sum("d_w").alias("degree"))


@query("WITH b AS (SELECT unnest(range(8)) AS slice), w AS (SELECT DISTINCT l_partkey AS word_id FROM lineitem), m AS (SELECT max(word_id) + 1 AS m FROM w) SELECT slice::INT AS slice, count(*) AS words FROM w, m, b WHERE word_id >= slice * ceil(m / 8) AND word_id < (slice + 1) * ceil(m / 8) GROUP BY ALL")
def join_range_slice(spark: SparkSession, d: str) -> DataFrame:
    words = table(spark, d, "lineitem").select(F.col("l_partkey").alias("word_id")).distinct()
    step = words.agg(F.ceil((F.max("word_id") + 1) / 8).alias("step"))
    bounds = spark.range(8).select(F.col("id").cast("int").alias("slice")).crossJoin(step).select("slice", (F.col("slice") * F.col("step")).alias("lo"), ((F.col("slice") + 1) * F.col("step") - 1).alias("hi"))
    return P.route_words(words, bounds).groupBy("slice").agg(F.count("*").alias("words"))


_EDGES = [(0, 0, 200), (1, 200, 400), (2, 400, 600), (3, 600, 1200), (4, 1200, 2000), (5, 2000, 1 << 30)]


@query(LEN + ", e AS (SELECT * FROM (VALUES " + ", ".join(map(str, _EDGES)) + ") t(band, lo, hi)) SELECT band::INT AS band, count(*) AS docs FROM len JOIN e ON length >= lo AND length < hi GROUP BY ALL")
def join_theta_band(spark: SparkSession, d: str) -> DataFrame:
    e = spark.createDataFrame(_EDGES, "band int, lo long, hi long")
    n = doc_lengths(corpus(spark, d, "docs"))
    return n.join(F.broadcast(e), (n["length"] >= e["lo"]) & (n["length"] < e["hi"])).groupBy("band").agg(F.count("*").alias("docs"))


@query(f"WITH {tok_sql('docs')}, b AS (SELECT DISTINCT unnest(regexp_extract_all(lower(text), {WORDS})) AS word FROM benchmark) SELECT doc_id, count(*) AS words FROM tok WHERE word IN (SELECT word FROM b) GROUP BY ALL")
def join_semi(spark: SparkSession, d: str) -> DataFrame:
    b = corpus(spark, d, "items").select("word").distinct()
    return corpus(spark, d, "docs").join(b, "word", "left_semi").groupBy("doc_id").agg(F.count("*").alias("words"))


@query(VOC + ", stop AS (SELECT word FROM voc ORDER BY d_w DESC, word LIMIT 50) SELECT doc_id, count(*) AS words FROM tok WHERE word NOT IN (SELECT word FROM stop) GROUP BY ALL")
def join_anti_stopwords(spark: SparkSession, d: str) -> DataFrame:
    t = corpus(spark, d, "docs")
    stop = t.groupBy("word").agg(F.count("*").alias("d_w")).orderBy(F.desc("d_w"), "word").limit(50).select("word")
    return t.join(F.broadcast(stop), "word", "left_anti").groupBy("doc_id").agg(F.count("*").alias("words"))


@query(base_sql() + weights_sql() + dense_sql() + ", a AS (SELECT word_id, new_topic AS topic, count(*) AS m FROM dense GROUP BY ALL) SELECT word_id, topic, coalesce(n, 0) AS before, coalesce(m, 0) AS after FROM cw FULL JOIN a USING (word_id, topic)")
def join_full_outer_counts(spark: SparkSession, d: str) -> DataFrame:
    """Count rows before and after an epoch."""
    m = model(spark, d)
    before, v = stored(m.cw, "counts-before"), m.vocab.count()
    held = held_rows(before, K, v) if m.docs.where("doc_id is null").isEmpty() else None
    if held is None:
        after = S.dense_epoch(m.counted(), F.col("v"), CFG, 1).groupBy("word_id", F.col("new_topic").alias("topic")).agg(F.count("*").alias("m"))
    else:
        after = dense_counts(m.docs, held, CFG, v, 1)
    zero = lambda c, name: F.coalesce(c, F.lit(0).cast("long")).alias(name)
    return before.join(after, ["word_id", "topic"], "full_outer").select("word_id", "topic", zero("n", "before"), zero("m", "after"))


@query(f"WITH {_HISTORY_SQL}, q AS (SELECT unnest([0.0, 86400.0, 864000.0, 1728000.0])::DOUBLE AS moment) SELECT sampler, moment, max(epoch) AS epoch, arg_max_null(loglik, epoch) AS loglik FROM q JOIN h ON seconds <= moment GROUP BY ALL")
def join_asof_epoch(spark: SparkSession, d: str) -> DataFrame:
    """The last event each user had at a time since the first: union, sort once, carry forward."""
    h = history(spark, d)
    # every history begins at 0 seconds, so its first row brings the moments
    moments = F.explode(F.array(*[F.lit(x) for x in (0.0, 86400.0, 864000.0, 1728000.0)]))
    q = h.where("epoch = 1").select("sampler", moments.alias("t"), F.lit(1).alias("kind"), F.lit(None).cast("int").alias("epoch"), F.lit(None).cast("double").alias("loglik"))
    both = h.select("sampler", F.col("seconds").alias("t"), F.lit(0).alias("kind"), "epoch", "loglik").unionByName(q)
    w = W.partitionBy("sampler").orderBy("t", "kind", "epoch").rowsBetween(W.unboundedPreceding, 0)
    last = F.last(F.when(F.col("kind") == 0, F.struct("epoch", "loglik")), True).over(w)
    return both.withColumn("last", last).where("kind = 1").select("sampler", F.col("t").alias("moment"), "last.epoch", "last.loglik")


_WINDOWS = "SELECT id AS model_id, t0 + id * INTERVAL 12 HOUR AS lo, t0 + (id + 1) * INTERVAL 12 HOUR AS hi FROM (SELECT unnest(range(20)) AS id), (SELECT min(ts) AS t0 FROM events)"


@query(f"WITH m AS ({_WINDOWS}) SELECT model_id, count(*) AS events, round(sum(value), 4) AS value FROM events JOIN m ON ts >= lo AND ts < hi GROUP BY ALL")
def join_interval_events(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events")
    t0 = e.agg(F.min("ts").alias("t0"))
    m = spark.range(20).crossJoin(t0).select(F.col("id").alias("model_id"), (F.col("t0") + F.make_dt_interval(F.lit(0), (F.col("id") * 12).cast("int"))).alias("lo"), (F.col("t0") + F.make_dt_interval(F.lit(0), (F.col("id") * 12 + 12).cast("int"))).alias("hi"))
    m = F.broadcast(m)
    return e.join(m, (e["ts"] >= m["lo"]) & (e["ts"] < m["hi"])).groupBy("model_id").agg(F.count("*").alias("events"), F.round(F.sum("value"), 4).alias("value"))


@query(LEN + " SELECT coalesce(source, '*') AS source, coalesce(lang, '*') AS lang, count(*) AS docs, sum(length)::BIGINT AS tokens FROM len JOIN documents USING (doc_id) GROUP BY ROLLUP (source, lang)")
def agg_rollup_source_lang(spark: SparkSession, d: str) -> DataFrame:
    rows = doc_lengths(corpus(spark, d, "docs")).join(table(spark, d, "documents").select("doc_id", "lang", "source"), "doc_id")
    r = rows.rollup("source", "lang").agg(F.count("*").alias("docs"), F.sum("length").alias("tokens"))
    return r.select(F.coalesce("source", F.lit("*")).alias("source"), F.coalesce("lang", F.lit("*")).alias("lang"), "docs", "tokens")


@query(base_sql("docs") + ", c AS (SELECT lang, topic, sum(n) AS n FROM cd JOIN documents USING (doc_id) GROUP BY ALL) SELECT coalesce(topic, -1) AS topic, coalesce(lang, '*') AS lang, sum(n)::BIGINT AS tokens FROM c GROUP BY CUBE (topic, lang)")
def agg_cube_topic_lang(spark: SparkSession, d: str) -> DataFrame:
    rows = model(spark, d, "docs").cd.join(table(spark, d, "documents").select("doc_id", "lang"), "doc_id")
    return rows.cube("topic", "lang").agg(F.sum("n").alias("tokens")).select(F.coalesce("topic", F.lit(-1)).alias("topic"), F.coalesce("lang", F.lit("*")).alias("lang"), "tokens")


@query("SELECT coalesce(lang, '*') AS lang, coalesce(source, '*') AS source, count(*) AS docs FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def agg_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    docs = table(spark, d, "documents")
    r = docs.groupingSets([[F.col("lang")], [F.col("source")], []], F.col("lang"), F.col("source")).agg(F.count("*").alias("docs"))
    return r.select(F.coalesce("lang", F.lit("*")).alias("lang"), F.coalesce("source", F.lit("*")).alias("source"), "docs")


@query(base_sql() + " SELECT doc_id, " + ", ".join(f"count(*) FILTER (topic = {k}) AS t{k}" for k in range(K)) + " FROM z GROUP BY ALL")
def agg_pivot_topic(spark: SparkSession, d: str) -> DataFrame:
    p = model(spark, d).tokens.groupBy("doc_id").pivot("topic", list(range(K))).agg(F.count(F.lit(1)))
    return p.select("doc_id", *[F.coalesce(F.col(str(k)), F.lit(0).cast("long")).alias(f"t{k}") for k in range(K)])


@query(f"WITH {tok_sql('docs')} SELECT lang, count(DISTINCT word) AS words, count(DISTINCT doc_id) AS docs FROM tok JOIN documents USING (doc_id) GROUP BY ALL")
def agg_distinct_words(spark: SparkSession, d: str) -> DataFrame:
    rows = corpus(spark, d, "docs").join(table(spark, d, "documents").select("doc_id", "lang"), "doc_id")
    return rows.groupBy("lang").agg(F.count_distinct("word").alias("words"), F.count_distinct("doc_id").alias("docs"))


@query(LEN + " SELECT round(quantile_cont(length, 0.1), 4) AS p10, round(quantile_cont(length, 0.5), 4) AS p50, round(quantile_cont(length, 0.9), 4) AS p90, max(length) AS longest FROM len")
def agg_percentiles(spark: SparkSession, d: str) -> DataFrame:
    q = lambda p, n: F.round(F.percentile("length", p), 4).alias(n)
    return doc_lengths(corpus(spark, d, "docs")).agg(q(0.1, "p10"), q(0.5, "p50"), q(0.9, "p90"), F.max("length").alias("longest"))


@query(base_sql() + ", r AS (SELECT topic, word_id, n, rank() OVER w AS rank, dense_rank() OVER w AS dense, row_number() OVER (PARTITION BY topic ORDER BY n DESC, word_id) AS pos FROM cw WINDOW w AS (PARTITION BY topic ORDER BY n DESC)) SELECT topic, word_id, n, rank::INT AS rank, dense::INT AS dense, pos::INT AS pos FROM r WHERE pos <= 10")
def win_top_words(spark: SparkSession, d: str) -> DataFrame:
    w = W.partitionBy("topic").orderBy(F.desc("n"))
    rows = model(spark, d).cw.select("topic", "word_id", "n", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.row_number().over(W.partitionBy("topic").orderBy(F.desc("n"), "word_id")).alias("pos"))
    return rows.where("pos <= 10")


@query(f"WITH {_HISTORY_SQL} SELECT sampler, epoch, round(loglik - lag(loglik) OVER w, 9) AS gain, round(lead(loglik) OVER w - loglik, 9) AS ahead FROM h WINDOW w AS (PARTITION BY sampler ORDER BY epoch)")
def win_lag_loglik(spark: SparkSession, d: str) -> DataFrame:
    """What each event of a user adds to the value of the one before, and the next one to it."""
    w = W.partitionBy("sampler").orderBy("epoch")
    return history(spark, d).select("sampler", "epoch", F.round(F.col("loglik") - F.lag("loglik").over(w), 9).alias("gain"), F.round(F.lead("loglik").over(w) - F.col("loglik"), 9).alias("ahead"))


@query(cost_sql("baskets", 1000, 300) + "SELECT word_id, round(sum(round(cost, 3)) OVER (ORDER BY word_id ROWS UNBOUNDED PRECEDING), 3) AS run FROM costs")
def win_prefix_cost(spark: SparkSession, d: str) -> DataFrame:
    """A running sum over all words without one task for all."""
    c = P.word_costs(degrees(spark, d, "baskets"), 1000, 300).withColumn("cost", F.round("cost", 3))
    return P.prefix_sum(c, "word_id", "cost", "run", chunk=256).select("word_id", F.round("run", 3).alias("run"))


@query(LEN + ", n AS (SELECT lang, doc_id, length, ntile(4) OVER (PARTITION BY lang ORDER BY length, doc_id) AS q FROM len JOIN documents USING (doc_id)) SELECT lang, q::INT AS q, count(*) AS docs, sum(length)::BIGINT AS tokens FROM n GROUP BY ALL")
def win_ntile(spark: SparkSession, d: str) -> DataFrame:
    rows = doc_lengths(corpus(spark, d, "docs")).join(table(spark, d, "documents").select("doc_id", "lang"), "doc_id")
    return rows.withColumn("q", F.ntile(4).over(W.partitionBy("lang").orderBy("length", "doc_id"))).groupBy("lang", "q").agg(F.count("*").alias("docs"), F.sum("length").alias("tokens"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS last_hour FROM events")
def win_range_events(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events").withColumn("s", F.unix_seconds(F.col("ts").cast("timestamp")))
    return e.select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("s").rangeBetween(-3600, 0)).alias("last_hour"))


@query(VOC + " SELECT word, d_w FROM voc ORDER BY d_w DESC, word LIMIT 25")
def topk_words(spark: SparkSession, d: str) -> DataFrame:
    return corpus(spark, d, "docs").groupBy("word").agg(F.count("*").alias("d_w")).orderBy(F.desc("d_w"), "word").limit(25)


@query(base_sql() + ", r AS (SELECT topic, doc_id, n, row_number() OVER (PARTITION BY topic ORDER BY n DESC, doc_id) AS r FROM cd) SELECT topic, doc_id, n FROM r WHERE r <= 3")
def topk_docs_per_topic(spark: SparkSession, d: str) -> DataFrame:
    w = W.partitionBy("topic").orderBy(F.desc("n"), "doc_id")
    return model(spark, d).cd.withColumn("r", F.row_number().over(w)).where("r <= 3").drop("r")


def _set_sql(op: str) -> str:
    return f"WITH a AS (SELECT DISTINCT unnest(regexp_extract_all(lower(text), {WORDS})) AS word FROM benchmark), b AS (SELECT DISTINCT unnest(regexp_extract_all(lower(text), {WORDS})) AS word FROM conversations) SELECT word FROM a {op} SELECT word FROM b"


def _vocabs(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return corpus(spark, d, "items").select("word").distinct(), corpus(spark, d, "turns").select("word").distinct()


@query(_set_sql("UNION"))
def set_union(spark: SparkSession, d: str) -> DataFrame:
    a, b = _vocabs(spark, d)
    return a.unionByName(b).distinct()


@query(_set_sql("INTERSECT"))
def set_intersect_vocab(spark: SparkSession, d: str) -> DataFrame:
    a, b = _vocabs(spark, d)
    return a.intersect(b)


@query(_set_sql("EXCEPT"))
def set_except_vocab(spark: SparkSession, d: str) -> DataFrame:
    a, b = _vocabs(spark, d)
    return a.exceptAll(b)


@query("SELECT doc_id, lower(substr(text, 1, 12)) AS head, length(trim(text)) AS chars, len(string_split(text, ' ')) AS blanks, regexp_replace(substr(text, 1, 30), '[aeiou]', '_', 'g') AS vowels, md5(text) AS digest FROM documents")
def fn_string(spark: SparkSession, d: str) -> DataFrame:
    t = F.col("text")
    return table(spark, d, "documents").select("doc_id", F.lower(F.substring(t, 1, 12)).alias("head"), F.length(F.trim(t)).cast("long").alias("chars"), F.size(F.split(t, " ", -1)).cast("long").alias("blanks"), F.regexp_replace(F.substring(t, 1, 30), "[aeiou]", "_").alias("vowels"), F.md5(t).alias("digest"))


@query("SELECT l_quantity AS x, round(lgamma(l_quantity), 6) AS g, round(ln(l_quantity), 9) AS l, round(exp(-l_quantity / 10), 9) AS e, round(pow(l_quantity, 0.5), 9) AS r FROM lineitem GROUP BY ALL")
def fn_math_lgamma(spark: SparkSession, d: str) -> DataFrame:
    x = F.col("l_quantity")
    return table(spark, d, "lineitem").select(x.alias("x")).distinct().select("x", *[F.round(c, n).alias(a) for c, n, a in ((lgamma(F.col("x")), 6, "g"), (F.ln("x"), 9, "l"), (F.exp(-F.col("x") / 10), 9, "e"), (F.pow("x", F.lit(0.5)), 9, "r"))])


@query("SELECT year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, count(*) AS orders, min(datediff('day', DATE '1992-01-01', o_orderdate::DATE))::INT AS first_day FROM orders GROUP BY ALL")
def fn_date(spark: SparkSession, d: str) -> DataFrame:
    o = F.col("o_orderdate")
    return table(spark, d, "orders").groupBy(F.year(o).alias("y"), F.month(o).alias("m")).agg(F.count("*").alias("orders"), F.min(F.datediff(o.cast("date"), F.lit("1992-01-01").cast("date"))).alias("first_day"))


@query(base_sql() + ", l AS (SELECT doc_id, list(topic ORDER BY pos) AS zs FROM z GROUP BY ALL) SELECT doc_id, list_sum(list_transform(zs, lambda x: x * 2))::BIGINT AS twice, len(list_filter(zs, lambda x: x > 4)) AS high, len(list_distinct(zs)) AS topics, list_max(zs) AS most FROM l")
def fn_array(spark: SparkSession, d: str) -> DataFrame:
    z = F.col("z").cast("array<int>")
    twice = F.aggregate(F.transform(z, lambda x: x * 2), F.lit(0).cast("long"), lambda s, x: s + x)
    return model(spark, d).docs.select("doc_id", twice.alias("twice"), F.size(F.filter(z, lambda x: x > 4)).cast("long").alias("high"), F.size(F.array_distinct(z)).cast("long").alias("topics"), F.array_max(z).alias("most"))


@query(base_sql() + " SELECT doc_id, count(*) FILTER (n >= 4) AS heavy, sum(n * topic)::BIGINT AS weighted FROM cd GROUP BY ALL")
def fn_map(spark: SparkSession, d: str) -> DataFrame:
    m = model(spark, d).cd.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("topic", "n"))).alias("row"))
    heavy = F.size(F.map_filter("row", lambda k, v: v >= 4)).cast("long")
    weighted = F.aggregate(F.map_values(F.transform_values("row", lambda k, v: k * v)), F.lit(0).cast("long"), lambda s, x: s + x)
    return m.select("doc_id", heavy.alias("heavy"), weighted.alias("weighted"))


@query("SELECT event_type, count(DISTINCT json_extract_string(props, '$.k')) AS keys, min(json_extract_string(props, '$.k')) AS least FROM events GROUP BY ALL")
def fn_json_props(spark: SparkSession, d: str) -> DataFrame:
    k = F.from_json("props", "k string").getField("k")
    return table(spark, d, "events").groupBy("event_type").agg(F.count_distinct(k).alias("keys"), F.min(k).alias("least"))


@query(f"WITH t AS (SELECT page_id, regexp_replace(regexp_replace(html, '<(script|style)[^>]*>.*?</(script|style)>', ' ', 'gis'), '<[^>]*>', ' ', 'gs') AS text FROM pages) SELECT page_id, len(regexp_extract_all(lower(text), {WORDS})) AS words, md5(text) AS digest FROM t")
def fn_html_text(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "pages").select("page_id", strip_tags(F.col("html")).alias("text"))
    return rows.select("page_id", F.size(F.regexp_extract_all(F.lower("text"), F.lit(r"[\p{L}\p{N}]+"), F.lit(0))).cast("long").alias("words"), F.md5("text").alias("digest"))


VEC = "WITH q AS (SELECT vec_id AS q, embedding AS e FROM embeddings WHERE vec_id % 50 = 0)"


@query(VEC + ", s AS (SELECT q, vec_id, list_cosine_similarity(e, embedding) AS c FROM q, embeddings WHERE q <> vec_id), r AS (SELECT *, row_number() OVER (PARTITION BY q ORDER BY c DESC, vec_id) AS r FROM s) SELECT q, r::INT AS r, round(c, 4) AS cosine FROM r WHERE r <= 5")
def vec_topk(spark: SparkSession, d: str) -> DataFrame:
    """Exact neighbours of every vector whose id 50 divides, against all vectors."""
    e = table(spark, d, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("e"))
    norm = F.sqrt(F.aggregate(F.transform("e", lambda x: x * x), F.lit(0.0), lambda s, v: s + v))
    rows = e.withColumn("norm", norm).select("id", F.transform("e", lambda x: x / F.col("norm")).alias("v"))
    return nearest(rows, F.col("id") % 50 == 0, 5, digits=12).select("q", "r", F.round("score", 4).alias("cosine"))


@query(
    base_sql() + f""", ks AS (SELECT unnest(range({K}))::INT AS k), t AS (SELECT len.doc_id, k, sqrt((coalesce(n, 0) + {ALPHA}) / (length + {K * ALPHA})) AS r FROM len CROSS JOIN ks LEFT JOIN cd ON cd.doc_id = len.doc_id AND topic = k),
    s AS (SELECT a.doc_id AS q, b.doc_id, round(sum(a.r * b.r), 9) AS c FROM t a JOIN t b USING (k) WHERE a.doc_id % 50 = 0 AND a.doc_id <> b.doc_id GROUP BY ALL), r AS (SELECT *, sqrt(1 - least(1.0, c)) AS h, row_number() OVER (PARTITION BY q ORDER BY c DESC, doc_id) AS r FROM s) SELECT q, r::INT AS r, doc_id, round(h, 6) AS hellinger FROM r WHERE r <= 3"""
)
def theta_similar_docs(spark: SparkSession, d: str) -> DataFrame:
    """Nearest documents by topic mix (Hellinger) for every document whose id 50 divides, against all."""
    m = model(spark, d)
    length = m.tokens.groupBy("doc_id").agg(F.count("*").alias("length"))
    rows = count_rows(m.cd, "doc_id", K, "cd").join(length, "doc_id").select(F.col("doc_id").alias("id"), F.transform("cd", lambda n: F.sqrt((n + ALPHA) / (F.col("length") + K * ALPHA))).alias("v"))
    found = nearest(rows, F.col("id") % 50 == 0, 3)
    return found.select("q", "r", F.col("id").alias("doc_id"), F.round(F.sqrt(1 - F.least(F.lit(1.0), F.col("score"))), 6).alias("hellinger"))


@query("SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, count(*) AS events, round(sum(value), 4) AS value FROM events GROUP BY ALL")
def win_tumbling_events(spark: SparkSession, d: str) -> DataFrame:
    w = F.window("ts", "1 hour")
    return table(spark, d, "events").groupBy(w.alias("w")).agg(F.count("*").alias("events"), F.round(F.sum("value"), 4).alias("value")).select(F.col("w.start").alias("start"), "events", "value")


@query("SELECT time_bucket(INTERVAL 30 MINUTE, ts) - k * INTERVAL 30 MINUTE AS start, count(*) AS events FROM events, (SELECT unnest(range(4)) AS k) GROUP BY ALL")
def win_sliding_events(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").groupBy(F.window("ts", "2 hours", "30 minutes").alias("w")).agg(F.count("*").alias("events")).select(F.col("w.start").alias("start"), "events")


@query("WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS cut FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM g) SELECT user_id, min(ts) AS start, count(*) AS events FROM s GROUP BY user_id, session")
def win_session_events(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("events")).select("user_id", F.col("w.start").alias("start"), "events")


@query(base_sql() + " SELECT word_id, count(*) AS nnz, sum(n)::BIGINT AS total FROM cw GROUP BY ALL")
def udf_codec(spark: SparkSession, d: str) -> DataFrame:
    """Rows through the encoder and the decoder as Arrow functions."""
    return decode_rows(encode_rows(model(spark, d).cw, K), K).groupBy("word_id").agg(F.count("*").alias("nnz"), F.sum("n").alias("total"))


@query(base_sql() + f" SELECT topic, round(sum(lgamma(n + {BETA})), 3) AS s FROM cw GROUP BY ALL")
def udaf_lgamma_sum(spark: SparkSession, d: str) -> DataFrame:
    return model(spark, d).cw.groupBy("topic").agg(F.round(F.sum(lgamma(F.col("n") + BETA)), 3).alias("s"))


@query(f"WITH {tok_sql('items')} SELECT doc_id, pos, word FROM tok")
def udtf_tokenize(spark: SparkSession, d: str) -> DataFrame:
    """The tokeniser as a table function in SQL."""
    register_functions(spark)
    table(spark, d, "benchmark").createOrReplaceTempView("topicspark_items")
    return spark.sql("SELECT item_id AS doc_id, t.pos, t.word FROM topicspark_items, LATERAL topicspark_tokenize(text) t")


@query(base_sql() + " SELECT w.topic, count(*) AS words, sum(w.n)::BIGINT AS tokens, max(k.n) AS total FROM cw w JOIN ck k ON w.topic = k.topic WHERE w.n >= 1 GROUP BY ALL")
def sql_views(spark: SparkSession, d: str) -> DataFrame:
    register_views(spark, model(spark, d).tokens)
    return spark.sql("SELECT w.topic, count(*) AS words, sum(w.n) AS tokens, max(k.n) AS total FROM word_topic w JOIN topic_totals k ON w.topic = k.topic WHERE w.n >= :least GROUP BY w.topic", args={"least": 1})


FOLD = (
    base_sql()
    + f""", tz AS (SELECT * FROM z WHERE doc_id % 5 <> 0), hz AS (SELECT * FROM z WHERE doc_id % 5 = 0 AND word_id IN (SELECT word_id FROM tz)),
    tw AS (SELECT word_id, topic, count(*) AS n FROM tz GROUP BY ALL), tk AS (SELECT topic, count(*) AS n FROM tz GROUP BY ALL), tv AS (SELECT count(DISTINCT word_id) AS v FROM tz), hd AS (SELECT doc_id, topic, count(*) AS n FROM hz GROUP BY ALL),
    ks AS (SELECT unnest(range({K}))::INT AS k),
    fw AS (SELECT h.doc_id, h.pos, h.word_id, k, (coalesce(w.n, 0) + {BETA}) / (coalesce(c.n, 0) + tv.v * {BETA}) * (coalesce(d.n, 0) - (h.topic = k)::INT + {ALPHA}) AS x FROM hz h CROSS JOIN ks CROSS JOIN tv LEFT JOIN tw w ON w.word_id = h.word_id AND w.topic = k LEFT JOIN tk c ON c.topic = k LEFT JOIN hd d ON d.doc_id = h.doc_id AND d.topic = k),
    fr AS (SELECT *, sum(x) OVER (PARTITION BY doc_id, pos ORDER BY k ROWS UNBOUNDED PRECEDING) AS s FROM fw), ft AS (SELECT doc_id, pos, max(s) AS total FROM fr GROUP BY ALL)
    SELECT doc_id, pos, word_id, min(k) AS new_topic FROM fr JOIN ft USING (doc_id, pos) WHERE s >= {uniform_sql(1, 0)} * total * (1 - 1e-15) GROUP BY ALL"""
)


@query(FOLD)
def fold_in(spark: SparkSession, d: str) -> DataFrame:
    """Topics of held-out documents (every fifth) under the frozen counts of the others."""
    t = model(spark, d).tokens
    return fold(t.where(F.col("doc_id") % 5 == 0), t.where(F.col("doc_id") % 5 != 0), CFG, 1)


@query("SELECT min(doc_id) AS doc_id, count(*) AS copies FROM documents GROUP BY md5(text)")
def dedup_exact(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").groupBy(F.md5("text")).agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("copies")).select("doc_id", "copies")


_GRAMS = "list_transform(range(greatest(len(w) - 7, 0)), lambda i: array_to_string(w[i + 1 : i + 8], ' '))"


@query(f"WITH b AS (SELECT DISTINCT item_id, unnest({_GRAMS}) AS g FROM (SELECT item_id, regexp_extract_all(lower(text), {WORDS}) AS w FROM benchmark)), c AS (SELECT DISTINCT doc_id, unnest({_GRAMS}) AS g FROM (SELECT doc_id, regexp_extract_all(lower(text), {WORDS}) AS w FROM documents)) SELECT doc_id, item_id, count(*) AS grams FROM b JOIN c USING (g) GROUP BY ALL")
def benchmark_overlap(spark: SparkSession, d: str) -> DataFrame:
    """Documents and items that share runs of eight words."""
    grams = lambda t: F.array_distinct(F.transform(F.sequence(F.lit(0), F.size(t) - 8), lambda i: F.array_join(F.slice(t, i + 1, 8), " ")))

    def rows(name: str, key: str) -> DataFrame:
        w = table(spark, d, name).select(F.col(key), F.regexp_extract_all(F.lower("text"), F.lit(r"[\p{L}\p{N}]+"), F.lit(0)).alias("w"))
        return w.where(F.size("w") >= 8).select(key, F.explode(grams(F.col("w"))).alias("g"))

    b = rows("benchmark", "item_id")
    return rows("documents", "doc_id").join(b, "g").groupBy("doc_id", "item_id").agg(F.count("*").alias("grams"))
