"""Corpora: any bag-like collection as (doc_id, text) or ordered (doc_id, pos, word)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.tokens import tokens_of_lists, word_lists


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(rows: DataFrame) -> DataFrame:
    """All cores work on a table that fits one scan partition a core, even if it is a single row group.

    A Parquet scan can't split a row group, so a small table is often read, and parsed, by one task. Its
    rows are dealt out anew; what moves is at most one scan partition a core. Larger tables stay as read.
    """
    spark = rows.sparkSession
    cores = spark.sparkContext.defaultParallelism
    size = int(str(rows._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    largest = int(spark._jsparkSession.sessionState().conf().filesMaxPartitionBytes())
    return rows.repartition(cores) if size <= cores * largest else rows


def read_corpus(spark: SparkSession, fmt: str, path: str, doc_id: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """(doc_id, text) from Parquet, ORC, CSV, JSON lines or text files (a line a document)."""
    if fmt == "text":
        rows = spark.read.options(**options).text(path)
        return rows.select(F.xxhash64("value").alias("doc_id"), F.col("value").alias("text"))
    return spark.read.options(**options).format(fmt).load(path).select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))


def strip_tags(html):
    """Text of a page: scripts, styles and tags become blanks."""
    bare = F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    return F.regexp_replace(bare, r"(?s)<[^>]*>", " ")


#: Line order inside a basket; unique at all scales of the given tables.
LINE_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate"]


def _lines(rows: DataFrame, doc: str, word, order: list[str]) -> DataFrame:
    """One document a key: its words in the order of its lines, by one aggregation."""
    packed = F.array_sort(F.collect_list(F.struct(*[F.col(c) for c in order], word.alias("word"))))
    return rows.groupBy(F.col(doc).alias("doc_id")).agg(F.transform(packed, lambda x: x["word"]).alias("words"))


def corpus(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    """Tokens (doc_id, pos, word) of one of the twelve corpora."""
    return tokens_of_lists(corpus_lists(spark, sf_dir, key))


def corpus_lists(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    """(doc_id, words) of one of the twelve corpora, a row a document."""
    t = lambda name: table(spark, sf_dir, name)
    if key in ("docs", "docs_short", "docs_long"):
        return word_lists(spread(t("documents").select("doc_id", "text")), bounds={"docs_short": (None, 199), "docs_long": (600, None)}.get(key))
    if key == "items":
        return word_lists(t("benchmark"), doc_id="item_id")
    if key == "turns":
        return word_lists(t("conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text"))
    if key == "threads":
        turns = F.transform(F.array_sort(F.collect_list(F.struct("turn", "text"))), lambda x: x["text"])
        return word_lists(t("conversations").groupBy(F.col("conv_id").alias("doc_id")).agg(F.array_join(turns, " ").alias("text")))
    if key == "web":
        return word_lists(spread(t("pages").select("page_id", "html")).select(F.col("page_id").alias("doc_id"), strip_tags(F.col("html")).alias("text")))
    if key == "clicks":
        word = F.concat(F.col("event_type"), F.lit(":"), F.coalesce(F.get_json_object("props", "$.k"), F.lit("")))
        return _lines(t("events"), "user_id", word, ["ts", "event_id"])
    lines = t("lineitem")
    part = F.col("l_partkey").cast("string")
    if key == "baskets":
        return _lines(lines, "l_orderkey", part, LINE_ORDER)
    if key == "suppliers":
        return _lines(lines, "l_suppkey", part, LINE_ORDER)
    if key == "shoppers":
        return _lines(lines.join(t("orders"), lines["l_orderkey"] == F.col("o_orderkey")), "o_custkey", part, LINE_ORDER)
    if key == "brandmix":
        kind = F.concat_ws(" ", "p_brand", "p_type")
        return _lines(lines.join(t("part"), lines["l_partkey"] == F.col("p_partkey")), "l_suppkey", kind, LINE_ORDER)
    raise KeyError(key)


CORPORA = ("docs", "docs_short", "docs_long", "turns", "threads", "web", "items", "baskets", "shoppers", "suppliers", "brandmix", "clicks")
