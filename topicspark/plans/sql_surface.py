"""The model in SQL: views of its tables, and functions by name."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from ..operators.state import doc_topic, topic_totals, word_topic


def register_views(spark: SparkSession, tokens: DataFrame) -> None:
    """tokens, word_topic, doc_topic and topic_totals as temporary views."""
    for name, df in (("tokens", tokens), ("word_topic", word_topic(tokens)), ("doc_topic", doc_topic(tokens)), ("topic_totals", topic_totals(tokens))):
        df.createOrReplaceTempView(name)


@udtf(returnType="pos int, word string")
class Tokenize:
    """Lower-cased runs of letters and digits with their places."""

    def eval(self, text: str) -> Iterator[tuple[int, str]]:
        import regex

        yield from enumerate(regex.findall(r"[\p{L}\p{N}]+", (text or "").lower()))


def register_functions(spark: SparkSession) -> None:
    """topicspark_tokenize(text) as a table function; topicspark_row_bytes(nnz, largest, topics) as a SQL one."""
    spark.udtf.register("topicspark_tokenize", Tokenize)
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION topicspark_row_bytes(nnz BIGINT, largest BIGINT, topics INT) RETURNS BIGINT RETURN "
        "5 + nnz * (CASE WHEN largest <= 255 THEN 1 WHEN largest <= 65535 THEN 2 ELSE 4 END + CASE WHEN nnz = topics THEN 0 WHEN topics <= 256 THEN 1 WHEN topics <= 65536 THEN 2 ELSE 4 END)"
    )
