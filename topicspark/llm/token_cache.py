"""Token counts through a digest cache.

The cache is a Parquet folder of (content_digest, tokenizer_digest, n_tokens). A run computes the
SHA-256 of each normalised text, looks the digests up under the tokenizer's own digest, encodes one
representative of each missing digest and appends the new counts. Texts cross the network once, for
the representatives only; copies (a third of all rows may be one text) travel as digests.

Normalisation must not change a count, so the only one is: null is the empty text.
Defined cases: empty text counts 0; rows that repeat an id are counted each (those that repeat id and text
are encoded each but stored once); a null id is kept;
columns besides the id and the text are ignored. Two appends of one digest (a retried run) agree, and
the reader takes one of them.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import join_unique, materialise, text_or_empty
from .encode import encoder

CACHE_SCHEMA = "content_digest binary, tokenizer_digest string, n_tokens long"


def tokenizer_digest(path: str) -> str:
    with open(path, "rb") as f:
        return hashlib.sha256(f.read()).hexdigest()


def read_cache(spark: SparkSession, cache: str, version: str) -> DataFrame:
    """Stored counts of one tokenizer version, one row a digest; a missing folder is an empty cache."""
    try:
        stored = spark.read.schema(CACHE_SCHEMA).parquet(cache)
    except AnalysisException:
        stored = spark.createDataFrame([], CACHE_SCHEMA)
    return stored.where(F.col("tokenizer_digest") == version).groupBy("content_digest").agg(F.first("n_tokens").alias("n_tokens"))


def count_tokens(docs: DataFrame, cache: str, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 512) -> DataFrame:
    """docs -> id, n_bytes, n_tokens, over_limit; `cache` gains the digests it lacked."""
    spark = docs.sparkSession
    version = tokenizer_digest(tokenizer)
    rows = docs.select(F.col(id_col).alias("doc_id"), text_or_empty(text_col).alias("text"))
    digests = rows.select("doc_id", F.octet_length("text").cast("long").alias("n_bytes"), F.unhex(F.sha2(F.col("text").cast("binary"), 256)).alias("content_digest"))
    digests = materialise(digests, "digests")
    known = read_cache(spark, cache, version)
    # one representative row of each digest that is not stored: the least id, found on ids and digests alone
    missing = digests.groupBy("content_digest").agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("copies")).join(known, "content_digest", "left_anti")

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = encoder(tokenizer)
        for b in batches:
            n = [len(x) for x in coder.ids(b.column("text").to_pylist())]
            yield pa.RecordBatch.from_arrays([b.column("content_digest"), pa.array([version] * len(n)), pa.array(n, pa.int64())], ["content_digest", "tokenizer_digest", "n_tokens"])

    picked = rows.join(missing.hint("shuffle_merge"), rows["doc_id"].eqNullSafe(missing["doc_id"])).select("text", "content_digest")
    # an id may repeat with other texts: keep the row whose text has the digest
    picked = picked.where(F.unhex(F.sha2(F.col("text").cast("binary"), 256)) == F.col("content_digest"))
    picked.mapInArrow(encode, CACHE_SCHEMA).dropDuplicates(["content_digest"]).write.mode("append").parquet(cache)
    counts = read_cache(spark, cache, version)
    return join_unique(digests, counts, "content_digest").select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
