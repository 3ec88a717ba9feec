"""Tokens, vocabulary with dense ids, and encoded documents."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.shared import stored
from .state import in_steps

PATTERN = r"[\p{L}\p{N}]+"


def words(text: Column, pattern: str = PATTERN, lower: bool = True) -> Column:
    return F.regexp_extract_all(F.lower(text) if lower else text, F.lit(pattern), F.lit(0))


def word_lists(df: DataFrame, text: str = "text", doc_id: str = "doc_id", pattern: str = PATTERN, lower: bool = True, bounds: tuple | None = None) -> DataFrame:
    """(doc_id, words); bounds keep documents of at least and at most so many tokens."""
    rows = df.select(F.col(doc_id).alias("doc_id"), words(F.col(text), pattern, lower).alias("words"))
    if bounds:
        lo, hi = bounds
        rows = rows.where((F.size("words") >= (lo or 0)) & (F.size("words") <= (hi if hi is not None else 1 << 30)))
    return rows


def tokenize(df: DataFrame, *args, **options) -> DataFrame:
    """(doc_id, pos, word); see word_lists."""
    return tokens_of_lists(word_lists(df, *args, **options))


def tokens_of_lists(rows: DataFrame) -> DataFrame:
    """An outer explode: for an inner one Spark would make the lists once more, to leave out empty ones beforehand."""
    return rows.select("doc_id", F.posexplode_outer("words").alias("pos", "word")).where(F.col("pos").isNotNull())


def dense_ids(rows: DataFrame, by: str, name: str, prefix: int = 2) -> DataFrame:
    """0, 1, 2 ... in the order of a string column of distinct values, without a window over all rows.

    Rows are numbered inside the group of their first characters; what is ordered in one task is the table
    of those beginnings, which the alphabet bounds.
    """
    start = F.substring(by, 1, prefix)
    sizes = rows.groupBy(start.alias("_start")).agg(F.count("*").alias("_n"))
    before = sizes.select("_start", (F.sum("_n").over(W.orderBy("_start").rowsBetween(W.unboundedPreceding, 0)) - F.col("_n")).alias("_before"))
    inner = F.row_number().over(W.partitionBy("_start").orderBy(by)) - 1
    return rows.withColumn("_start", start).join(F.broadcast(before), "_start").withColumn(name, (F.col("_before") + inner).cast("int")).drop("_start", "_before")


def build_vocab(tokens: DataFrame, min_df: int = 1, max_df: int | None = None, max_size: int | None = None, stop: DataFrame | None = None, order: str = "word") -> DataFrame:
    """(word, word_id, d_w, df). order='freq' gives the most frequent words the least ids."""
    per_doc = tokens.groupBy("word", "doc_id").agg(F.count("*").alias("n"))
    counted = per_doc.groupBy("word").agg(F.sum("n").alias("d_w"), F.count("*").alias("df")).where(F.col("df") >= min_df)
    if max_df is not None:
        counted = counted.where(F.col("df") <= max_df)
    if stop is not None:
        counted = counted.join(F.broadcast(stop.select("word")), "word", "left_anti")
    if max_size is not None:
        counted = counted.orderBy(F.desc("d_w"), "word").limit(max_size)
    if order == "freq":
        # thirteen digits of (max - d_w) put first the frequent, then the word settles ties; groups are of one
        # frequency and the first two letters, as half of a vocabulary occurs once
        keyed = counted.withColumn("_key", F.concat(F.lpad((F.lit(9_999_999_999_999) - F.col("d_w")).cast("string"), 13, "0"), F.lit(" "), F.col("word")))
        return dense_ids(keyed, "_key", "word_id", prefix=16).drop("_key").select("word", "word_id", "d_w", "df")
    return dense_ids(counted, "word", "word_id").select("word", "word_id", "d_w", "df")


#: A stored vocabulary of so many words goes to the tokens; a larger one meets them in a shuffle, whose frequent words AQE splits.
BROADCAST_WORDS = 2_000_000
#: One of so many goes to whole documents as twelve bytes a word.
BROADCAST_KEYS = 16_000_000


def encode(tokens: DataFrame, vocab: DataFrame) -> DataFrame:
    """(doc_id, w): word ids in token order. Words outside the vocabulary leave."""
    ids = stored(vocab.select("word", "word_id"), "vocabulary")
    joined = tokens.join(F.broadcast(ids) if ids.count() <= BROADCAST_WORDS else ids, "word")
    packed = F.array_sort(F.collect_list(F.struct("pos", "word_id")))
    return joined.groupBy("doc_id").agg(F.transform(packed, lambda x: x["word_id"]).alias("w"))


#: The lower half of a pair of numbers.
MASK = (1 << 32) - 1


def distinct_pairs(of: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """list * 2^32 + item of the distinct non-negative items of each list, in order; lists lie end to end."""
    pairs = np.sort(np.repeat(np.arange(len(sizes), dtype=np.int64) << 32, sizes) | of)
    return pairs[np.concatenate([[True], pairs[1:] != pairs[:-1]])] if len(pairs) else pairs


def vocab_of_lists(lists: DataFrame) -> DataFrame:
    """build_vocab of (doc_id, words) with one row an id: each batch sums its words by whole arrays before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in in_steps(batches, "words"):
            d = b.column(0).flatten().dictionary_encode(null_encoding="encode")
            of, sizes = d.indices.to_numpy(), pc.list_value_length(b.column(0)).to_numpy()
            pairs = distinct_pairs(of, sizes)
            sums = [np.bincount(x, minlength=len(d.dictionary)).astype(np.int64) for x in (of, pairs & MASK)]
            yield pa.RecordBatch.from_arrays([d.dictionary.cast(pa.string()), *map(pa.array, sums)], ["word", "d", "f"])

    full = lists.where(F.size("words") > 0).select("words")
    counted = full.mapInArrow(run, "word string, d long, f long").groupBy("word").agg(F.sum("d").alias("d_w"), F.sum("f").alias("df"))
    return dense_ids(stored(counted, "words"), "word", "word_id").select("word", "word_id", "d_w", "df")


def single_ids(lists: DataFrame) -> bool:
    """Whether no id is null or stands in two rows."""
    return lists.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1 or doc_id is null").isEmpty()


def word_keys(words: pa.Array) -> np.ndarray:
    """64-bit numbers of words."""
    return pd.util.hash_array(words.to_numpy(zero_copy_only=False), categorize=False)


def keyed_vocab(vocab: DataFrame) -> tuple[np.ndarray, np.ndarray] | None:
    """Sorted keys of all words and the words' ids; None if there are too many words or two share a key."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array(word_keys(b.column(0)).view(np.int64)), b.column(1)], ["key", "word_id"])

    if vocab.count() > BROADCAST_KEYS:
        return None
    rows = vocab.select("word", "word_id").mapInArrow(run, "key long, word_id int").toArrow()
    keys = rows["key"].to_numpy().view(np.uint64)
    order = np.argsort(keys)
    keys = keys[order]
    return None if (keys[1:] == keys[:-1]).any() else (keys, rows["word_id"].to_numpy()[order])


def ids_of(words: pa.Array, keys: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """Ids of words by keyed_vocab, -1 for words whose key it lacks; each distinct word is looked up once."""
    if not len(words) or not len(keys):
        return np.full(len(words), -1, np.int32)
    d = words.dictionary_encode()
    own = word_keys(d.dictionary)
    at = np.minimum(np.searchsorted(keys, own), len(keys) - 1)
    return np.where(keys[at] == own, ids[at], -1).astype(np.int32)[d.indices.to_numpy()]


def encode_lists(lists: DataFrame, vocab: DataFrame, closed: bool = False) -> DataFrame:
    """encode of (doc_id, words) with one row an id: rows look their words up where they are, nothing is shuffled.

    closed: the vocabulary is stored and has all words of the lists. Then distinct keys tell them apart, and it goes as keys.
    """
    if closed and (keyed := keyed_vocab(vocab)) is not None:
        return encode_keyed(lists, keyed)
    ids = stored(vocab.select("word", "word_id"), "vocabulary")
    if ids.count() > BROADCAST_WORDS:
        return encode(tokens_of_lists(lists), vocab)
    held = lists.sparkSession.sparkContext.broadcast([c.to_numpy(zero_copy_only=False) for c in ids.toArrow().combine_chunks().itercolumns()])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, numbers = (pa.array(x) for x in held.value)
        for b in batches:
            at = pc.index_in(b.column(1).flatten(), value_set=words.cast(b.schema.field(1).type.value_type))
            known = at.is_valid().to_numpy(zero_copy_only=False)
            ends = np.concatenate([[0], np.cumsum(known)])[np.cumsum(pc.list_value_length(b.column(1)).to_numpy())]
            w = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]), pa.int32()), numbers.take(at.drop_null()).cast(pa.int32()))
            yield pa.RecordBatch.from_arrays([b.column(0), w], ["doc_id", "w"])

    full = lists.where(F.size("words") > 0).select("doc_id", "words")
    return full.mapInArrow(run, f"doc_id {full.schema['doc_id'].dataType.simpleString()}, w array<int>").where(F.size("w") > 0)


def encode_keyed(lists: DataFrame, keyed: tuple[np.ndarray, np.ndarray]) -> DataFrame:
    """encode_lists by the keys of a vocabulary that has all words."""
    held = lists.sparkSession.sparkContext.broadcast(keyed)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, ids = held.value
        for b in in_steps(batches, "words"):
            w = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(pc.list_value_length(b.column(1)).to_numpy())]), pa.int32()), pa.array(ids_of(b.column(1).flatten(), keys, ids)))
            yield pa.RecordBatch.from_arrays([b.column(0), w], ["doc_id", "w"])

    full = lists.where(F.size("words") > 0).select("doc_id", "words")
    return full.mapInArrow(run, f"doc_id {full.schema['doc_id'].dataType.simpleString()}, w array<int>")


def doc_lengths(tokens: DataFrame) -> DataFrame:
    return tokens.groupBy("doc_id").agg(F.count("*").alias("length"))


BANDS = (0, 200, 400, 600, 1200, 2000)


def band_of(length: Column, edges: tuple[int, ...] = BANDS) -> Column:
    """Index of the band that a length falls in."""
    out = F.lit(0)
    for i, e in enumerate(edges[1:], 1):
        out = F.when(length >= e, F.lit(i)).otherwise(out)
    return out.cast("int")


def frequency_band(d_w: Column) -> Column:
    """Power of ten of a word's degree."""
    return (F.length(d_w.cast("string")) - 1).cast("int")


def hash_documents(docs: DataFrame, partitions: int) -> DataFrame:
    """Documents with the partition that a hash deals them to."""
    return docs.withColumn("part", F.pmod(F.col("doc_id"), F.lit(partitions)).cast("int"))


def size_bounded_blocks(lengths: DataFrame, max_tokens: int) -> DataFrame:
    """(doc_id, length) -> block: documents in hash blocks of about max_tokens; longer ones are blocks of their own."""
    total = lengths.where(F.col("length") <= max_tokens).agg(F.sum("length")).first()[0] or 0
    n = max(1, -(-2 * total // max_tokens))
    own = F.col("length") > max_tokens
    return lengths.withColumn("block", F.when(own, -F.col("doc_id") - 1).otherwise(F.pmod(F.xxhash64("doc_id"), F.lit(n))))
