"""Topic assignments and the count tables they imply.

The resident form of a corpus is one row a document: (doc_id, w, z). Counts are always computed from
assignments, never incremented twice, so a retry can't corrupt them.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce
from hashlib import md5

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, ShortType, StructField, StructType

from ..config import TopicConfig
from ..functions.draws import initial_topic
from ..functions.md5 import initial_topics
from ..functions.shared import stored
from .vector import Tokens, ranges


#: Tokens of a step that works on whole arrays.
STEP_TOKENS = 1 << 19


def in_steps(batches: Iterator[pa.RecordBatch], column: str, most: int = STEP_TOKENS) -> Iterator[pa.RecordBatch]:
    """Batches cut where the lists of a column reach `most` items; a longer list is a step of its own."""
    for b in batches:
        ends, lo = np.cumsum(pc.fill_null(pc.list_value_length(b.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)), 0
        while lo < len(ends):
            hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + most, side="right")))
            yield b.slice(lo, hi - lo)
            lo = hi


def laid_out(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Sizes of the lists of a column, and their values end to end; a null list is an empty one."""
    lists = column.combine_chunks()
    return pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64), pc.list_flatten(lists).to_numpy(zero_copy_only=False)


def laid_out_tokens(docs: pa.Table) -> Tokens:
    """Tokens of (doc_id, w, z)."""
    sizes, words = laid_out(docs["w"])
    return Tokens.laid_out(docs["doc_id"].to_numpy().astype(np.int64), sizes, words, laid_out(docs["z"])[1])


def init_topics(docs: DataFrame, cfg: TopicConfig) -> DataFrame:
    """(doc_id, w) -> (doc_id, w, z), by whole arrays, or by columns if ids are no whole numbers."""
    if docs.schema["doc_id"].dataType.typeName() not in ("byte", "short", "integer", "long"):
        return docs.withColumn("z", F.transform("w", lambda x, i: initial_topic(cfg.seed, F.col("doc_id"), i, cfg.topics).cast("short")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in in_steps(batches, "w"):
            n = pc.fill_null(pc.list_value_length(b.column("w")), 0).to_numpy(zero_copy_only=False).astype(np.int64)
            starts = np.concatenate([[0], np.cumsum(n)])
            doc = np.repeat(b.column("doc_id").cast(pa.int64()).fill_null(0).to_numpy(), n)
            pos = np.arange(starts[-1]) - np.repeat(starts[:-1], n)
            topics = initial_topics(cfg.seed, doc, pos, cfg.topics)
            if b.column("doc_id").null_count:  # as concat_ws: an id that is missing leaves no place in the message
                lone = np.flatnonzero(np.repeat(b.column("doc_id").is_null().to_numpy(zero_copy_only=False), n))
                topics[lone] = [int(md5(f"{cfg.seed}:0:{i}:0".encode()).hexdigest()[:8], 16) % cfg.topics for i in pos[lone]]
            lists = pa.ListArray.from_arrays(pa.array(starts, pa.int32()), pa.array(topics.astype(np.int16)))
            yield pa.RecordBatch.from_arrays([*b.columns, lists], [*b.schema.names, "z"])

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField("z", ArrayType(ShortType()))]))


def flat(docs: DataFrame, extra: tuple[str, ...] = (), keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, pos, word_id, topic), one row a token; `extra` are lists by token, `keep` columns of the document."""
    pairs = F.posexplode(F.arrays_zip("w", "z", *extra)).alias("pos", "t")
    return docs.select("doc_id", *keep, pairs).select("doc_id", "pos", F.col("t.w").alias("word_id"), F.col("t.z").cast("int").alias("topic"), *[F.col(f"t.{c}").alias(c) for c in extra], *keep)


def word_topic(tokens: DataFrame) -> DataFrame:
    return tokens.groupBy("word_id", "topic").agg(F.count("*").alias("n"))


def word_topic_of_docs(docs: DataFrame, topics: int) -> DataFrame:
    """word_topic from document rows (doc_id, w, z): steps sum their own tokens before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in in_steps(batches, "w", 1 << 20):
            keys = np.sort(pc.list_flatten(b.column(0)).to_numpy().astype(np.int64) * topics + pc.list_flatten(b.column(1)).to_numpy())
            if len(keys):
                first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
                words, n = keys[first] // topics, np.diff(first, append=len(keys))
                yield pa.RecordBatch.from_arrays([pa.array(words.astype(np.int32)), pa.array((keys[first] - words * topics).astype(np.int32)), pa.array(n)], ["word_id", "topic", "n"])

    return docs.select("w", "z").mapInArrow(run, "word_id int, topic int, n long").groupBy("word_id", "topic").agg(F.sum("n").alias("n"))


def doc_topic(tokens: DataFrame) -> DataFrame:
    return tokens.groupBy("doc_id", "topic").agg(F.count("*").alias("n"))


def doc_topic_rows(docs: DataFrame) -> DataFrame:
    """(doc_id, topic, n) from document rows without a shuffle: runs of the sorted assignments."""
    s = F.array_sort("z")
    starts = lambda v: F.filter(F.sequence(F.lit(0), F.size(v) - 1), lambda i: (i == 0) | (F.get(v, i) != F.get(v, i - 1)))
    runs = F.transform(F.array(s), lambda v: F.transform(F.array(starts(v)), lambda p: F.transform(p, lambda i, j: F.struct(F.get(v, i).cast("int").alias("topic"), (F.coalesce(F.get(p, j + 1), F.size(v)) - i).cast("long").alias("n")))))
    return docs.where(F.size("z") > 0).select("doc_id", F.explode(F.flatten(F.flatten(runs))).alias("r")).select("doc_id", "r.topic", "r.n")


def topic_totals(tokens: DataFrame) -> DataFrame:
    return tokens.groupBy("topic").agg(F.count("*").alias("n"))


def totals_row(tokens: DataFrame, topics: int) -> DataFrame:
    """One row: ck, an array of all topic totals."""
    entries = F.map_from_entries(F.collect_list(F.struct("topic", "n")))
    return topic_totals(tokens).agg(dense_row(entries, topics).alias("ck"))


def dense_row(entries, topics: int):
    """A map topic -> count as an array of `topics` longs."""
    return F.transform(F.array(entries), lambda m: F.transform(F.sequence(F.lit(0), F.lit(topics - 1)), lambda k: F.coalesce(F.try_element_at(m, k), F.lit(0).cast("long"))))[0]


def count_rows(counts: DataFrame, key: str, topics: int, name: str) -> DataFrame:
    """(key, topic, n) -> (key, name): a dense array a key."""
    return counts.groupBy(key).agg(dense_row(F.map_from_entries(F.collect_list(F.struct("topic", "n"))), topics).alias(name))


def with_counts(tokens: DataFrame, topics: int) -> DataFrame:
    """Tokens with cw, cd (dense arrays of their word and document) and ck (of all).

    Words and documents join by shuffle with AQE splitting hot words; ck is one row of `topics` numbers.
    """
    cw = count_rows(word_topic(tokens), "word_id", topics, "cw")
    cd = count_rows(doc_topic(tokens), "doc_id", topics, "cd")
    return tokens.join(cw, "word_id").join(cd, "doc_id").crossJoin(F.broadcast(totals_row(tokens, topics)))


#: Rows of at most so many topics are written out as expressions, which Spark compiles; longer ones are loops over arrays.
WRITTEN_OUT = 16
#: Count rows of so many words go to the tokens; more meet them in a shuffle.
BROADCAST_ROWS = 200_000


def written(parts: list[Column]) -> Column:
    """An array of expressions that stays one column: Spark would write the parts of a bare one into each place that reads them."""
    return F.flatten(F.array(F.array(*parts)))


def doc_rows(docs: DataFrame, topics: int) -> DataFrame:
    """(doc_id, w, z) -> with cd, the document's dense count row, from its own assignments: nothing is shuffled.

    One of each topic is added to the sorted assignments, so a topic's count is the way to the next one's first place.
    """
    if topics > WRITTEN_OUT:
        return docs.withColumn("cd", F.transform(F.sequence(F.lit(0), F.lit(topics - 1)), lambda k: F.size(F.filter("z", lambda x: x == k))))
    rows = docs.withColumn("_sorted", F.sort_array(F.concat(F.col("z").cast("array<int>"), F.sequence(F.lit(0), F.lit(topics)))))
    rows = rows.withColumn("_first", written([F.array_position("_sorted", k).cast("int") for k in range(topics + 1)]))
    return rows.withColumn("cd", written([F.get("_first", F.lit(k + 1)) - F.get("_first", F.lit(k)) - 1 for k in range(topics)])).drop("_sorted", "_first")


def meet(tokens: DataFrame, cw: DataFrame, words: int) -> DataFrame:
    """Tokens with the count row of their word. Rows are hashed in the shuffle, so tokens are not sorted."""
    return tokens.join(F.broadcast(cw) if words <= BROADCAST_ROWS else cw.hint("shuffle_hash"), "word_id")


def totals_literal(docs: DataFrame, topics: int) -> Column:
    """The topic totals of (doc_id, w, z) as a constant: `topics` numbers reach the driver."""
    held = {r["topic"]: r["n"] for r in topic_totals(docs.select(F.explode("z").alias("topic"))).collect()}
    return F.array(*[F.lit(held.get(k, 0)).cast("long") for k in range(topics)])


def counted_docs(docs: DataFrame, topics: int, words: int) -> DataFrame:
    """with_counts from document rows of a vocabulary of `words`: tokens carry their document's row to their word's, in one shuffle at most."""
    tokens = flat(docs)
    cw = count_rows(word_topic(tokens), "word_id", topics, "cw")
    return meet(flat(doc_rows(docs, topics), keep=("cd",)), cw, words).withColumn("ck", totals_literal(docs, topics))


#: Count rows of so many non-zeros go to whole documents, as five bytes each and four a word.
HELD_ENTRIES = 64_000_000


@dataclass(frozen=True)
class HeldRows:
    """Count rows of words 0, 1, 2 ...: non-zeros end to end, where each word's start, and the totals."""

    starts: np.ndarray
    topics: np.ndarray
    counts: np.ndarray
    totals: np.ndarray

    def opened(self, words: np.ndarray) -> np.ndarray:
        """Full rows, words x topics."""
        lo = self.starts[words].astype(np.int64)
        n, k = self.starts[words + 1] - lo, len(self.totals)
        at = ranges(lo, n)
        out = np.zeros((len(words), k), np.int64)
        out.ravel()[np.repeat(np.arange(len(words)) * k, n) + self.topics[at]] = self.counts[at]
        return out


def held_rows(counts: DataFrame, topics: int, words: int) -> HeldRows | None:
    """(word_id, topic, n) on the driver; None if there are too many, or numbers that these types don't hold."""
    size = counts.agg(F.count("*").alias("entries"), F.max("n").alias("most")).first()
    if size["entries"] > HELD_ENTRIES or (size["most"] or 0) >= 1 << 31 or topics > 1 << 8:
        return None
    # a row a key of eight bytes and a count of four: the parts of the table arrive one by one
    rows = counts.select((F.col("word_id").cast("long") * topics + F.col("topic")).alias("key"), F.col("n").cast("int").alias("n")).toArrow()
    keys, n = rows["key"].to_numpy(), rows["n"].to_numpy()
    order = np.argsort(keys)
    keys, n = keys[order], n[order]
    starts = np.searchsorted(keys, np.arange(words + 1, dtype=np.int64) * topics).astype(np.int32)
    of = (keys % topics).astype(np.uint8)
    return HeldRows(starts, of, n, np.bincount(of, weights=n, minlength=topics).astype(np.int64))


@dataclass(frozen=True)
class HeldDocs:
    """Documents (doc_id, w, z) whose words' count rows all tasks hold: tokens meet them where they are.

    words: a mark for each word whose tokens are meant, if not all are.
    """

    docs: DataFrame
    rows: HeldRows
    vocab: int
    words: np.ndarray | None = None


def held_docs(docs: DataFrame, counts: DataFrame, topics: int, words: int) -> HeldDocs | None:
    """None if the rows are too many to hold, or if ids are missing or no whole numbers, whose draws go by columns."""
    if docs.schema["doc_id"].dataType.typeName() not in ("byte", "short", "integer", "long") or not docs.where("doc_id is null").isEmpty():
        return None
    rows = held_rows(stored(counts, "counts"), topics, words)
    return None if rows is None else HeldDocs(docs, rows, words)


def identities(tokens: DataFrame, cw: DataFrame, cd: DataFrame, ck: DataFrame) -> list[tuple[str, str, DataFrame]]:
    """(identity, key, its rows (key, got, want)) of the four count identities."""
    meets = lambda got, want, key: got.withColumnRenamed("n", "got").join(want.withColumnRenamed("n", "want"), key, "full_outer")
    total = lambda d, key: d.groupBy(key).agg(F.sum("n").alias("n"))
    count = lambda key: tokens.groupBy(key).agg(F.count("*").alias("n"))
    return [
        ("topic by word", "topic", meets(total(cw, "topic"), ck.select("topic", "n"), "topic")),
        ("topic by document", "topic", meets(total(cd, "topic"), ck.select("topic", "n"), "topic")),
        ("word degree", "word_id", meets(total(cw, "word_id"), count("word_id"), "word_id")),
        ("document length", "doc_id", meets(total(cd, "doc_id"), count("doc_id"), "doc_id")),
    ]


def check_invariants(tokens: DataFrame, cw: DataFrame, cd: DataFrame, ck: DataFrame) -> DataFrame:
    """(identity, key, got, want) of every violated count identity; empty if all hold."""
    off = [j.where(~F.col("got").eqNullSafe(F.col("want"))).select(F.lit(name).alias("identity"), F.col(key).cast("long").alias("key"), "got", "want") for name, key, j in identities(tokens, cw, cd, ck)]
    return reduce(DataFrame.unionByName, off)


def phi(cw: DataFrame, ck: DataFrame, vocab_size: int, cfg: TopicConfig) -> DataFrame:
    """(topic, word_id, phi) over non-zeros; absent pairs have beta / (C_k + V beta)."""
    return cw.join(F.broadcast(ck.withColumnRenamed("n", "nk")), "topic").select("topic", "word_id", ((F.col("n") + cfg.beta) / (F.col("nk") + vocab_size * cfg.beta)).alias("phi"))


def theta(cd: DataFrame, cfg: TopicConfig) -> DataFrame:
    """(doc_id, topic, theta) over non-zeros."""
    length = cd.groupBy("doc_id").agg(F.sum("n").alias("length"))
    return cd.join(length, "doc_id").select("doc_id", "topic", ((F.col("n") + cfg.a) / (F.col("length") + cfg.topics * cfg.a)).alias("theta"))
