"""Word cost model, skew-aware slices, greedy servers, and the partitioners they are compared with."""

from __future__ import annotations

import bisect
import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .state import in_steps
from .tokens import MASK, dense_ids, distinct_pairs


def word_degrees(tokens: DataFrame) -> DataFrame:
    """(word_id, d_w, docs, doc_len): occurrences, documents, and the mean length of the documents that hold the word.

    Lengths join word-document pairs, not tokens.
    """
    pairs = tokens.groupBy("word_id", "doc_id").agg(F.count("*").alias("n"))
    lengths = tokens.groupBy("doc_id").agg(F.count("*").alias("length"))
    return pairs.join(lengths, "doc_id").groupBy("word_id").agg(F.sum("n").alias("d_w"), F.count("*").alias("docs"), (F.sum("length") / F.count("*")).alias("doc_len"))


def named_degrees(tokens: DataFrame) -> DataFrame:
    """word_degrees of tokens (doc_id, word) that have no ids yet: the ids (order of words) are given to the V rows of the result."""
    pairs = tokens.groupBy("word", "doc_id").agg(F.count("*").alias("n"))
    lengths = pairs.groupBy("doc_id").agg(F.sum("n").alias("length"))
    by_word = pairs.join(lengths, "doc_id").groupBy("word").agg(F.sum("n").alias("d_w"), F.count("*").alias("docs"), (F.sum("length") / F.count("*")).alias("doc_len"))
    return dense_ids(by_word, "word", "word_id").select("word_id", "d_w", "docs", "doc_len")


def document_degrees(docs: DataFrame) -> DataFrame:
    """word_degrees from document rows (doc_id, w), a row a document: each step sums occurrences, documents and lengths by word before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in in_steps(batches, "w", 1 << 20):
            of, sizes = pc.list_flatten(b.column(0)).to_numpy(), pc.fill_null(pc.list_value_length(b.column(0)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
            pairs = distinct_pairs(of, sizes)
            words, at = np.unique(pairs & MASK, return_inverse=True)
            place = np.searchsorted(words, np.sort(of))
            length = np.zeros(len(words), np.int64)
            np.add.at(length, at, sizes[pairs >> 32])
            sums = [np.bincount(place, minlength=len(words)).astype(np.int64), np.bincount(at, minlength=len(words)).astype(np.int64), length]
            yield pa.RecordBatch.from_arrays([pa.array(words.astype(np.int32)), *map(pa.array, sums)], ["word_id", "d", "docs", "length"])

    return docs.select("w").mapInArrow(run, "word_id int, d long, docs long, length long").groupBy("word_id").agg(F.sum("d").alias("d_w"), F.sum("docs").alias("docs"), (F.sum("length") / F.sum("docs")).alias("doc_len"))


def pull_cost(d_w: Column, topics: int, parts: int) -> Column:
    """Row entries of a word that all its sharers fetch: row size times sharers."""
    return F.least(F.lit(topics), d_w) * F.least(F.lit(parts), d_w)


def push_cost(d_w: Column, doc_len: Column) -> Column:
    """Row entries if every occurrence sends its document's row instead."""
    return d_w * doc_len


def word_costs(degrees: DataFrame, topics: int, parts: int) -> DataFrame:
    """(word_id, d_w, doc_len) -> with pull, push and cost, the smaller of the two."""
    pull, push = pull_cost(F.col("d_w"), topics, parts).cast("double"), push_cost(F.col("d_w"), F.col("doc_len")).cast("double")
    return degrees.withColumn("pull", pull).withColumn("push", push).withColumn("cost", F.least("pull", "push"))


def prefix_sum(rows: DataFrame, key: str, value: str, name: str, chunk: int = 4096) -> DataFrame:
    """Running sum of value up to and including a row, in the order of an integer key, without one task for all.

    Keys are summed by chunk; only the table of chunk sums is ordered in one task.
    """
    rows = rows.withColumn("_chunk", F.floor(F.col(key) / chunk))
    sums = rows.groupBy("_chunk").agg(F.sum(value).alias("_sum"))
    before = sums.select("_chunk", (F.sum("_sum").over(W.orderBy("_chunk").rowsBetween(W.unboundedPreceding, 0)) - F.col("_sum")).alias("_before"))
    inner = F.sum(value).over(W.partitionBy("_chunk").orderBy(key).rowsBetween(W.unboundedPreceding, 0))
    return rows.join(F.broadcast(before), "_chunk").withColumn(name, F.col("_before") + inner).drop("_chunk", "_before")


def skew_aware_slices(costs: DataFrame, slices: int) -> DataFrame:
    """(word_id, cost) -> with slice: contiguous ranges of about equal cost."""
    run = prefix_sum(costs.withColumn("_c", F.round("cost", 3)), "word_id", "_c", "_run")
    total = costs.agg(F.sum(F.round("cost", 3)).alias("_total"))
    # the total comes once more as a row, so that nothing is collected
    at = F.floor(F.round(F.col("_run") - F.col("_c"), 3) / (F.round(F.col("_total"), 3) / slices))
    return run.crossJoin(F.broadcast(total)).withColumn("slice", F.least(at, F.lit(slices - 1)).cast("int")).drop("_c", "_run", "_total")


def range_slices(vocab: DataFrame, size: int, slices: int) -> DataFrame:
    """Equal word counts a range."""
    return vocab.withColumn("slice", F.floor(F.col("word_id") * F.lit(slices) / F.lit(size)).cast("int"))


def hash_server(key: Column, servers: int) -> Column:
    """Server of a slice or word by a fixed multiplicative hash that SQL has too."""
    return ((key.cast("long") * 40503 % 65536) % servers).cast("int")


def assign_greedy(slices: list[tuple[int, float]], servers: int) -> list[tuple[int, int]]:
    """(slice, cost) in order, each to the server with the least load; ties to the lowest id."""
    heap = [(0.0, s) for s in range(servers)]
    out = []
    for i, cost in slices:
        load, s = heapq.heappop(heap)
        out.append((i, s))
        heapq.heappush(heap, (load + cost, s))
    return out


def greedy_servers(sliced: DataFrame, servers: int, most_slices: int = 100_000) -> DataFrame:
    """(slice, cost, server); slices are configuration, a few thousand, and checked to be."""
    by_slice = sliced.groupBy("slice").agg(F.round(F.sum("cost"), 3).alias("cost")).orderBy("slice").limit(most_slices + 1).collect()
    if len(by_slice) > most_slices:
        raise ValueError("too many slices to place on the driver")
    placed = dict(assign_greedy([(r["slice"], r["cost"]) for r in by_slice], servers))
    return sliced.sparkSession.createDataFrame([(r["slice"], r["cost"], placed[r["slice"]]) for r in by_slice], "slice int, cost double, server int")


def balance(loads: DataFrame, load: str = "load") -> DataFrame:
    """(server, load) -> most, mean and their ratio."""
    return loads.agg(F.max(load).alias("most"), F.avg(load).alias("mean")).withColumn("imbalance", F.col("most") / F.col("mean"))


def routing(sliced: DataFrame) -> DataFrame:
    """(slice, lo, hi): word id bounds, the table that workers look words up in."""
    return sliced.groupBy("slice").agg(F.min("word_id").alias("lo"), F.max("word_id").alias("hi"))


def route_words(words: DataFrame, bounds: DataFrame) -> DataFrame:
    """(word_id) joined with its slice by range against the broadcast routing table."""
    b = F.broadcast(bounds)
    return words.join(b, (words["word_id"] >= b["lo"]) & (words["word_id"] <= b["hi"])).select("word_id", "slice")


def assign_blocks(blocks: list[tuple[int, int, list[int]]], workers: int, bound: int) -> list[tuple[int, int]]:
    """(block, size, workers that hold a copy) -> (block, worker): a co-located worker below the bound, else the least loaded."""
    load = [0] * workers
    out = []
    for block, size, near in blocks:
        fits = [w for w in near if load[w] + size <= bound]
        w = min(fits or range(workers), key=lambda x: (load[x], x))
        load[w] += size
        out.append((block, w))
    return out


def bounds_index(bounds: list[int], word: int) -> int:
    """Slice of a word from the upper bounds of all slices."""
    return bisect.bisect_left(bounds, word)
