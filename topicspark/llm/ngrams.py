"""Hashed character n-grams of whole texts, and their document frequencies over all rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Odd multipliers that spread an n-gram's code points over 32 bits; any odd numbers would do.
SPREAD = np.array([0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D, 0x27D4EB2F], dtype=np.uint32)


class NGrams:
    """counts(text): (features, counts) over 2**bits hashed n-grams of the given orders."""

    def __init__(self, bits: int, orders: tuple[int, ...], fold: bool):
        self.bits, self.orders, self.fold = bits, orders, fold
        self.size = 1 << bits

    def counts(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        if not text:
            return np.empty(0, np.int64), np.empty(0, np.int64)
        flat = " " + " ".join((text.lower() if self.fold else text).split(" ")) + " "
        code = np.frombuffer(flat.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        total = np.zeros(self.size, dtype=np.int64)
        mixed = np.zeros(len(code), dtype=np.uint32)
        for n in range(1, max(self.orders) + 1):
            if len(code) < n:
                break
            mixed = (mixed[: len(code) - n + 1] ^ (code[n - 1 :] + np.uint32(n))) * SPREAD[n - 1]
            if n in self.orders:
                total += np.bincount((mixed ^ (mixed >> np.uint32(15))) * SPREAD[0] >> np.uint32(32 - self.bits), minlength=self.size)
        at = np.flatnonzero(total)
        return at, total[at]

    def weighted(self, text: str, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """TF-IDF of a text, logarithmic in the count and of length 1."""
        at, n = self.counts(text)
        w = (np.log1p(n) * idf[at]).astype(np.float32)
        norm = float(np.sqrt((w * w).sum()))
        return at, w / norm if norm else w


def inverse_document_frequencies(texts: DataFrame, grams: NGrams) -> np.ndarray:
    """ln((1 + N) / (1 + df)) + 1 by feature, counted over every row of the one text column.

    Each task adds up its own counts and hands on one row a feature; what reaches the driver is one
    number a feature.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df = np.zeros(grams.size + 1, dtype=np.int64)
        for b in batches:
            for t in b.column(0):
                df[grams.counts(t.as_py() or "")[0]] += 1
                df[-1] += 1
        at = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(df[at])], ["feature", "df"])

    rows = texts.mapInArrow(run, "feature long, df long").groupBy("feature").agg(F.sum("df").alias("df")).collect()
    df = np.zeros(grams.size + 1)
    for r in rows:
        df[r["feature"]] = r["df"]
    return (np.log((1 + df[-1]) / (1 + df[:-1])) + 1).astype(np.float32)


def bounded_sample(keys: DataFrame, by: str, per_group: int) -> DataFrame:
    """(doc_id, `by`) -> at most per_group rows of each value of `by`, the least by a hash of the id.

    Only ids and labels take part. The values of `by` are few (they are the classes of a model); their
    counts set a bar on the hash under which about three times the wanted rows lie, so a value that most
    rows share sends no more rows to its task than any other.
    """
    from pyspark.sql import Window as W

    h = F.shiftrightunsigned(F.xxhash64("doc_id"), 1)
    counts = keys.groupBy(by).agg(F.count("*").alias("n"))
    near = keys.withColumn("h", h).join(F.broadcast(counts), by).where(F.col("h") < F.least(F.lit(1.0), 3.0 * per_group / F.col("n")) * float(1 << 63))
    rank = F.row_number().over(W.partitionBy(by).orderBy("h", "doc_id"))
    return near.withColumn("rank", rank).where(F.col("rank") <= per_group).select("doc_id", by)
