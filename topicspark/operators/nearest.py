"""Exact nearest rows of a stated set of queries, against all rows, in blocks of queries.

A block of queries goes to every task with the code; a task keeps the best k of its own rows for each query, so what is
shuffled is k rows a query and task, never a score for each pair.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def _matrix(column: pa.Array, width: int) -> np.ndarray:
    return pc.list_flatten(column).to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, width)


def _best(ids: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    """Places of the k greatest scores, ties to the lesser id."""
    if len(ids) > k:
        bar = np.partition(scores, len(ids) - k)[len(ids) - k]
        at = np.flatnonzero(scores >= bar)
    else:
        at = np.arange(len(ids))
    return at[np.lexsort((ids[at], -scores[at]))[:k]]


def nearest(rows: DataFrame, is_query, k: int, digits: int = 9, block: int = 2048) -> DataFrame:
    """(id, v) -> (q, r, id, score): the k other rows with the greatest inner product (rounded to `digits`) for each query."""
    queries = rows.where(is_query).select("id", "v")
    total = queries.count()
    parts = max(1, -(-total // block))
    part = F.pmod(F.xxhash64("id"), F.lit(parts))

    def against(known: list) -> object:
        q_ids = np.array([r["id"] for r in known], dtype=np.int64)
        q = np.array([r["v"] for r in known], dtype=np.float64)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = [(np.empty(0, np.int64), np.empty(0)) for _ in q_ids]
            for b in batches:
                ids = b.column(0).to_numpy().astype(np.int64)
                if not len(ids) or not len(q_ids):
                    continue
                scores = np.round(_matrix(b.column(1), q.shape[1]) @ q.T, digits)
                for j, name in enumerate(q_ids):
                    other = ids != name
                    own, mine = np.concatenate([held[j][0], ids[other]]), np.concatenate([held[j][1], scores[other, j]])
                    at = _best(own, mine, k)
                    held[j] = own[at], mine[at]
            n = [len(h[0]) for h in held]
            if sum(n):
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(q_ids, n)), pa.array(np.concatenate([h[0] for h in held])), pa.array(np.concatenate([h[1] for h in held]))], ["q", "id", "score"])

        return run

    out = None
    for i in range(parts):
        known = queries.where(part == i).collect()  # about `block` rows
        found = rows.select("id", "v").mapInArrow(against(known), "q long, id long, score double")
        out = found if out is None else out.unionByName(found)
    rank = F.row_number().over(W.partitionBy("q").orderBy(F.desc("score"), "id"))
    return out.withColumn("r", rank).where(F.col("r") <= k).select("q", "r", "id", "score")
