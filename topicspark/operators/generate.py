"""The generative process, for corpora whose topics are known."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def planted_topics(vocab: int, topics: int, seed: int, zipf: float = 1.1) -> np.ndarray:
    """topics x vocab: word distributions with Zipf-like weights, each over its own order of the words."""
    rng = np.random.default_rng(seed)
    base = 1.0 / np.arange(1, vocab + 1) ** zipf
    rows = np.stack([base[rng.permutation(vocab)] for _ in range(topics)])
    return rows / rows.sum(axis=1, keepdims=True)


def generate_corpus(spark: SparkSession, docs: int, vocab: int, topics: int, seed: int = 42, alpha: float = 0.1, mean_length: float = 4.0, spread: float = 0.8) -> DataFrame:
    """(doc_id, w, z): lengths are log-normal, topics of a document Dirichlet; each document draws from its own counter."""
    unknown = F.lit(None).cast("long").alias("length")
    return generate_like(spark.range(docs).select(F.col("id").alias("doc_id"), unknown), vocab, topics, seed, alpha, mean_length, spread)


def generate_like(lengths: DataFrame, vocab: int, topics: int, seed: int = 42, alpha: float = 0.1, mean_length: float = 4.0, spread: float = 0.8) -> DataFrame:
    """generate_corpus with the ids and lengths of other documents (doc_id, length); a null length is drawn."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        below = np.cumsum(planted_topics(vocab, topics, seed), axis=1)
        below /= below[:, -1:]
        for b in batches:
            out = []
            for d, length in zip(b["doc_id"].tolist(), b["length"].tolist(), strict=True):
                rng = np.random.default_rng([seed, abs(int(d)), int(d < 0)] if d < 0 else [seed, int(d)])
                n = max(1, int(rng.lognormal(mean_length, spread))) if pd.isna(length) else int(length)
                z = rng.choice(topics, n, p=rng.dirichlet(np.full(topics, alpha)))
                u, w = rng.random(n), np.empty(n, dtype=np.int32)
                for k in range(topics):
                    w[z == k] = below[k].searchsorted(u[z == k], side="right")
                out.append((int(d), w, z.astype(np.int32)))
            yield pd.DataFrame(out, columns=["doc_id", "w", "z"])

    return lengths.where("doc_id is not null").select("doc_id", F.col("length").cast("long").alias("length")).mapInPandas(run, "doc_id long, w array<int>, z array<int>")


def match_topics(found: np.ndarray, planted: np.ndarray) -> float:
    """Mean total variation between planted topics and the found ones matched to them, closest first."""
    tv = 0.5 * np.abs(found[:, None, :] - planted[None, :, :]).sum(axis=2)
    left, right, total = set(range(len(found))), set(range(len(planted))), 0.0
    while right:
        i, j = min(((i, j) for i in left for j in right), key=lambda p: tv[p])
        total += tv[i, j]
        left.remove(i), right.remove(j)
    return total / len(planted)
