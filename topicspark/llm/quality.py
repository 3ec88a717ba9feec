"""Quality classification by nearest-neighbour voting in a latent-semantic space.

Texts become TF-IDF character n-grams (case kept: casing and symbols are what marks junk), a truncated
singular value decomposition of the labelled sample gives `rank` latent directions, and a document's
score is the share of label 1 among its `neighbours` nearest labelled vectors, each weighted by its
cosine. All cosines of a block of documents with all labelled vectors are one exact matrix product.

Document frequencies are counted over all texts. The labelled vectors are a bounded sample: at most
`per_label` rows of each label, so what is broadcast is at most 2 x per_label x rank numbers.
Two terms of the TF-IDF matrix are of structure, which n-grams alone can't show: the share of words that repeat
the word before them, and of lines that stood before. They go into the decomposition like any other term.
Defined cases: null and empty texts (and those with no positive cosine) score the labelled share of
label 1; without labels all score 0.5; a null quality teaches nothing; repeated ids are scored each.
"""

from __future__ import annotations

import io
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .ngrams import NGrams, bounded_sample, inverse_document_frequencies


@dataclass(frozen=True)
class QualityConfig:
    bits: int = 14
    orders: tuple[int, ...] = (1, 2, 3)
    per_label: int = 2500
    rank: int = 48
    neighbours: int = 15
    block: int = 256


def structure(text: str) -> tuple[float, float]:
    """Shares of words equal to the one before, and of non-empty lines that stood before."""
    words = text.split()
    again = sum(map(str.__eq__, words[1:], words)) / len(words) if words else 0.0
    lines = [x for x in text.split("\n") if x.strip()]
    return again, 1 - len(set(lines)) / len(lines) if lines else 0.0


def terms(text: str, grams: NGrams, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A row of the matrix: weighted n-grams and the two terms of structure."""
    at, x = grams.weighted(text, idf)
    return np.append(at, [grams.size, grams.size + 1]), np.append(x, structure(text)).astype(np.float32)


def vectors_of(feats: list[tuple[np.ndarray, np.ndarray]], directions: np.ndarray) -> np.ndarray:
    return unit(np.array([x @ directions[at] for at, x in feats], np.float32).reshape(len(feats), directions.shape[1]))


def unit(rows: np.ndarray) -> np.ndarray:
    norm = np.linalg.norm(rows, axis=1, keepdims=True)
    return np.divide(rows, norm, out=np.zeros_like(rows), where=norm > 0)


def latent_directions(rows: list[tuple[np.ndarray, np.ndarray]], features: int, rank: int, rounds: int = 4) -> np.ndarray:
    """features x rank: right singular vectors of the sparse rows, by randomised subspace iteration."""
    at = np.concatenate([r[0] for r in rows]) if rows else np.empty(0, np.int64)
    x = np.concatenate([r[1] for r in rows]) if rows else np.empty(0, np.float32)
    ends = np.cumsum([len(r[0]) for r in rows])
    starts = np.concatenate([[0], ends[:-1]]) if rows else np.empty(0, np.int64)
    rank = min(rank, max(1, len(rows)))
    basis = np.random.default_rng(11).standard_normal((features, rank)).astype(np.float32)
    for _ in range(rounds):
        left = np.zeros((len(rows), rank), np.float32)
        for i, (s, e) in enumerate(zip(starts, ends, strict=True)):
            left[i] = x[s:e] @ basis[at[s:e]]
        left, _ = np.linalg.qr(left) if len(rows) >= rank else (left, None)
        basis = np.zeros((features, rank), np.float32)
        for i, (s, e) in enumerate(zip(starts, ends, strict=True)):
            basis[at[s:e]] += x[s:e, None] * left[i]
    basis, _ = np.linalg.qr(basis)
    return basis.astype(np.float32)


@dataclass
class QualityModel:
    idf: np.ndarray
    directions: np.ndarray
    vectors: np.ndarray
    labels: np.ndarray
    cfg: QualityConfig

    def embed(self, texts: list[str | None]) -> np.ndarray:
        grams = NGrams(self.cfg.bits, self.cfg.orders, False)
        return vectors_of([terms(t or "", grams, self.idf) for t in texts], self.directions)

    def scores(self, texts: list[str | None]) -> np.ndarray:
        prior = float(self.labels.mean()) if len(self.labels) else 0.5
        out = np.full(len(texts), prior)
        k = min(self.cfg.neighbours, len(self.labels))
        for lo in range(0, len(texts) if k else 0, self.cfg.block):
            near = self.embed(texts[lo : lo + self.cfg.block]) @ self.vectors.T
            top = np.argpartition(-near, k - 1, axis=1)[:, :k]
            weight = np.maximum(np.take_along_axis(near, top, axis=1), 0.0).astype(np.float64)
            total = weight.sum(axis=1)
            vote = (weight * self.labels[top]).sum(axis=1)
            some = total > 1e-9
            out[lo : lo + len(near)][some] = vote[some] / total[some]
        return np.clip(out, 0.0, 1.0)


def train(docs: DataFrame, labels: DataFrame, cfg: QualityConfig | None = None) -> QualityModel:
    """docs (doc_id, text) and labels (doc_id, quality), the labels that may be learned -> a model."""
    cfg = cfg or QualityConfig()
    grams = NGrams(cfg.bits, cfg.orders, False)
    idf = inverse_document_frequencies(docs.select("text"), grams)
    known = labels.where("quality in (0, 1)").select("doc_id", F.col("quality").cast("int").alias("quality"))
    picked = bounded_sample(known, "quality", cfg.per_label).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    # the picked ids are at most per_label a label
    sample = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("text", "quality").repartition(1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        feats, quality = [], []
        for b in batches:
            for t, q in zip(b.column(0), b.column(1).to_pylist(), strict=True):
                feats.append(terms(t.as_py() or "", grams, idf)), quality.append(q)
        if not feats:
            return
        directions = latent_directions(feats, grams.size + 2, cfg.rank)
        vectors = vectors_of(feats, directions)
        buffer = io.BytesIO()
        np.savez_compressed(buffer, directions=directions, vectors=vectors, labels=np.array(quality, dtype=np.float64))
        yield pa.RecordBatch.from_arrays([pa.array([buffer.getvalue()], pa.binary())], ["model"])

    fitted = sample.mapInArrow(run, "model binary").first()
    if fitted is None:
        return QualityModel(idf, np.zeros((grams.size + 2, 1), np.float32), np.zeros((0, 1), np.float32), np.zeros(0), cfg)
    m = np.load(io.BytesIO(bytes(fitted["model"])))
    return QualityModel(idf, m["directions"], m["vectors"], m["labels"], cfg)


def score(docs: DataFrame, model: QualityModel, text_col: str = "text") -> DataFrame:
    """docs with score and predicted added (columns of those names are replaced)."""
    kept = [c for c in docs.columns if c not in ("score", "predicted")]
    known = docs.sparkSession.sparkContext.broadcast(model)  # bounded by the configuration

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            s = known.value.scores(b.column(text_col).to_pylist())
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in kept), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], [*kept, "score", "predicted"])

    schema = docs.select(*kept).schema.add("score", "double").add("predicted", "integer")
    return docs.select(*kept).mapInArrow(run, schema)
