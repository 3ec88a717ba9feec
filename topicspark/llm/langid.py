"""Language identification: multinomial logistic regression on TF-IDF character n-grams.

Trained by follow-the-regularised-leader with elastic-net penalties (weights the first penalty keeps at
zero stay out of the model), then a temperature is fitted on rows that training did not see.

Document frequencies are counted over all labelled rows. The classifier is fitted on a bounded sample:
at most `per_language` rows of each language train it and `calibration` more set the temperature.
Defined cases: null text or text without a letter is `und` with score 0; without any labelled row all
is `und`; a null language is never learned; rows that repeat an id are predicted each.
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
class LangConfig:
    bits: int = 15
    orders: tuple[int, ...] = (1, 2, 3)
    per_language: int = 1200
    calibration: int = 400
    epochs: int = 2
    alpha: float = 0.5
    beta: float = 1.0
    l1: float = 0.02
    l2: float = 1e-4


class Ftrl:
    """Proximal follow-the-leader, one weight a feature and class, active features only."""

    def __init__(self, features: int, classes: int, cfg: LangConfig):
        self.z, self.n, self.cfg = np.zeros((features, classes), np.float64), np.zeros((features, classes), np.float64), cfg

    def weights(self, at) -> np.ndarray:
        z, n, c = self.z[at], self.n[at], self.cfg
        return np.where(np.abs(z) > c.l1, (np.sign(z) * c.l1 - z) / ((c.beta + np.sqrt(n)) / c.alpha + c.l2), 0.0)

    def learn(self, at: np.ndarray, x: np.ndarray, label: int) -> None:
        w = self.weights(at)
        p = softmax(x @ w)
        p[label] -= 1.0
        g = x[:, None] * p[None, :]
        sigma = (np.sqrt(self.n[at] + g * g) - np.sqrt(self.n[at])) / self.cfg.alpha
        self.z[at] += g - sigma * w
        self.n[at] += g * g


def softmax(v: np.ndarray) -> np.ndarray:
    e = np.exp(v - v.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


def fit_temperature(logits: np.ndarray, labels: np.ndarray) -> float:
    """The temperature with the least log loss, by golden section on its logarithm."""
    if not len(labels):
        return 1.0
    rows = np.arange(len(labels))
    loss = lambda u: -np.log(softmax(logits / np.exp(u))[rows, labels] + 1e-12).mean()
    lo, hi, g = -4.0, 4.0, (5**0.5 - 1) / 2
    for _ in range(50):
        a, b = hi - g * (hi - lo), lo + g * (hi - lo)
        lo, hi = (lo, b) if loss(a) < loss(b) else (a, hi)
    return float(np.exp((lo + hi) / 2))


@dataclass
class LangModel:
    languages: list[str]
    idf: np.ndarray
    weights: np.ndarray
    temperature: float
    cfg: LangConfig

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        grams, langs, scores = NGrams(self.cfg.bits, self.cfg.orders, True), [], []
        for t in texts:
            if not self.languages or t is None or not any(map(str.isalpha, t)):
                langs.append("und"), scores.append(0.0)
                continue
            at, x = grams.weighted(t, self.idf)
            p = softmax(x @ self.weights[at] / self.temperature)
            k = int(p.argmax())
            langs.append(self.languages[k]), scores.append(float(p[k]))
        return langs, scores


def fit_rows(texts: list[str], langs: list[str], held: list[bool], idf: np.ndarray, cfg: LangConfig) -> tuple[list[str], np.ndarray, float]:
    """Train on the rows that are not `held`, set the temperature on those that are."""
    names = sorted(set(langs))
    grams, index = NGrams(cfg.bits, cfg.orders, True), {x: i for i, x in enumerate(names)}
    rows = [(*grams.weighted(t, idf), index[x], h) for t, x, h in zip(texts, langs, held, strict=True)]
    model, order = Ftrl(grams.size, len(names), cfg), np.random.default_rng(7)
    train = [r for r in rows if not r[3]]
    for _ in range(cfg.epochs):
        for i in order.permutation(len(train)):
            at, x, label, _h = train[i]
            model.learn(at, x, label)
    w = model.weights(slice(None))
    calib = [r for r in rows if r[3]]
    logits = np.array([x @ w[at] for at, x, _l, _h in calib]).reshape(len(calib), len(names))
    return names, w.astype(np.float32), fit_temperature(logits, np.array([r[2] for r in calib], dtype=int))


def train(labelled: DataFrame, cfg: LangConfig | None = None) -> LangModel:
    """labelled (doc_id, text, lang) -> a model; rows without a language or text teach nothing."""
    cfg = cfg or LangConfig()
    labelled = labelled.where("lang is not null and text is not null")
    grams = NGrams(cfg.bits, cfg.orders, True)
    idf = inverse_document_frequencies(labelled.select("text"), grams)
    picked = bounded_sample(labelled.select("doc_id", "lang"), "lang", cfg.per_language + cfg.calibration)
    picked = picked.groupBy("doc_id").agg(F.first("lang").alias("picked"))
    share = cfg.calibration / (cfg.per_language + cfg.calibration)
    held = F.pmod(F.xxhash64("doc_id", F.lit("calibration")), F.lit(1000)) < int(1000 * share)
    # the picked ids are at most per_language + calibration a language
    sample = labelled.join(F.broadcast(picked), "doc_id").select("text", "lang", held.alias("held")).repartition(1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [r for b in batches for r in b.to_pylist()]
        if rows:
            names, w, temperature = fit_rows([r["text"] for r in rows], [r["lang"] for r in rows], [r["held"] for r in rows], idf, cfg)
            buffer = io.BytesIO()
            np.savez_compressed(buffer, w=w)
            yield pa.RecordBatch.from_arrays([pa.array([names]), pa.array([buffer.getvalue()], pa.binary()), pa.array([temperature])], ["names", "w", "temperature"])

    fitted = sample.mapInArrow(run, "names array<string>, w binary, temperature double").first()
    if fitted is None:
        return LangModel([], idf, np.zeros((grams.size, 0), np.float32), 1.0, cfg)
    return LangModel(list(fitted["names"]), idf, np.load(io.BytesIO(bytes(fitted["w"])))["w"], fitted["temperature"], cfg)


def identify(docs: DataFrame, model: LangModel, text_col: str = "text") -> DataFrame:
    """docs with lang_pred and score added (columns of those names are replaced)."""
    kept = [c for c in docs.columns if c not in ("lang_pred", "score")]
    known = docs.sparkSession.sparkContext.broadcast(model)  # features x languages

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            langs, scores = known.value.predict(b.column(text_col).to_pylist())
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in kept), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], [*kept, "lang_pred", "score"])

    schema = docs.select(*kept).schema.add("lang_pred", "string").add("score", "double")
    return docs.select(*kept).mapInArrow(run, schema)
