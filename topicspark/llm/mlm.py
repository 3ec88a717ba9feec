"""Masked pseudo-likelihood scoring with a bidirectional window network in numpy.

A network with one hidden layer sees `reach` words on either side of a word and predicts the word in two steps,
both trained: one of `classes` classes, then one of the `members` of that class. The most frequent words are
members of their own. Other words share the members of the last class by hash, and have their share of the
member's count: ln p(word | both sides) = ln p(class | both sides) + ln p(member | class, both sides) + ln(share).
A document's score is the sum over all its words, each masked in turn (pseudo-likelihood).

What is gathered grows with the corpus: words are hashed once (32 bits) and stored, every occurrence is counted
in a distributed table, and words are folded into four buckets or more for each distinct word, up to
`2**most_bits` buckets (what is broadcast has that bound). Every word of every document is a target in each round.

Training is the same on any cluster: documents are dealt by a hash of their rows into shards of about `shard_words`
words, a shard is learned in the order of its documents from common weights, and after each round the weights are
averaged by the words of each shard, in whole numbers, so that the order of summing changes nothing.

Defined cases: null, empty or blank texts have 0 words, score 0 and no mean; rows that repeat an id are
scored each; with no words at all every score is 0.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise, text_or_empty

HASH_BITS = 32
#: Weights are summed as whole numbers of this fraction, times the words of their shard.
FIXED = 1 << 16


@dataclass(frozen=True)
class MlmConfig:
    least_bits: int = 12
    most_bits: int = 22
    classes: int = 64
    members: int = 64
    reach: int = 2
    hidden: int = 24
    rounds: int = 1
    rate: float = 0.2
    batch: int = 8192
    shard_words: int = 4_000_000
    seed: int = 1234

    @property
    def slots(self) -> int:
        return self.classes * self.members

    @property
    def shapes(self) -> list[tuple[int, ...]]:
        """Word vectors (one more for a place outside the text), hidden layer, classes, members."""
        h = self.hidden
        return [(self.slots + 1, h), (2 * self.reach * h, h), (h,), (h, self.classes), (self.classes,), (self.classes, h, self.members), (self.classes, self.members)]


def hashed_words(text: Column) -> Column:
    """Hashed words of a text as an array of ints."""
    words = F.filter(F.split(F.lower(text), r"\s+"), lambda w: w != "")
    return F.transform(words, lambda w: F.shiftright(F.xxhash64(w), 64 - HASH_BITS).cast("int"))


@dataclass(frozen=True)
class Lexicon:
    """Bucket -> slot (class * members + member), and the natural log of the bucket's share of the slot's count."""

    bits: int
    slot_of: np.ndarray
    share: np.ndarray
    slot_counts: np.ndarray

    def buckets(self, hashes: np.ndarray) -> np.ndarray:
        return hashes.view(np.uint32) >> np.uint32(HASH_BITS - self.bits)


def lexicon(counts: np.ndarray, cfg: MlmConfig) -> Lexicon:
    """counts by bucket: the most frequent get slots of their own, the others share the last class."""
    own = cfg.slots - cfg.members
    order = np.argsort(-counts, kind="stable")[:own]
    slot_of = (own + np.arange(len(counts)) % cfg.members).astype(np.int16)
    slot_of[order] = np.arange(len(order))
    total = np.bincount(slot_of, weights=counts, minlength=cfg.slots)
    share = np.log(np.maximum(counts, 1) / np.maximum(total[slot_of], 1)).astype(np.float32)
    return Lexicon(int(len(counts)).bit_length() - 1, slot_of, share, total)


def count_words(words: DataFrame, cfg: MlmConfig) -> np.ndarray:
    """Occurrences by bucket of all documents; the table by word stays distributed."""
    by_word = materialise(words.select(F.explode("w").alias("h")).groupBy("h").agg(F.count("*").alias("n")), "word-counts")
    distinct = by_word.count()
    bits = min(cfg.most_bits, max(cfg.least_bits, (4 * distinct).bit_length()))
    rows = by_word.groupBy(F.shiftrightunsigned("h", HASH_BITS - bits).alias("b")).agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(1 << bits, dtype=np.int64)
    out[rows.column("b").to_numpy()] = rows.column("n").to_numpy()
    return out


#: Up to here exp of a 32-bit number, and a sum of them, neither overflows nor vanishes.
PLAIN = 60.0


def _bounded(z: np.ndarray) -> np.ndarray:
    """In place: rows are shifted by their maximum, if any of them needs it. Shifts cancel in a softmax."""
    if z.size and max(z.max(), -z.min()) > PLAIN:
        z -= z.max(axis=1, keepdims=True)
    return z


def _softmax(z: np.ndarray, scale: np.float32) -> np.ndarray:
    """In place: `scale` times the softmax of each row."""
    np.exp(_bounded(z), out=z)
    z *= (scale / (z @ np.ones(z.shape[1], z.dtype)))[:, None]
    return z


def _log_at(z: np.ndarray, target: np.ndarray) -> np.ndarray:
    """ln of the softmax at each row's target; z is used up."""
    own = _bounded(z)[np.arange(len(z)), target]
    return own - np.log(np.exp(z, out=z) @ np.ones(z.shape[1], z.dtype))


class Network:
    """Window network; slot `slots` stands for a place outside the text."""

    def __init__(self, cfg: MlmConfig, flat: np.ndarray):
        self.cfg = cfg
        ends = np.cumsum([int(np.prod(s)) for s in cfg.shapes])
        self.parts = [x.reshape(s).astype(np.float32) for x, s in zip(np.split(flat, ends[:-1]), cfg.shapes, strict=True)]
        self.seen = [np.full(s, 0.01, np.float32) for s in cfg.shapes]

    @classmethod
    def start(cls, cfg: MlmConfig, slot_counts: np.ndarray) -> Network:
        """Small random word vectors; the output begins at the frequencies of classes and members."""
        rng = np.random.default_rng(cfg.seed)
        by_class = slot_counts.reshape(cfg.classes, cfg.members) + 1.0
        vectors, hidden, bias, v, _c, u, _d = (np.zeros(s) for s in cfg.shapes)
        vectors[:], hidden[:] = rng.standard_normal(vectors.shape) * 0.1, rng.standard_normal(hidden.shape) / np.sqrt(len(hidden))
        c, d = np.log(by_class.sum(axis=1) / by_class.sum()), np.log(by_class / by_class.sum(axis=1, keepdims=True))
        return cls(cfg, np.concatenate([x.ravel() for x in (vectors, hidden, bias, v, c, u, d)]))

    @property
    def flat(self) -> np.ndarray:
        return np.concatenate([p.ravel() for p in self.parts])

    def contexts(self, slots: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """words x 2 reach: the slots on either side of each word, for texts laid end to end."""
        r, n = self.cfg.reach, len(slots)
        first = np.repeat(starts, sizes)
        last = first + np.repeat(sizes, sizes)
        at = np.arange(n)
        out = np.full((n, 2 * r), self.cfg.slots, dtype=np.int16)
        for j, step in enumerate([*range(-r, 0), *range(1, r + 1)]):
            inside = (at + step >= first) & (at + step < last)
            out[inside, j] = slots[at[inside] + step]
        return out

    def _by_class(self, classes: np.ndarray) -> Iterator[tuple[int, slice]]:
        """The stretch of each class; classes are sorted."""
        edges = np.searchsorted(classes, np.arange(self.cfg.classes + 1))
        for k in np.flatnonzero(np.diff(edges)).tolist():
            yield k, slice(int(edges[k]), int(edges[k + 1]))

    def _hidden(self, context: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The words around, side by side, and the hidden layer."""
        vectors, hidden, bias = self.parts[:3]
        x = vectors.take(context, axis=0).reshape(len(context), -1)
        h = x @ hidden
        h += bias
        return x, np.tanh(h, out=h)

    def _members(self, h: np.ndarray, classes: np.ndarray) -> np.ndarray:
        """Output of the members of each row's class; classes are sorted."""
        u, d = self.parts[5:]
        q = np.empty((len(h), self.cfg.members), h.dtype)
        for k, rows in self._by_class(classes):
            np.matmul(h[rows], u[k], out=q[rows])
            q[rows] += d[k]
        return q

    def log_probabilities(self, context: np.ndarray, target: np.ndarray) -> np.ndarray:
        """ln p(class) + ln p(member | class) of each target slot."""
        v, c = self.parts[3:5]
        out = np.empty(len(target), np.float32)
        for lo in range(0, len(target), self.cfg.batch):
            own = lo + np.argsort(target[lo : lo + self.cfg.batch], kind="stable")
            classes, members = np.divmod(target[own], self.cfg.members)
            _x, h = self._hidden(context[own])
            z = h @ v
            z += c
            out[own] = _log_at(z, classes) + _log_at(self._members(h, classes), members)
        return out

    def _step(self, part: int, grad: np.ndarray) -> None:
        """Adaptive gradient step; where the gradient is 0 nothing changes."""
        self.seen[part] += grad * grad
        grad *= np.float32(self.cfg.rate)
        grad /= np.sqrt(self.seen[part])
        self.parts[part] -= grad

    def _vector_grad(self, context: np.ndarray, dh: np.ndarray) -> np.ndarray:
        """Gradient of the word vectors: rows are summed by the word at a place before they go through the hidden layer."""
        out = np.zeros_like(self.parts[0])
        for j, own in enumerate(np.split(self.parts[1], 2 * self.cfg.reach)):
            order = np.argsort(context[:, j], kind="stable")
            slots = context[order, j]
            first = np.flatnonzero(np.concatenate([[True], slots[1:] != slots[:-1]]))
            out[slots[first]] += np.add.reduceat(dh.take(order, axis=0), first, axis=0) @ own.T
        return out

    def learn(self, context: np.ndarray, target: np.ndarray) -> None:
        v, c, u = self.parts[3:6]
        at, share = np.arange(len(target)), np.float32(1.0 / len(target))
        order = np.argsort(target, kind="stable")  # so that a class is one stretch
        context, target = context[order], target[order]
        classes, members = np.divmod(target, self.cfg.members)
        x, h = self._hidden(context)
        p = h @ v
        p += c
        _softmax(p, share)[at, classes] -= share
        q = _softmax(self._members(h, classes), share)
        q[at, members] -= share
        dh, du, dd = p @ v.T, np.zeros_like(u), np.zeros_like(self.parts[6])
        for k, rows in self._by_class(classes):
            dh[rows] += q[rows] @ u[k].T
            np.matmul(h[rows].T, q[rows], out=du[k])
            q[rows].sum(axis=0, out=dd[k])
        dh *= 1.0 - h * h
        grads = [self._vector_grad(context, dh), x.T @ dh, dh.sum(axis=0), h.T @ p, p.sum(axis=0), du, dd]
        for part, grad in enumerate(grads):
            self._step(part, grad)


def _laid_out(column) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Values of a column of lists end to end, starts and sizes of the lists."""
    sizes = pc.list_value_length(column).to_numpy(zero_copy_only=False).astype(np.int64)
    return pc.list_flatten(column).to_numpy(zero_copy_only=False), np.cumsum(sizes) - sizes, sizes


def train_round(words: DataFrame, shards: int, known, cfg: MlmConfig) -> np.ndarray | None:
    """One pass in which every word is a target; the average of the shards' weights by their words."""

    def run(docs: pa.Table) -> pa.Table:
        names = ["i", "x"]
        docs = docs.take(pc.sort_indices(docs, sort_keys=[("doc_id", "ascending"), ("row", "ascending")]))
        hashes, starts, sizes = _laid_out(docs.column("w").combine_chunks())
        if not len(hashes):
            return pa.table([pa.array([], pa.int32()), pa.array([], pa.int64())], names=names)
        lex, flat = known.value
        slots = lex.slot_of[lex.buckets(hashes)]
        net = Network(cfg, flat)
        context = net.contexts(slots, starts, sizes)
        for lo in range(0, len(slots), cfg.batch):
            net.learn(context[lo : lo + cfg.batch], slots[lo : lo + cfg.batch])
        total = np.append(np.rint(net.flat.astype(np.float64) * (FIXED * len(slots))), FIXED * len(slots)).astype(np.int64)
        return pa.table([pa.array(np.arange(len(total), dtype=np.int32)), pa.array(total)], names=names)

    shard = F.pmod(F.xxhash64("doc_id", "row"), F.lit(shards))
    rows = words.withColumn("shard", shard).groupBy("shard").applyInArrow(run, "i int, x long").groupBy("i").agg(F.sum("x").alias("x")).toArrow()
    if not rows.num_rows:
        return None
    total = np.zeros(rows.num_rows)
    total[rows.column("i").to_numpy()] = rows.column("x").to_numpy()
    return (total[:-1] / total[-1]).astype(np.float32)


def train(words: DataFrame, cfg: MlmConfig) -> tuple[Lexicon, np.ndarray]:
    """Stored (doc_id, row, w) -> the words' slots and the weights."""
    lex = lexicon(count_words(words, cfg), cfg)
    flat = Network.start(cfg, lex.slot_counts).flat
    shards = max(1, -(-int(lex.slot_counts.sum()) // cfg.shard_words))
    for _ in range(cfg.rounds):
        got = train_round(words, shards, words.sparkSession.sparkContext.broadcast((lex, flat)), cfg)
        flat = flat if got is None else got
    return lex, flat


def pseudo_likelihood(docs: DataFrame, cfg: MlmConfig | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs -> doc_id, n_words, log_likelihood, mean_log_likelihood."""
    cfg = cfg or MlmConfig()
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), hashed_words(text_or_empty(text_col)).alias("w"))
    words = materialise(rows.select("doc_id", F.xxhash64("w").alias("row"), "w"), "hashed-words")
    known = docs.sparkSession.sparkContext.broadcast(train(words, cfg))  # 2**most_bits buckets at most, and the weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lex, flat = known.value
        net = Network(cfg, flat)
        for b in batches:
            hashes, starts, n = _laid_out(b.column(1))
            buckets = lex.buckets(hashes)
            slots = lex.slot_of[buckets]
            each = net.log_probabilities(net.contexts(slots, starts, n), slots).astype(np.float64) + lex.share[buckets]
            total = np.zeros(len(n))
            if len(each):
                total[n > 0] = np.add.reduceat(each, starts[n > 0])
            mean = np.divide(total, n, out=np.zeros(len(n)), where=n > 0)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n), pa.array(total), pa.array(mean, mask=n == 0)], ["doc_id", "n_words", "log_likelihood", "mean_log_likelihood"])

    return words.select("doc_id", "w").mapInArrow(run, "doc_id long, n_words long, log_likelihood double, mean_log_likelihood double")
