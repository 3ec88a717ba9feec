"""Whole-block samplers in numpy: counts frozen for the pass, all tokens at once.

With frozen counts the tokens of a pass don't depend on each other, so a block is a handful of array
operations instead of a loop over tokens. Count rows stay sparse: a lookup is a search in the sorted
keys word * topics + topic, a draw from a word's row is a search in one running sum over all rows. The
sparsity-aware pass opens the rows of one small group of tokens at a time, so its table stays in cache.
Draws are counter-based here too (a 64-bit mix of seed, epoch, document, place and draw). With `Draws("md5")` they
are those of the column forms, and topics outside a row's non-zeros are searched in the full running sum as
there, so that a pass must equal the column form token by token; that is slow and for checks.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from typing import TYPE_CHECKING

import numpy as np

from ..config import TopicConfig
from ..functions.md5 import uniforms

if TYPE_CHECKING:
    from .state import HeldRows


def mixed_uniform(seed: int, epoch: int, doc: np.ndarray, pos: np.ndarray, draw: int) -> np.ndarray:
    x = doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) ^ pos.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)
    x = x + np.uint64((seed * 0x165667B19E3779F9 + epoch * 0x27D4EB2F165667C5 + draw * 0x85EBCA77C2B2AE63) & ((1 << 64) - 1))
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return ((x ^ (x >> np.uint64(31))) >> np.uint64(11)).astype(np.float64) / float(1 << 53)


class Draws:
    """uniform(epoch, doc, pos, draw) of whole arrays; `exact` is set for the draws of the column forms."""

    def __init__(self, seed: int, kind: str = "mix"):
        self.seed, self.exact = seed, kind == "md5"

    def __call__(self, epoch: int, doc: np.ndarray, pos: np.ndarray, draw: int) -> np.ndarray:
        return (uniforms if self.exact else mixed_uniform)(self.seed, epoch, doc, pos, draw)


def _first_at_least(weights: np.ndarray, x: np.ndarray) -> np.ndarray:
    """First place of each row at which the running sum reaches x, as the column forms search."""
    return np.minimum((np.cumsum(weights, axis=1) < (x * (1 - 1e-15))[:, None]).sum(axis=1), weights.shape[1] - 1)


def ranges(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """start, start + 1 ... of every range, one range after the other."""
    return np.arange(int(sizes.sum())) + np.repeat(starts - (np.cumsum(sizes) - sizes), sizes)


def _joined(parts: list) -> np.ndarray:
    return np.concatenate([np.asarray(x, dtype=np.int64) for x in parts]) if len(parts) else np.empty(0, np.int64)


@dataclass
class Rows:
    """Sparse count rows of a block's words, words renumbered 0, 1, 2 ..."""

    words: np.ndarray
    keys: np.ndarray
    counts: np.ndarray
    starts: np.ndarray
    topics: int

    @classmethod
    def of(cls, words: np.ndarray, topics_of: list, counts_of: list, topics: int) -> Rows:
        return cls.laid_out(words, np.array([len(x) for x in topics_of], dtype=np.int64), _joined(topics_of), _joined(counts_of), topics)

    @classmethod
    def laid_out(cls, words: np.ndarray, sizes: np.ndarray, flat_topics: np.ndarray, flat_counts: np.ndarray, topics: int) -> Rows:
        """From rows that lie end to end in any order of words."""
        order = np.argsort(words, kind="stable")
        n = sizes[order]
        at = ranges((np.cumsum(sizes) - sizes)[order], n)
        return cls(words[order], np.repeat(np.arange(len(n)), n) * topics + flat_topics[at], flat_counts[at].astype(np.int64), np.concatenate([[0], np.cumsum(n)]), topics)

    def local(self, words: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.words, words)

    def count(self, word: np.ndarray, topic: np.ndarray) -> np.ndarray:
        key = word * self.topics + topic
        at = np.minimum(np.searchsorted(self.keys, key), max(0, len(self.keys) - 1))
        return np.where(self.keys[at] == key, self.counts[at], 0) if len(self.keys) else np.zeros(key.shape, np.int64)

    def opened(self, words: np.ndarray) -> np.ndarray:
        """The full rows of a few words, words x topics."""
        n = self.starts[words + 1] - self.starts[words]
        at = ranges(self.starts[words], n)
        out = np.zeros((len(words), self.topics))
        out.ravel()[np.repeat(np.arange(len(words)) * self.topics - words * self.topics, n) + self.keys[at]] = self.counts[at]
        return out


class WordDraw:
    """Draws from (C_wk + beta) / (C_k + tail) for any word: its non-zeros, or the part that all words share."""

    def __init__(self, rows: Rows, ck: np.ndarray, beta: float, tail: float):
        self.rows = rows
        share = 1.0 / (ck + tail)
        self.topic = rows.keys % rows.topics
        self.run = np.concatenate([[0.0], np.cumsum(rows.counts * share[self.topic])])
        self.sparse = self.run[rows.starts[1:]] - self.run[rows.starts[:-1]]
        self.common = np.cumsum(beta * share)
        self.total = self.sparse + self.common[-1]

    def draw(self, word: np.ndarray, u: np.ndarray) -> np.ndarray:
        x = u * self.total[word]
        in_row = x < self.sparse[word]
        lo = self.rows.starts[word]
        at = np.searchsorted(self.run, self.run[lo] + x, side="right") - 1
        at = np.clip(at, lo, np.maximum(self.rows.starts[word + 1] - 1, lo))
        row_topic = self.topic[np.minimum(at, max(0, len(self.topic) - 1))] if len(self.topic) else np.zeros(len(word), np.int64)
        common = np.minimum(np.searchsorted(self.common, x - self.sparse[word], side="right"), len(self.common) - 1)
        return np.where(in_row, row_topic, common)

    def draw_exact(self, word: np.ndarray, u: np.ndarray, beta: float, ck: np.ndarray, tail: float) -> np.ndarray:
        """The same law by the full running sum of each word's weights."""
        if not len(word):
            return np.empty(0, np.int64)
        words, at = np.unique(word, return_inverse=True)
        weights = ((self.rows.opened(words) + beta) / (ck + tail))[at]
        return _first_at_least(weights, u * np.cumsum(weights, axis=1)[:, -1])


@dataclass
class Tokens:
    """A block's documents laid end to end."""

    doc: np.ndarray
    pos: np.ndarray
    word: np.ndarray
    topic: np.ndarray
    starts: np.ndarray
    index: np.ndarray

    @classmethod
    def of(cls, docs: np.ndarray, words: list, topics: list) -> Tokens:
        return cls.laid_out(np.asarray(docs, dtype=np.int64), np.array([len(w) for w in words], dtype=np.int64), _joined(words), _joined(topics))

    @classmethod
    def laid_out(cls, docs: np.ndarray, sizes: np.ndarray, words: np.ndarray, topics: np.ndarray) -> Tokens:
        starts = np.concatenate([[0], np.cumsum(sizes)])
        index = np.repeat(np.arange(len(sizes)), sizes)
        return cls(docs[index], np.arange(starts[-1]) - starts[index], words.astype(np.int64), topics.astype(np.int64), starts, index)

    def only(self, picked: np.ndarray) -> Tokens:
        """Some of the tokens; documents keep their numbers and the places of their tokens."""
        n = np.bincount(self.index[picked], minlength=len(self.starts) - 1)
        return Tokens(self.doc[picked], self.pos[picked], self.word[picked], self.topic[picked], np.concatenate([[0], np.cumsum(n)]), self.index[picked])

    def doc_counts(self, topics: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Sorted (document, topic) keys, their counts, and where each document's start."""
        keys, n = np.unique(self.index * topics + self.topic, return_counts=True)
        return keys, n, np.searchsorted(keys, np.arange(len(self.starts)) * topics)


def _lookup(keys: np.ndarray, counts: np.ndarray, key: np.ndarray) -> np.ndarray:
    at = np.minimum(np.searchsorted(keys, key), max(0, len(keys) - 1))
    return np.where(keys[at] == key, counts[at], 0)


def sa_pass(t: Tokens, rows: Rows, ck: np.ndarray, vocab: int, cfg: TopicConfig, epoch: int, cells: int = 1 << 18, draws: Draws | None = None, doc_rows: tuple | None = None) -> np.ndarray:
    """Sparsity-aware: walk the document's topics, else draw from the prior part; own token taken out of all counts.

    doc_rows: count rows of the documents (as of doc_counts) if `t` holds only some of their tokens.

    Tokens are taken by the number of topics of their document, in groups of at most `cells` weights, so
    that documents of about one width share a rectangle with little padding.
    """
    k, vb = cfg.topics, vocab * cfg.beta
    draw = WordDraw(rows, ck, cfg.beta, vb)
    keys, counts, at_doc = doc_rows or t.doc_counts(k)
    word, own = rows.local(t.word), t.topic
    draws = draws or Draws(cfg.seed)
    u = lambda at, j: draws(epoch, t.doc[at], t.pos[at], j)
    whole = rows.count(word, own)
    old, new = (whole + cfg.beta) / (ck[own] + vb), (whole - 1 + cfg.beta) / (ck[own] - 1 + vb)
    prior = cfg.a * (draw.total[word] - old + new)
    entry_own = np.searchsorted(keys, t.index * k + own)
    left_own = new * (counts[entry_own] - 1) if len(keys) else np.zeros(0)
    width = np.diff(at_doc)
    order = np.argsort(width[t.index], kind="stable")
    wide = width[t.index][order]
    pick, lo = np.full(len(t.word), -1, dtype=np.int64), 0
    while lo < len(order):
        hi = min(len(order), lo + max(1, cells // int(wide[lo])))
        hi = lo + max(1, min(hi - lo, cells // int(wide[hi - 1])))
        s, across = order[lo:hi], np.arange(int(wide[hi - 1]))
        docs, at_row = np.unique(t.index[s], return_inverse=True)
        inside = across < width[docs][:, None]
        entry = np.where(inside, at_doc[docs][:, None] + across, 0)
        topic, count = keys[entry] % k, np.where(inside, counts[entry], 0).astype(np.float64)
        words, at_word = np.unique(word[s], return_inverse=True)
        if len(words) * k <= 64 * cells:
            phi = (rows.opened(words) + cfg.beta) / (ck + vb)
            weight = np.take(phi, (at_word * k)[:, None] + np.take(topic, at_row, axis=0))
        else:
            weight = (rows.count(word[s][:, None], topic[at_row]) + cfg.beta) / (ck + vb)[topic[at_row]]
        weight *= np.take(count, at_row, axis=0)
        weight[np.arange(len(s)), entry_own[s] - at_doc[t.index[s]]] = left_own[s]
        run = np.cumsum(weight, axis=1)
        x = u(s, 1) * (run[:, -1] + prior[s])
        hit = np.minimum((run <= x[:, None]).sum(axis=1), len(across) - 1)
        pick[s] = np.where(x < run[:, -1], topic[at_row, hit], -1)
        if draws.exact and (out := pick[s] < 0).any():  # the prior part by its full running sum, own token taken out
            at = s[out]
            full = (rows.opened(word[at]) + cfg.beta) / (ck + vb)
            full[np.arange(len(at)), own[at]] = new[at]
            pick[at] = _first_at_least(cfg.a * full, x[out] - run[out, -1])
        lo = hi
    left = np.flatnonzero(pick < 0)
    for j in range(16):  # the shared running sums hold the own token: thin its topic by what taking it out leaves
        if not len(left):
            break
        c = draw.draw(word[left], u(left, 2 + 2 * j))
        keep = (c != own[left]) | (u(left, 3 + 2 * j) * old[left] < new[left])
        pick[left[keep]] = c[keep]
        left = left[~keep]
    pick[left] = own[left]
    return pick


def dense_pass(t: Tokens, rows: HeldRows, vocab: int, cfg: TopicConfig, epoch: int, cells: int = 1 << 20) -> np.ndarray:
    """Full scan under the draws of the column form: all weights of every token, its own occurrence taken out."""
    draws, k, out = Draws(cfg.seed, "md5"), cfg.topics, np.empty(len(t.word), np.int64)
    keys, counts, _ = t.doc_counts(k)
    cd = np.zeros((len(t.starts) - 1) * k, np.int64)
    cd[keys] = counts
    cd, step = cd.reshape(-1, k), max(1, cells // k)
    for lo in range(0, len(out), step):
        at = slice(lo, lo + step)
        words, of = np.unique(t.word[at], return_inverse=True)
        own = np.zeros((len(of), k), np.int64)
        own[np.arange(len(of)), t.topic[at]] = 1
        weights = (rows.opened(words)[of] - own + cfg.beta) / (rows.totals - own + vocab * cfg.beta) * (cd[t.index[at]] - own + cfg.a)
        out[at] = _first_at_least(weights, draws(epoch, t.doc[at], t.pos[at], 0) * np.cumsum(weights, axis=1)[:, -1])
    return out


def sa_sums(t: Tokens, rows: HeldRows, vocab: int, cfg: TopicConfig, only: np.ndarray | None = None, step: int = 1 << 15) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(tokens, sums over the document's topics, sums over the prior part) of some tokens at a time: running sums of all topics, topics x tokens.

    The weights of the column form, own token taken out. only: the tokens that are meant.
    """
    k, vb = cfg.topics, vocab * cfg.beta
    cd = np.bincount(t.topic * (len(t.starts) - 1) + t.index, minlength=k * (len(t.starts) - 1)).reshape(k, -1).astype(np.float64)
    meant = np.arange(len(t.word)) if only is None else only
    seen = np.zeros(len(rows.starts) - 1, bool)
    seen[t.word[meant]] = True
    words = np.flatnonzero(seen)
    place = np.empty(len(seen), np.int32)
    place[words] = np.arange(len(words))
    cw = rows.opened(words)
    phi_of = np.ascontiguousarray(((cw + cfg.beta) / (rows.totals + vb)).T)
    for lo in range(0, len(meant), step):
        at = meant[lo : lo + step]
        of, index, own, every = place[t.word[at]], t.index[at], t.topic[at], np.arange(len(at))
        phi = np.take(phi_of, of, axis=1)
        phi[own, every] = (cw[of, own] - 1 + cfg.beta) / (rows.totals[own] - 1 + vb)
        doc = np.take(cd, index, axis=1)
        doc[own, every] -= 1
        doc *= phi
        phi *= cfg.a
        for i in range(1, k):
            doc[i] += doc[i - 1]
            phi[i] += phi[i - 1]
        yield at, doc, phi


def sa_search(t: Tokens, at: np.ndarray, doc: np.ndarray, prior: np.ndarray, cfg: TopicConfig, epoch: int) -> np.ndarray:
    """The draw of the column form from the sums of sa_sums: along the document's topics, else along the prior part; -1 if no sum reaches it."""
    x = Draws(cfg.seed, "md5")(epoch, t.doc[at], t.pos[at], 1) * (doc[-1] + prior[-1]) * (1 - 1e-15)
    in_doc = x < doc[-1]
    target, pick = np.where(in_doc, np.maximum(x, 5e-324), x - doc[-1]), np.zeros(len(at), np.int32)
    for d, p in zip(doc, prior, strict=True):
        pick += np.where(in_doc, d, p) < target
    pick[pick == len(doc)] = -1
    return pick


def doc_candidates(t: Tokens, cfg: TopicConfig, epoch: int, count: int, draws: Draws | None = None) -> np.ndarray:
    """tokens x count topics from C_dk + alpha in constant time each."""
    n = (t.starts[1:] - t.starts[:-1])[t.index]
    made, draws = [], draws or Draws(cfg.seed)
    for i in range(count):
        u, v = (draws(epoch, t.doc, t.pos, 400 + 2 * i + j) for j in (0, 1))
        jump = u * (n + cfg.topics * cfg.a) < n
        made.append(np.where(jump, t.topic[t.starts[t.index] + np.minimum((v * n).astype(np.int64), n - 1)], (v * cfg.topics).astype(np.int64)))
    return np.stack(made, axis=1) if made else np.empty((len(t.word), 0), np.int64)


def word_pass(t: Tokens, cand: np.ndarray, rows: Rows, ck: np.ndarray, vocab: int, cfg: TopicConfig, epoch: int, generate: int, draws: Draws | None = None) -> tuple[np.ndarray, np.ndarray, int]:
    """(topics, word candidates, accepted). Tokens are visited by word, so that lookups run along the rows."""
    order, draws = np.argsort(t.word, kind="stable"), draws or Draws(cfg.seed)
    doc, pos, cand = t.doc[order], t.pos[order], cand[order]
    word, cur, accepted = rows.local(t.word[order]), t.topic[order], 0
    vb = vocab * cfg.beta
    phi = lambda k: (rows.count(word, k) + cfg.beta) / (ck[k] + vb)
    now = phi(cur)
    for i in range(cand.shape[1]):
        new = phi(cand[:, i])
        ok = draws(epoch, doc, pos, 100 + i) * now <= new
        cur, now = np.where(ok, cand[:, i], cur), np.where(ok, new, now)
        accepted += int(ok.sum())
    draw = WordDraw(rows, ck, cfg.beta, vb if cfg.smoothing == "v_beta" else cfg.beta)
    if draws.exact:
        made = [draw.draw_exact(word, draws(epoch, doc, pos, 200 + i), cfg.beta, ck, vb if cfg.smoothing == "v_beta" else cfg.beta) for i in range(generate)]
    else:
        made = [draw.draw(word, draws(epoch, doc, pos, 200 + i)) for i in range(generate)]
    topics, candidates = np.empty_like(cur), np.empty((len(word), generate), dtype=np.int64)
    topics[order] = cur
    for i, m in enumerate(made):
        candidates[order, i] = m
    return topics, candidates, accepted


def doc_pass(t: Tokens, cand: np.ndarray, ck: np.ndarray, vocab: int, cfg: TopicConfig, epoch: int, draws: Draws | None = None) -> tuple[np.ndarray, int]:
    """(topics, accepted)."""
    draws = draws or Draws(cfg.seed)
    keys, counts, _ = t.doc_counts(cfg.topics)
    cd = lambda k: _lookup(keys, counts, t.index * cfg.topics + k) + cfg.a if len(keys) else np.zeros(0)
    if cfg.smoothing == "beta":
        fix = (ck + cfg.beta) / (ck + vocab * cfg.beta)
        weight = lambda k: cd(k) * fix[k]
    else:
        weight = cd
    cur, accepted = t.topic.copy(), 0
    now = weight(cur)
    for i in range(cand.shape[1]):
        new = weight(cand[:, i])
        ok = draws(epoch, t.doc, t.pos, 300 + i) * now <= new
        cur, now = np.where(ok, cand[:, i], cur), np.where(ok, new, now)
        accepted += int(ok.sum())
    return cur, accepted
