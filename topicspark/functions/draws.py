"""Counter-based draws: a number depends on (seed, epoch, token, draw) alone.

So a retried or speculative task repeats its draws, a token may be sampled anywhere, and a stochastic
step has an exact SQL oracle.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

_SCALE = float(1 << 52)


def _digest(seed: int, epoch, doc: Column, pos: Column, draw) -> Column:
    wrap = lambda x: x if isinstance(x, Column) else F.lit(str(x))
    return F.md5(F.concat_ws(":", F.lit(str(seed)), wrap(epoch), doc.cast("string"), pos.cast("string"), wrap(draw)))


def uniform(seed: int, epoch, doc: Column, pos: Column, draw) -> Column:
    """In [0, 1): the first 13 hex digits of the md5 of seed:epoch:doc:pos:draw."""
    return F.conv(F.substring(_digest(seed, epoch, doc, pos, draw), 1, 13), 16, 10).cast("double") / F.lit(_SCALE)


def initial_topic(seed: int, doc: Column, pos: Column, topics: int) -> Column:
    """The first 8 hex digits of draw 0 of epoch 0, modulo the topics."""
    return (F.conv(F.substring(_digest(seed, 0, doc, pos, 0), 1, 8), 16, 10).cast("long") % topics).cast("int")


def _product(x: np.ndarray, by: int) -> tuple[np.ndarray, np.ndarray]:
    """High and low 64 bits of x * by."""
    half, low = np.uint64(32), np.uint64(0xFFFFFFFF)
    a, b, c, d = x >> half, x & low, np.uint64(by >> 32), np.uint64(by & 0xFFFFFFFF)
    mid = a * d + ((b * d) >> half)
    mid_low = (mid & low) + b * c
    return a * c + (mid >> half) + (mid_low >> half), x * np.uint64(by)


def _philox(counter: list[np.ndarray], key: list[int]) -> list[np.ndarray]:
    """The ten rounds of numpy's Philox generator for arrays of counters of four words each."""
    (a, b, c, d), (k, m), mask = counter, key, (1 << 64) - 1
    for _ in range(10):
        (high_a, low_a), (high_c, low_c) = _product(a, 0xD2E7470EE14C6C93), _product(c, 0xCA5A826395121157)
        a, b, c, d = high_c ^ b ^ np.uint64(k), low_c, high_a ^ d ^ np.uint64(m), low_a
        k, m = (k + 0x9E3779B97F4A7C15) & mask, (m + 0xBB67AE8584CAA73B) & mask
    return [a, b, c, d]


class CounterRng:
    """The same draws in Python ('md5'), or a faster generator keyed the same way ('philox')."""

    def __init__(self, seed: int, kind: str = "md5"):
        self.seed, self.kind = seed, kind

    def uniform(self, epoch: int, doc, pos: int, draw: int) -> float:
        if self.kind == "md5":
            return int(hashlib.md5(f"{self.seed}:{epoch}:{doc}:{pos}:{draw}".encode()).hexdigest()[:13], 16) / _SCALE
        return float(self.block(epoch, doc, pos, draw, 1)[0])

    def block(self, epoch: int, doc, pos: int, draw: int, n: int) -> np.ndarray:
        """n draws from one counter."""
        if self.kind == "md5":
            return np.array([self.uniform(epoch, doc, pos, draw + i) for i in range(n)])
        mask = (1 << 64) - 1
        key = [self.seed & mask, (epoch * 1_000_003 + draw) & mask]
        counter = [pos & mask, int(doc) & mask, 0, 0]
        return np.random.Generator(np.random.Philox(key=key, counter=counter)).random(n)

    def blocks(self, epoch: int, doc: np.ndarray, pos: np.ndarray, draw: int, n: int) -> np.ndarray:
        """`block` of whole arrays of tokens: tokens x n."""
        if self.kind == "md5":
            return np.array([self.block(epoch, d, i, draw, n) for d, i in zip(doc.tolist(), pos.tolist(), strict=True)]).reshape(len(doc), n)
        mask = (1 << 64) - 1
        key, parts = [self.seed & mask, (epoch * 1_000_003 + draw) & mask], []
        for i in range(-(-n // 4)):  # a counter gives four numbers, and is counted up before
            parts += _philox([pos.astype(np.uint64) + np.uint64(i + 1), doc.astype(np.uint64), np.zeros(len(doc), np.uint64), np.zeros(len(doc), np.uint64)], key)
        out = np.stack([(x >> np.uint64(11)).astype(np.float64) / float(1 << 53) for x in parts[:n]], axis=1)
        for i in np.flatnonzero(doc < 0):  # numpy takes such a counter as floats
            out[i] = self.block(epoch, int(doc[i]), int(pos[i]), draw, n)
        return out

    def topic(self, doc, pos: int, topics: int) -> int:
        return int(hashlib.md5(f"{self.seed}:0:{doc}:{pos}:0".encode()).hexdigest()[:8], 16) % topics
