"""Benchmark decontamination: SimHash over item-sized windows, a multi-index in Hamming space, exact verification.

For each benchmark item a document is seen through windows of as many words as the item has. A window's
SimHash is over its word shingles (five words, or the whole item if that is shorter). The items'
fingerprints stand in a multi-index: the 64 bits are cut into blocks, and if two fingerprints differ in at
most `radius` bits then some block differs in at most radius // blocks, so each block's table lists every
value within that distance; all fingerprints within the radius are found. Candidates are then verified by the
weighted Jaccard similarity of their shingles (weight: occurrences), 0.8 or more.

Windows are only formed where they can pass: a window that shares no shingle with an item has
similarity 0 with it, so positions without any benchmark shingle are skipped, which loses nothing. A document
shorter than an item is one window as a whole; it is compared with every longer item that shares a shingle with
it, without regard to the radius (few shingles make the distance of fingerprints a poor guess).

The benchmark goes to the tasks in blocks of about `block_items` items. The driver holds one block at a time: with several,
each block's result is stored before the next block is read (documents are read once a block).
Words are runs of letters and digits, lower-cased. Defined cases: null or empty texts and items without a
word match nothing; equal items are reported each; ties go to the earliest window; rows that repeat an id
are reported each; a null id is kept.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise

WORD = re.compile(r"[^\W_]+")
HITS = "doc_id long, item_id long, start_word int, n_words int, hamming int, similarity double"


def words_of(text: str | None) -> list[str]:
    return WORD.findall(text.lower()) if text else []


def shingles(words: list[str], width: int) -> np.ndarray:
    return np.array([xxhash.xxh64_intdigest(" ".join(words[i : i + width])) for i in range(len(words) - width + 1)], dtype=np.uint64)


def _signs(hashes: np.ndarray) -> np.ndarray:
    bits = np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    return bits.astype(np.int32) * 2 - 1


def window_fingerprints(hashes: np.ndarray, n: int) -> np.ndarray:
    """SimHash of each run of n shingles: differences of running sums of their bits."""
    run = np.concatenate([np.zeros((1, 64), np.int32), np.cumsum(_signs(hashes), axis=0, dtype=np.int32)])
    return np.packbits(run[n:] - run[:-n] > 0, axis=1, bitorder="little").view("<u8").ravel()


def weighted_similarity(a: Counter, b: Counter) -> float:
    both = (a & b).total()
    return both / (a.total() + b.total() - both) if both else 0.0


class MultiIndex:
    """Fingerprints by block value, each listed under all values within radius // blocks of its own."""

    def __init__(self, prints: np.ndarray, radius: int, blocks: int):
        self.prints, self.radius = prints, radius
        edges = [64 * i // blocks for i in range(blocks + 1)]
        self.parts = []
        for lo, hi in zip(edges[:-1], edges[1:], strict=True):
            width = hi - lo
            flips = np.array([sum(1 << b for b in c) for k in range(radius // blocks + 1) for c in combinations(range(width), k)], dtype=np.uint64)
            own = prints >> np.uint64(lo) & np.uint64((1 << width) - 1)
            keys = (own[:, None] ^ flips[None, :]).ravel().astype(np.int64)
            order = np.argsort(keys, kind="stable")
            self.parts.append((np.uint64(lo), np.uint64((1 << width) - 1), np.searchsorted(keys[order], np.arange((1 << width) + 1)), (order // len(flips)).astype(np.int32)))

    def within(self, queries: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(query, print, distance) for all pairs within the radius."""
        q, p = [], []
        for shift, mask, starts, listed in self.parts:
            key = (queries >> shift & mask).astype(np.int64)
            n = starts[key + 1] - starts[key]
            rows = np.repeat(np.arange(len(queries)), n)
            q.append(rows)
            p.append(listed[np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(starts[key], n)])
        pair = np.unique(np.concatenate(q) * len(self.prints) + np.concatenate(p)) if len(self.prints) else np.empty(0, np.int64)
        q, p = np.divmod(pair, max(1, len(self.prints)))
        d = np.bitwise_count(queries[q] ^ self.prints[p]).astype(np.int64)
        near = d <= self.radius
        return q[near], p[near], d[near]


class Benchmark:
    """What a task needs to scan texts for a block of items."""

    def __init__(self, items: list[tuple[int, str | None]], width: int = 5, similarity: float = 0.8, radius: int = 19, blocks: int = 5):
        self.least, self.ids, self.length, self.bags, self.width = similarity, [], [], [], width
        self.vocabulary: dict[str, int] = {}
        prints, self.owners = [], {}  # width -> shingle of word numbers -> lengths of its items
        self.holders: dict[int, dict] = {}  # width -> shingle of word numbers -> its items
        for item, text in items:
            words = words_of(text)
            if not words:
                continue
            w = min(width, len(words))
            hashed = shingles(words, w)
            self.ids.append(item), self.length.append(len(words)), self.bags.append(Counter(hashed.tolist()))
            prints.append(window_fingerprints(hashed, len(hashed))[0])
            numbers = [self.vocabulary.setdefault(x, len(self.vocabulary)) for x in words]
            owners, holders = self.owners.setdefault(w, defaultdict(set)), self.holders.setdefault(w, defaultdict(set))
            for i in range(len(words) - w + 1):
                owners[tuple(numbers[i : i + w])].add(len(words))
                holders[tuple(numbers[i : i + w])].add(len(self.ids) - 1)
        self.gates = {w: np.unique(self._mix(np.array(list(o), dtype=np.int64).reshape(-1, w).T)) for w, o in self.owners.items()}
        self.index = MultiIndex(np.array(prints, dtype=np.uint64), radius, blocks)
        self.length = np.array(self.length)

    @staticmethod
    def _mix(columns) -> np.ndarray:
        total = np.zeros(len(columns[0]), dtype=np.int64)
        for c in columns:
            total = total * np.int64(1_000_003) + c
        return total

    def hits(self, text: str | None) -> list[tuple[int, int, int, int, float]]:
        """(item, start, words, distance, similarity): the best window of each item that the text holds."""
        words = words_of(text)
        number = np.array([-1 if (k := self.vocabulary.get(w)) is None else k for w in words], dtype=np.int64)
        best: dict[int, tuple] = {}
        for w, gate in self.gates.items():
            n = len(words) - w + 1
            if n < 1:
                continue
            mixed = self._mix([number[i : n + i] for i in range(w)])
            at = np.searchsorted(gate, mixed)
            anchors = np.flatnonzero(gate[np.minimum(at, len(gate) - 1)] == mixed)
            spans: dict[int, set] = defaultdict(set)
            longer: set[int] = set()
            for a in anchors.tolist():
                shingle = tuple(number[a : a + w].tolist())
                for size in self.owners[w].get(shingle, ()):
                    if size <= len(words):
                        spans[size].update(range(max(0, a - size + w), min(a, len(words) - size) + 1))
                    elif n >= self.least * (size - w + 1) - 1e-9:
                        longer.update(i for i in self.holders[w][shingle] if self.length[i] == size)
            if longer:
                self._whole(words, w, longer, best)
            for size, starts in spans.items():
                self._windows(words, w, size, sorted(starts), best)
        return [(self.ids[i], s, n, d, v) for i, (v, s, n, d) in sorted(best.items())]

    def _whole(self, words: list[str], w: int, longer: set[int], best: dict) -> None:
        """A text shorter than the items `longer`: verify it as one window."""
        hashed = shingles(words, w)
        own, bag = window_fingerprints(hashed, len(hashed))[0], Counter(hashed.tolist())
        for i in longer:
            v = weighted_similarity(bag, self.bags[i])
            if v >= self.least:
                best[i] = (v, 0, len(words), int(np.bitwise_count(own ^ self.index.prints[i])))

    def _windows(self, words: list[str], w: int, size: int, starts: list[int], best: dict) -> None:
        """Fingerprint the windows of `size` words at `starts`, look them up, verify, keep each item's best."""
        lo = 0
        while lo < len(starts):
            hi = lo + 1
            while hi < len(starts) and starts[hi] == starts[hi - 1] + 1:
                hi += 1
            first, last = starts[lo], starts[hi - 1]
            hashed = shingles(words[first : last + size], w)
            q, p, d = self.index.within(window_fingerprints(hashed, size - w + 1))
            fit = self.length[p] == size
            for k, i, dist in zip(q[fit].tolist(), p[fit].tolist(), d[fit].tolist(), strict=True):
                v = weighted_similarity(Counter(hashed[k : k + size - w + 1].tolist()), self.bags[i])
                if v >= self.least and (i not in best or (-v, first + k) < (-best[i][0], best[i][1])):
                    best[i] = (v, first + k, size, dist)
            lo = hi


def _blocks(benchmark: DataFrame, block_items: int) -> tuple[int, Iterator[list[tuple[int, str | None]]]]:
    """The number of blocks, and the items of each, read when it is asked for."""
    items = benchmark.select(F.col("item_id").cast("long"), "text")
    parts = max(1, -(-items.count() // block_items))
    part = F.pmod(F.xxhash64("item_id", "text"), F.lit(parts))
    return parts, ([(r[0], r[1]) for r in items.where(part == k).orderBy("item_id", "text").collect()] for k in range(parts))


def matches(docs: DataFrame, benchmark: DataFrame, width: int = 5, similarity: float = 0.8, block_items: int = 5000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs and benchmark (item_id, text) -> HITS, a row for each document and item that it holds."""

    def scan(known: Benchmark):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                rows = [(i, *h) for i, t in zip(b.column(0).to_pylist(), b.column(1), strict=True) for h in known.hits(t.as_py())]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True) if rows else [[]] * 6, (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.float64()), strict=True)], ["doc_id", "item_id", "start_word", "n_words", "hamming", "similarity"])

        return run

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    parts, blocks = _blocks(benchmark, block_items)
    out = None
    for items in blocks:
        part = rows.mapInArrow(scan(Benchmark(items, width, similarity)), HITS)
        part = part if parts == 1 else materialise(part, "block-hits")
        out = part if out is None else out.unionByName(part)
    return out


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, width: int = 5, similarity: float = 0.8, block_items: int = 5000, text_col: str = "text") -> DataFrame:
    """docs without those that hold a benchmark item, all columns kept."""

    def clean(known: Benchmark):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                yield b.filter(pa.array([not known.hits(t.as_py()) for t in b.column(text_col)], pa.bool_()))

        return run

    parts, blocks = _blocks(benchmark, block_items)
    for items in blocks:
        docs = docs.mapInArrow(clean(Benchmark(items, width, similarity)), docs.schema)
        docs = docs if parts == 1 else materialise(docs, "clean-so-far")
    return docs
