import random
import zlib

import numpy as np
import pytest

from topicspark.llm import packing
from topicspark.llm.encode import Encoder, default_tokenizer


def check(rows, docs, size):
    e = Encoder(default_tokenizer())
    want = []
    for i, t, *_ in docs:
        ids = np.append(e.ids([t or ""])[0], np.uint32(2)).astype("<u4")
        for k, (s, n) in enumerate(packing.cut(len(ids), size)):
            want.append((-1 if i is None else i, k, s, n, zlib.crc32(ids[s : s + n].tobytes())))
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows) == sorted(want)
    bins = {}
    for r in rows:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in bins.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= size
    return len(bins), packing.dual_feasible_bound(np.array([r.length for r in rows], dtype=np.int64), size)


@pytest.mark.parametrize("per_slot", [7, 50_000])
def test_odd_documents(odd, odd_rows, per_slot):
    rows = packing.pack_documents(odd, default_tokenizer(), size=256, per_slot=per_slot).collect()
    used, least = check(rows, odd_rows, 256)
    assert used <= least + 2
    assert all(r.slot_bins >= r.slot_bound for r in rows)


def test_bound_never_exceeds_optimum():
    rng = random.Random(1)
    for _ in range(200):
        size = rng.choice([10, 12, 16])
        lengths = np.array([rng.randint(1, size) for _ in range(rng.randint(1, 7))])
        best = optimum(sorted(lengths.tolist(), reverse=True), size)
        _b, _o, used = packing.best_fit_decreasing(lengths, size)
        assert packing.dual_feasible_bound(lengths, size) <= best <= used


def optimum(items, size):
    best = len(items)

    def go(i, bins):
        nonlocal best
        if len(bins) >= best:
            return
        if i == len(items):
            best = len(bins)
            return
        for k in range(len(bins)):
            if bins[k] + items[i] <= size:
                go(i + 1, [*bins[:k], bins[k] + items[i], *bins[k + 1 :]])
        go(i + 1, [*bins, items[i]])

    go(0, [])
    return best


def test_bound_sees_big_pieces():
    assert packing.dual_feasible_bound(np.array([6, 6, 6]), 10) == 3
    assert packing.dual_feasible_bound(np.array([4, 4, 4, 4, 4]), 11) == 3


def test_empty(empty):
    assert packing.pack_documents(empty, default_tokenizer()).collect() == []
