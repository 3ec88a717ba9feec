import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from topicspark.llm import suffix_index as S
from topicspark.llm.common import scratch


def brute(docs, length):
    seen, out = set(), []
    for b in docs:
        gone = bytearray(len(b))
        for s in range(len(b) - length + 1):
            w = b[s : s + length]
            if w in seen:
                gone[s : s + length] = b"\1" * length
            else:
                seen.add(w)
        kept = bytes(x for x, g in zip(b, gone) if not g)
        spans = sum(1 for j in range(len(gone)) if gone[j] and (j == 0 or not gone[j - 1]))
        out.append((len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return out


def rows_of(df):
    return Counter((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, hashlib.sha256(r.kept).hexdigest()) for r in df.collect())


def want_of(rows, length=100):
    order = sorted(rows, key=lambda r: (r[0] is None, r[0] or 0, r[1] or ""))
    return Counter((r[0], *b) for r, b in zip(order, brute([(r[1] or "").encode() for r in order], length)))


@pytest.mark.parametrize("batches,frequent,bits", [(1, 100_000, 27), (1, 1, 27), (1, 100_000, 4), (3, 100_000, 27)])
def test_odd_documents(odd, odd_rows, batches, frequent, bits):
    got = S.remove_repeats(odd, S.SuffixConfig(frequent=frequent, filter_bits=bits), batches=batches)
    assert rows_of(got) == want_of(odd_rows)


@pytest.mark.parametrize("batches", [1, 4])
def test_dense_repeats(spark, batches):
    """Small alphabets: overlaps, self-repeats and common lines everywhere."""
    rng = random.Random(9)
    line = "".join(rng.choice("ab") for _ in range(60))
    rows = []
    for i in range(80):
        t = "".join(rng.choice("ab") for _ in range(rng.randint(0, 120)))
        rows.append((i, t + line * rng.randint(0, 3) + t[: rng.randint(0, 90)] + "z" * rng.randint(0, 200)))
    rows += [(100 + i, rows[i][1]) for i in range(10)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    cfg = S.SuffixConfig(length=40, gram=12)
    assert rows_of(S.remove_repeats(df, cfg, batches=batches)) == want_of(rows, 40)


def test_levels_grow_geometrically(spark):
    rng = random.Random(4)
    index = S.SuffixIndex(spark, scratch(spark, "levels"))
    texts = [(i, " ".join(str(rng.random()) for _ in range(40))) for i in range(24)]
    texts[20] = (20, texts[2][1])
    spans, sizes = [], []
    for lo in range(0, 24, 4):
        spans += index.add(spark.createDataFrame(texts[lo : lo + 4], "doc long, text string")).collect()
        sizes.append(len(index.levels))
    assert {s.doc for s in spans} == {20} and max(sizes) <= 3
    again = S.SuffixIndex(spark, index.path)
    assert again.levels == index.levels


def test_rolling_hashes():
    data = np.frombuffer(b"abcabcabc" * 30, dtype=np.uint8)
    h = S.Rolling(data).every(9)
    assert len(set(h.tolist())) == 3 and h[0] == h[3] != h[1]


def test_empty(empty):
    assert S.remove_repeats(empty).count() == 0
