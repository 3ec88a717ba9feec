import random
from collections import Counter

import numpy as np

from topicspark.llm import decontam
from topicspark.llm.common import table


def brute(text, items, width=5, least=0.8):
    """Every window of every item's size, full similarity."""
    words, out = decontam.words_of(text), {}
    for item, t in items:
        iw = decontam.words_of(t)
        w = min(width, len(iw))
        if not iw:
            continue
        bag = lambda x: Counter(tuple(x[i : i + w]) for i in range(len(x) - w + 1))
        want = bag(iw)
        for s in range(len(words) - len(iw) + 1):
            v = decontam.weighted_similarity(bag(words[s : s + len(iw)]), want)
            if v >= least and (item not in out or v > out[item][0]):
                out[item] = (v, s)
    return out


def corpus(seed=3):
    rng = random.Random(seed)
    vocab = [f"w{i}" for i in range(80)]
    items = [(i, " ".join(rng.choice(vocab) for _ in range(rng.choice([1, 3, 5, 12, 40])))) for i in range(30)] + [(90, None), (91, ""), (92, "w1 w1 w1 w1 w1 w1 w1")]
    docs = []
    for _ in range(60):
        words = [rng.choice(vocab) for _ in range(rng.randint(0, 120))]
        _i, t = items[rng.randrange(30)]
        part = t.split()
        if rng.random() < 0.5 and len(part) > 20:  # an edited copy: one word in the middle or at an end
            part[rng.choice([0, len(part) - 1, 10])] = "edited"
        at = rng.randint(0, len(words))
        docs.append(" ".join(words[:at] + part + words[at:]))
    return docs + ["w1 " * 30], items


def test_scan_equals_brute_force():
    docs, items = corpus()
    known = decontam.Benchmark(items)
    for text in docs:
        got = {i: (v, s) for i, s, _n, _d, v in known.hits(text)}
        want = brute(text, items)
        assert got.keys() == want.keys() and all(abs(got[i][0] - want[i][0]) < 1e-9 and got[i][1] == want[i][1] for i in got)


def test_index_finds_all_within_radius():
    rng = np.random.default_rng(1)
    prints = rng.integers(0, 1 << 64, 300, dtype=np.uint64)
    queries = prints[rng.integers(0, 300, 500)].copy()
    for i in range(500):
        for b in rng.choice(64, rng.integers(0, 24), replace=False):
            queries[i] ^= np.uint64(1) << np.uint64(b)
    q, p, _d = decontam.MultiIndex(prints, 19, 5).within(queries)
    want = {(i, j) for i in range(500) for j in np.flatnonzero(np.bitwise_count(prints ^ queries[i]) <= 19)}
    assert set(zip(q.tolist(), p.tolist())) == {(i, int(j)) for i, j in want}


def test_queries_over_tables(spark, sf, odd, empty):
    b, docs = table(spark, sf, "benchmark"), table(spark, sf, "documents")
    got = {(r.doc_id, r.item_id) for r in decontam.matches(docs, b).collect()}
    norm = lambda t: " ".join(decontam.words_of(t))
    items = [(r.item_id, norm(r.text)) for r in b.collect()]
    exact = {(r.doc_id, i) for r in docs.collect() for i, t in items if f" {t} " in f" {norm(r.text)} "}
    assert got >= exact
    assert {(r.doc_id, r.item_id) for r in decontam.matches(docs, b, block_items=7).collect()} == got
    left = decontam.drop_contaminated(docs, b)
    assert left.columns == docs.columns and {r.doc_id for r in left.collect()} == {r.doc_id for r in docs.collect()} - {d for d, _ in got}
    assert decontam.matches(odd, b).count() == 0 and decontam.matches(empty, b).count() == 0
    assert decontam.matches(docs, b.limit(0)).count() == 0 and decontam.drop_contaminated(odd, b).count() == odd.count()


def test_truncated_items_standing_alone(spark):
    """Documents that are an item less one or a few words, of every length; brute force over all pairs."""
    rng = random.Random(8)
    items = [(i, " ".join(f"w{rng.randrange(60)}" for _ in range(n))) for i, n in enumerate([5, 6, 9, 9, 10, 12, 20, 40, 40, 80])]
    items.append((20, items[7][1]))
    bag = lambda x, w: Counter(tuple(x[i : i + w]) for i in range(len(x) - w + 1))
    docs = []
    for _i, t in items:
        part = t.split()
        docs += [part[:-k] for k in (1, 2, 3, 9)] + [part[1:], part[2:-1], part[: len(part) // 2] + part[len(part) // 2 + 1 :]]
    known, held = decontam.Benchmark(items), 0
    for part in docs:
        got = {h[0]: h for h in known.hits(" ".join(part))}
        for i, t in items:
            words = t.split()
            if len(part) >= len(words):
                continue
            v = decontam.weighted_similarity(bag(part, min(5, len(words))), bag(words, min(5, len(words))))
            assert (i in got) == (v >= 0.8)
            if i in got:
                held += 1
                assert got[i][1:3] == (0, len(part)) and abs(got[i][4] - v) < 1e-9
    assert held > 20
    rows = spark.createDataFrame([(0, " ".join(items[7][1].split()[:-1])), (1, "nothing of it")], "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id long, text string")
    assert {(r.doc_id, r.item_id) for r in decontam.matches(rows, bench).collect()} == {(0, 7), (0, 20)}
    assert [r.doc_id for r in decontam.drop_contaminated(rows, bench).collect()] == [1]
