import random
import re

import numpy as np
import pytest
import xxhash

from topicspark.llm import components, simhash

from .conftest import prose


def print_of(text):
    fold = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(fold))
    h = [xxhash.xxh64_intdigest(" ".join(w[k : k + 4]).encode(), 42) for k in range(max(1, len(w) - 3))] if w else []
    return sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h))


def brute(ids, prints, radius):
    parent = list(range(len(ids)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(ids)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= radius:
                parent[find(i)] = find(j)
    least = {}
    for i, d in enumerate(ids):
        r = find(i)
        least[r] = min(least.get(r, d), d)
    return [least[find(i)] for i in range(len(ids))]


def test_odd_documents(odd, odd_rows, empty):
    got = simhash.near_duplicates(odd).collect()
    big = 1 << 40
    ids = [big if r[0] is None else r[0] for r in odd_rows]
    prints = [print_of(r[1]) for r in odd_rows]
    want = sorted(zip(ids, (f"{p:016x}" for p in prints), brute(ids, prints, 4)))
    assert sorted((big if r.doc_id is None else r.doc_id, r.fingerprint, big if r.component_id is None else r.component_id) for r in got) == want
    assert simhash.near_duplicates(empty).count() == 0


@pytest.mark.parametrize("radius", [1, 4, 7])
def test_links_equal_brute_force(spark, radius):
    """Groups of near prints around centres, and chains whose ends are far apart."""
    rng = random.Random(radius)
    prints = []
    for _ in range(25):
        p = rng.getrandbits(64)
        for _ in range(rng.randint(1, 12)):
            p ^= sum(1 << b for b in rng.sample(range(64), rng.randint(0, radius + 1)))
            prints.append(p)
    prints = sorted(set(prints) | {0, 1, (1 << 64) - 1})
    signed = np.array(prints, dtype=np.uint64).view(np.int64).tolist()
    got = {r.node: r.component for r in simhash.link(spark.createDataFrame([(x, [x]) for x in signed], "node long, fps array<long>"), radius).collect()}
    labels = brute(signed, prints, radius)
    groups = {}
    for x, c in zip(signed, labels):
        groups.setdefault(c, set()).add(x)
    found = {}
    for x in signed:
        found.setdefault(got.get(x, x), set()).add(x)
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, found.values()))


def near_rows(rows, prints=4, radius=4, similarity=0.8):
    """Brute force of the dropping operator: which (id, text) stay."""
    total = simhash.most_bits(similarity, prints)
    fps = [[simhash.simhash(simhash.mixed(simhash.shingle_hashes(t or "", 5), k)) for k in range(prints)] for _i, t in rows]
    label = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            d = [(a ^ b).bit_count() for a, b in zip(fps[i], fps[j])]
            if min(d) <= radius and sum(d) <= total and label[i] != label[j]:
                lo, hi = sorted((label[i], label[j]))
                label = [lo if x == hi else x for x in label]
    return label


def edited(seed):
    """Texts, each with copies of which one to twenty words are changed, and rows that repeat an id."""
    rng, rows = random.Random(seed), []
    for i in range(40):
        base = [f"{x}{rng.randrange(60)}" for x in prose(rng, rng.choice([30, 120, 300])).split()]
        rows.append((i, " ".join(base)))
        for edits in rng.sample(range(1, 21), 3):
            copy = list(base)
            for at in rng.sample(range(len(copy)), edits):
                copy[at] = f"edit{rng.randrange(1000)}"
            rows.append((1000 + len(rows), " ".join(copy)))
    twin = rows[1][1]
    return rows + [(5, twin), (7, "another text under a number that is taken already " * 3), (None, rows[2][1]), (None, "no number and no copy " * 4), (1, rows[4][1]), (1, rows[4][1]), (3000, None), (3001, "")]


@pytest.mark.parametrize("seed", [1, 2])
def test_dropping_equals_brute_force(spark, seed):
    rows = edited(seed)
    order = sorted(range(len(rows)), key=lambda i: (rows[i][0] is None, rows[i][0] or 0))
    label = near_rows([rows[i] for i in order])
    groups = {}
    for place, i in zip(label, order):
        groups.setdefault(place, []).append(rows[i])
    docs = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, mark string").repartition(3)
    got = simhash.drop_near_duplicates(docs)
    assert got.columns == docs.columns
    got = got.collect()
    assert len(got) == len(groups)
    left = [(r.doc_id, r.text) for r in got]
    for group in groups.values():
        least = min(((i is None, i or 0) for i, _t in group))
        mine = [x for x in left if x in group and (x[0] is None, x[0] or 0) == least]
        assert len(mine) >= 1


def test_share_of_close_copies_that_link():
    """Copies with a shingle similarity over 0.9 nearly all link."""
    rng, close, far = random.Random(6), [], []
    for _ in range(150):
        base = [f"{x}{rng.randrange(60)}" for x in prose(rng, rng.choice([120, 300, 600])).split()]
        copy = list(base)
        for at in rng.sample(range(len(copy)), rng.randint(1, len(copy) // 25)):
            copy[at] = f"edit{rng.randrange(1000)}"
        a, b = (simhash.shingle_hashes(" ".join(x), 5) for x in (base, copy))
        both = len(set(a.tolist()) & set(b.tolist())) / len(set(a.tolist()) | set(b.tolist()))
        linked = near_rows([(0, " ".join(base)), (1, " ".join(copy))]) == [0, 0]
        (close if both >= 0.9 else far if both < 0.6 else []).append(linked)
    assert sum(close) >= 0.75 * len(close) and len(close) > 20 and sum(far) <= 0.1 * len(far)


def test_repeated_numbers_are_judged_by_row(spark):
    """A copy under a number that another text has: the copy goes, the other text stays."""
    rng = random.Random(3)
    texts = [prose(rng, 80) for _ in range(6)]
    rows = [(1, texts[0]), (2, texts[1]), (2, texts[2]), (5, texts[0]), (5, texts[3]), (4, texts[4]), (4, texts[4]), (None, texts[5]), (None, texts[0])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(((r.doc_id is None, r.doc_id or 0, r.text) for r in simhash.drop_near_duplicates(docs).collect()))
    want = [(1, texts[0]), (2, texts[1]), (2, texts[2]), (5, texts[3]), (4, texts[4]), (None, texts[5])]
    assert got == sorted((i is None, i or 0, t) for i, t in want)


def test_prints_estimate_the_similarity():
    rng = random.Random(4)
    for _ in range(10):
        words = prose(rng, 2000).split()
        words = [f"{w}{rng.randrange(50)}" for w in words]
        copy = list(words)
        for at in rng.sample(range(2000), 45):
            copy[at] = "changed"
        a, b = (simhash.shingle_hashes(" ".join(x), 5) for x in (words, copy))
        s = len(set(a.tolist()) & set(b.tolist())) / len(set(a.tolist()) | set(b.tolist()))
        bits = sum((simhash.simhash(simhash.mixed(a, k)) ^ simhash.simhash(simhash.mixed(b, k))).bit_count() for k in range(8))
        assert abs(bits - simhash.most_bits(s, 8)) < 30


def test_components_of_paths_and_stars(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 100 + i) for i in range(1, 30)] + [(7, 7), (300, 200), (200, 300)]
    got = {r.node: r.component for r in components.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert all(got[i] == 0 for i in range(41)) and all(got[100 + i] == 100 for i in range(30)) and got[300] == got[200] == 200


def test_buckets_are_dealt_once_a_print(spark, monkeypatch):
    """Each print's buckets are stored from one shuffle of their rows, and the leading component of a bucket needs no join."""
    plans, store = [], simhash.materialise

    def noted(df, what):
        plans.append((what, df._jdf.queryExecution().executedPlan().toString()))
        return store(df, what)

    monkeypatch.setattr(simhash, "materialise", noted)
    rng = random.Random(8)
    rows = []
    for i in range(60):
        base = [rng.getrandbits(63) for _ in range(3)]
        rows += [(4 * i + k, [x ^ (1 << rng.randrange(60)) for x in base]) for k in range(4)]
    nodes = spark.createDataFrame(rows, "node long, fps array<long>")
    got = {r.node: r.component for r in simhash.link(nodes, 4, 3).collect()}
    assert all(got[n] == n - n % 4 for n in range(240))
    buckets = [plan for what, plan in plans if what == "buckets"]
    assert len(buckets) == 3 and all("ShuffledHashJoin" in p for p in buckets)
    assert all("Join" not in plan for what, plan in plans if what in ("leads", "mixed")) and "leads" in dict(plans)
