import hashlib
from collections import Counter

import pytest

from topicspark.llm import cws


def ordered(rows):
    """Descending id, nulls last, ties by text."""
    return sorted(((i, t or "") for i, t, *_ in rows), key=lambda r: (r[0] is None, -(r[0] or 0), r[1]))


def jaccard(a, b):
    a, b = Counter(a.lower().split()) or Counter([""]), Counter(b.lower().split()) or Counter([""])
    return (a & b).total() / (a | b).total()


@pytest.mark.parametrize("per_range", [4, 1000])
def test_against_brute_force(spark, odd, odd_rows, per_range, monkeypatch):
    monkeypatch.setattr(cws.with_next, "__defaults__", (per_range,))
    got = cws.fingerprints(odd).collect()
    rows = ordered(odd_rows)
    assert len(got) == len(rows)
    want = Counter()
    for (i, t), (_j, nxt) in zip(rows, rows[1:] + rows[:1]):
        cut = len(t) // 3
        e = t[: len(t) - cut] + nxt[:cut]
        want[(i, len(t), hashlib.sha256(e.encode()).hexdigest())] += 1
    assert Counter((r.doc_id, r.n_chars, r.edited_sha256) for r in got) == want
    assert all(0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1 and len(r.fingerprint) == 8 * cws.SAMPLES for r in got)


def test_equal_texts_and_similarity(spark):
    texts = [(i, " ".join(f"w{j % 97 * (i // 2 + 1)}" for j in range(400))) for i in range(20)]
    got = {r.doc_id: r for r in cws.fingerprints(spark.createDataFrame(texts, "doc_id long, text string")).collect()}
    assert all(got[i].fingerprint == got[i + 1].fingerprint for i in range(0, 20, 2))
    error = [got[i].near_next - jaccard(texts[i][1], texts[i - 1][1]) for i in range(1, 20)]
    assert abs(sum(error) / len(error)) < 0.06 and max(map(abs, error)) < 0.4


def test_more_samples_come_closer(spark):
    """The collision rate is the generalised Jaccard similarity of the weights."""
    a, b = "x x x y y z q", "x y y y z z r"
    rows = [(2, a), (1, b)]
    got = cws.fingerprints(spark.createDataFrame(rows, "doc_id long, text string"), samples=256).where("doc_id = 2").first()
    assert abs(got.near_next - jaccard(a, b)) < 0.1


def test_empty(empty):
    assert cws.fingerprints(empty).collect() == []
