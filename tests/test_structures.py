import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from topicspark.functions.special import lgamma
from topicspark.operators.encoding import decode_row, encode_row
from topicspark.operators.generate import match_topics, planted_topics
from topicspark.operators.placement import assign_blocks, bounds_index
from topicspark.operators.structures import AliasTable, IndexedCounts, SumTree

WEIGHTS = st.lists(st.floats(0.001, 100), min_size=1, max_size=40)


@given(WEIGHTS)
def test_alias_mass_is_the_weights(w):
    assert np.allclose(AliasTable(np.array(w)).probabilities(), np.array(w) / sum(w))


@given(WEIGHTS, st.floats(0, 0.999999), st.integers(0, 39), st.floats(0, 50))
def test_sum_tree_finds_by_running_sums(w, u, i, x):
    t = SumTree(np.array(w))
    w[i % len(w)] = x
    t.update(i % len(w), x)
    assert np.isclose(t.total, sum(w))
    k, run = t.find(u * t.total), np.cumsum(w)
    assert run[k] >= u * t.total - 1e-6 and (k == 0 or run[k - 1] <= u * t.total + 1e-6)


@settings(max_examples=60)
@given(st.lists(st.tuples(st.booleans(), st.integers(0, 20)), max_size=200))
def test_indexed_counts_equal_a_dict(ops):
    t, want = IndexedCounts(24), {}
    for up, k in ops:
        if up:
            t.inc(k)
            want[k] = want.get(k, 0) + 1
        elif want.get(k):
            t.dec(k)
            want[k] -= 1
            want = {a: b for a, b in want.items() if b}
        assert dict(t.items()) == want and all(t[a] == b for a, b in want.items())


def test_index_width():
    assert IndexedCounts(256).index_bytes == 512 and IndexedCounts(257).index_bytes == 1028


@given(st.dictionaries(st.integers(0, 999), st.integers(1, 1 << 31), max_size=50), st.sampled_from([1000, 70_000]))
def test_codec_roundtrip(row, topics):
    k, v = decode_row(encode_row(list(row), list(row.values()), topics), topics)
    assert dict(zip(k.tolist(), v.tolist())) == row


def test_codec_corners():
    for vals in ([255] * 4, [256] * 4, [65535] * 4, [65536] * 4):
        assert decode_row(encode_row(range(4), vals, 4), 4)[1].tolist() == vals
    assert decode_row(encode_row([], [], 10), 10)[0].tolist() == []


def test_lgamma(spark):
    import math

    xs = [0.01, 0.1, 0.5, 1.0, 2.0, 3.7, 10.0, 1e3, 3.9e6]
    got = spark.createDataFrame([(x,) for x in xs], "x double").select(lgamma(__import__("pyspark").sql.functions.col("x")).alias("g")).collect()
    assert all(math.isclose(r.g, math.lgamma(x), rel_tol=1e-10, abs_tol=1e-10) for x, r in zip(xs, got))


def test_blocks_and_bounds():
    assert assign_blocks([(0, 10, [1]), (1, 10, [1]), (2, 9, [1])], 2, 20) == [(0, 1), (1, 1), (2, 0)]
    assert [bounds_index([4, 9, 20], w) for w in (0, 4, 5, 20)] == [0, 0, 1, 2]


def test_topics_match_themselves():
    p = planted_topics(50, 4, 1)
    assert match_topics(p[[2, 0, 3, 1]], p) < 1e-12


@pytest.mark.parametrize("kind", ["philox", "md5"])
def test_draws_of_whole_arrays_equal_those_of_single_tokens(kind):
    from topicspark.functions.draws import CounterRng

    rng = CounterRng(42, kind)
    doc, pos = np.array([0, 7, -3, 1 << 40]), np.array([0, 5, 1, 1 << 33])
    for n in (3, 6, 9):
        assert rng.blocks(2, doc, pos, 20, n).tolist() == [rng.block(2, int(d), int(i), 20, n).tolist() for d, i in zip(doc, pos, strict=True)]


def test_the_alias_sampler_makes_no_generator_a_token(monkeypatch):
    """draws of many tokens at once; counts stay those of the assignments."""
    from topicspark.config import TopicConfig
    from topicspark.functions.draws import CounterRng
    from topicspark.operators import kernels

    monkeypatch.setattr(CounterRng, "block", None)
    words, topics = [[0, 1, 2, 0], [], [2, 2, 1]], [[0, 1, 2, 3], [], [3, 1, 0]]
    b = kernels.block_of([5, 6, 9], words, topics, 3, 4)
    kernels.sa_alias(b, TopicConfig(topics=4), 1, CounterRng(42, "philox"), mh_steps=2)
    again = kernels.block_of([5, 6, 9], words, b.topics, 3, 4)
    assert b.proposed == 14 and b.ck.tolist() == again.ck.tolist()
    assert all(b.cw[w].tolist() == again.cw[w].tolist() for w in b.cw)
