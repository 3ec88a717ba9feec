"""The three-document fixture: all values worked out by hand."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from topicspark.config import TopicConfig
from topicspark.functions.draws import CounterRng
from topicspark.operators import encoding, kernels, placement, quality, samplers_sql
from topicspark.operators.state import doc_topic, flat, topic_totals, with_counts, word_topic

WORDS = [[0, 1, 0], [2, 3, 1, 2], [3, 0]]
TOPICS = [[0, 1, 0], [2, 2, 1, 1], [2, 1]]
CFG = TopicConfig(topics=3, alpha=0.5, beta=0.1)


@pytest.fixture(scope="module")
def tokens(spark):
    return flat(spark.createDataFrame(list(zip(range(3), WORDS, TOPICS)), "doc_id long, w array<int>, z array<int>"))


def test_counts(tokens):
    cw = {(r.word_id, r.topic): r.n for r in word_topic(tokens).collect()}
    assert cw == {(0, 0): 2, (0, 1): 1, (1, 1): 2, (2, 1): 1, (2, 2): 1, (3, 2): 2}
    assert {r.topic: r.n for r in topic_totals(tokens).collect()} == {0: 2, 1: 4, 2: 3}


@pytest.mark.parametrize("doc,pos,weights", [(0, 0, (1.1785714, 0.3750000, 0.0147059)), (1, 3, (0.0208333, 0.0441176, 0.8088235))])
def test_conditional(tokens, doc, pos, weights):
    rows = with_counts(tokens, 3).withColumn("w", samplers_sql.conditional("topic", CFG, F.lit(4)))
    got = rows.where((F.col("doc_id") == doc) & (F.col("pos") == pos)).first()["w"]
    assert np.allclose(got, weights, atol=1e-7)


def test_masses_and_draw(tokens):
    r = samplers_sql.sa_masses(with_counts(tokens, 3), F.lit(4), CFG).where("doc_id = 0 and pos = 0").first()
    assert abs(r.doc_mass - 1.0357143) < 1e-7 and abs(r.prior_mass - 0.5325630) < 1e-7
    assert CounterRng(42).uniform(1, 0, 0, 0) == 0.6683037633567899
    new = samplers_sql.dense_epoch(with_counts(tokens, 3), F.lit(4), CFG, 1).where("doc_id = 0 and pos = 0").first()
    assert new.new_topic == 0


def test_likelihood(tokens):
    r = quality.log_joint(word_topic(tokens), doc_topic(tokens), topic_totals(tokens), CFG).first()
    assert abs(r.doc_part + 10.9173586) < 1e-6 and abs(r.word_part + 14.7648374) < 1e-6 and abs(r.log_joint + 25.6821961) < 1e-6
    assert abs(word_topic(tokens).agg(quality.word_loglik(None, CFG).alias("x")).first()["x"] + 13.5295800) < 1e-6
    assert abs(kernels.log_joint(kernels.block_of([0, 1, 2], WORDS, TOPICS, 4, 3), CFG) + 25.6821961) < 1e-6


def test_two_pass_ratios():
    b = kernels.block_of([0, 1, 2], WORDS, TOPICS, 4, 3)
    phi = (b.cw[0] + 0.1) / (b.ck + 0.4)
    assert abs(phi[1] / phi[0] - 0.2857143) < 1e-6 and abs((1 + 0.5) / (2 + 0.5) - 0.6) < 1e-12


def test_routing_and_steps(spark):
    rows = spark.createDataFrame([(600, 1000), (601, 1000), (5000, 600), (601, 601)], "length int, k int")
    got = [r[0] for k in (1000, 600, 601) for r in rows.where(F.col("k") == k).select(samplers_sql.route(F.col("length"), TopicConfig(topics=k))).collect()]
    assert got == ["sa", "mh", "sa", "mh"]
    for proposed, accepted, steps in ((10, 4, 3), (10, 10, 1), (10, 5, 2), (10, 0, 16)):
        c = samplers_sql.StepController(2, 16)
        c.after(proposed, accepted)
        assert (c.accept, c.generate) == (2, steps)
    c = samplers_sql.StepController(2, 16)
    c.after(0, 0)
    assert c.generate == 2


def test_costs_greedy_and_codec(spark):
    rows = spark.createDataFrame([(1, 5, 3.0), (2, 2, 1.0)], "word_id int, d_w long, doc_len double")
    a = placement.word_costs(rows.where("word_id = 1"), 3, 4).first()
    b = placement.word_costs(rows.where("word_id = 2"), 1000, 300).first()
    assert (a.pull, a.push, a.cost) == (12, 15, 12) and (b.pull, b.push, b.cost) == (4, 2, 2)
    placed = placement.assign_greedy(list(enumerate([9, 7, 6, 5, 4, 3])), 3)
    assert [s for _, s in placed] == [0, 1, 2, 2, 1, 0]
    assert len(encoding.encode_row([0, 1, 2, 3], [1, 2, 3, 4], 4)) == 9
    assert len(encoding.encode_row([5, 900, 17], [200, 1, 3], 1000)) == 14
    assert (encoding.width(255), encoding.width(256), encoding.width(65536)) == (1, 2, 4)


def test_posterior_by_enumeration():
    """Long chains of every sampler visit the states of a tiny corpus as the exact posterior says."""
    words, cfg = [[0, 1], [1, 2]], TopicConfig(topics=2, alpha=0.7, beta=0.3)
    states = [[[a, b], [c, d]] for a in (0, 1) for b in (0, 1) for c in (0, 1) for d in (0, 1)]
    p = np.exp([kernels.log_joint(kernels.block_of([0, 1], words, s, 3, 2), cfg) for s in states])
    p /= p.sum()
    same = float(sum(x for x, s in zip(p, states) if s[0][0] == s[0][1] == s[1][0] == s[1][1]))
    for name in ("dense", "sa_tree", "sa_alias", "mh_interleaved"):
        b, rng, hits, n = kernels.block_of([0, 1], words, states[3], 3, 2), CounterRng(3, "philox"), 0, 4000
        for e in range(n):
            getattr(kernels, name)(b, cfg, e, rng)
            z = [*b.topics[0], *b.topics[1]]
            hits += len(set(int(x) for x in z)) == 1
        assert abs(hits / n - same) < 5 * math.sqrt(same * (1 - same) / n) + 0.02, name
