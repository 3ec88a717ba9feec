import numpy as np
import pytest
from pyspark.sql import functions as F

from topicspark.config import TopicConfig
from topicspark.functions.draws import CounterRng
from topicspark.functions.shared import shared_path
from topicspark.operators import kernels
from topicspark.operators.generate import generate_corpus, match_topics, planted_topics
from topicspark.operators.samplers_sql import StepController
from topicspark.operators.state import check_invariants, doc_topic, flat, topic_totals, word_topic
from topicspark.operators.tokens import build_vocab, encode, size_bounded_blocks
from topicspark.plans.engine import PRESETS, EngineConfig, TopicEngine, block_pass, start, totals_of
from topicspark.plans.recovery import latest, rebuild, snapshot
from topicspark.sources.corpora import corpus

CFG = TopicConfig(topics=6, len_threshold=40, topic_threshold=3)


@pytest.fixture(scope="module")
def docs(spark, sf):
    words = corpus(spark, sf, "items")
    return encode(words, build_vocab(words)).cache()


def test_counts_hold_after_every_epoch_and_likelihood_rises(spark, docs):
    seen = []

    def look(_epoch, state):
        t = flat(state)
        assert check_invariants(t, word_topic(t), doc_topic(t), topic_totals(t)).count() == 0
        seen.append(1)

    engine = TopicEngine(CFG, EngineConfig(sampler="hybrid", blocks=3))
    engine.fit(docs, 3, on_epoch=look)
    ll = [r.loglik for r in engine.history]
    assert len(seen) == 3 and ll[2] > ll[0] and all(r.accepted <= r.proposed for r in engine.history)


@pytest.mark.parametrize("blocks", [1, 7])
def test_frozen_result_does_not_depend_on_blocks(spark, docs, blocks):
    state = start(docs, CFG)
    v, ck = docs.select(F.explode("w").alias("x")).agg(F.count_distinct("x")).first()[0], totals_of(state, 6)
    run = lambda n: {r.doc_id: list(r.z) for r in block_pass(state, state, CFG, "dense", 1, v, ck, n, freeze=True).collect()}
    assert run(blocks) == run(3)


def test_kill_and_resume(spark, docs):
    path = shared_path(spark, "resume")
    whole = TopicEngine(CFG, EngineConfig(sampler="sa_tree", blocks=3))
    final = whole.fit(docs, 3, on_epoch=lambda e, s: snapshot(s, path, e, CFG) if e == 2 else None)
    state, epoch, cfg = latest(spark, path)
    assert (epoch, cfg) == (2, CFG)
    again = TopicEngine(cfg, EngineConfig(sampler="sa_tree", blocks=3)).fit(docs, 1, state=state, first=3)
    z = lambda s: {r.doc_id: list(r.z) for r in s.collect()}
    assert z(again) == z(final)
    cw, _cd, _ck = rebuild(state)
    assert cw.agg(F.sum("n")).first()[0] == flat(state).count()


def test_presets_run(spark, docs):
    assert {"full", "barrier_alias_ps", "mh_ps", "all_off"} <= set(PRESETS)
    for name in ("barrier_alias_ps", "mh_ps"):
        engine = TopicEngine(CFG, PRESETS[name])
        state = engine.fit(docs, 1)
        t = engine.traffic(state, 8).first()
        assert t.entries > 0 and t.pull_bytes > 0 and engine.slices(state, 8, 4).count() == engine.vocab


def test_samplers_meet_at_one_level():
    """All samplers on one corpus end near the same likelihood."""
    rng = np.random.default_rng(0)
    phi = planted_topics(60, 3, 1)
    words, topics = [], []
    for _ in range(40):
        t = rng.dirichlet([0.2] * 3)
        z = rng.choice(3, 40, p=t)
        words.append([int(rng.choice(60, p=phi[k])) for k in z])
        topics.append([int(x) for x in rng.choice(3, 40)])
    cfg, level = TopicConfig(topics=3, alpha=0.2, beta=0.05, len_threshold=20, topic_threshold=2), {}
    for name in ("dense", "sa_tree", "sa_alias", "mh_interleaved", "mh_twopass", "hybrid"):
        b, steps = kernels.block_of(range(40), words, topics, 60, 3), StepController(2, 8)
        for e in range(1, 41):
            args = (steps,) if name in ("mh_twopass", "hybrid") else ()
            getattr(kernels, name)(b, cfg, e, CounterRng(5, "philox"), *args)
        level[name] = kernels.log_joint(b, cfg)
    best = max(level.values())
    assert all(abs(x - best) / abs(best) < 0.03 for x in level.values()), level


def test_planted_topics_come_back(spark):
    rows = generate_corpus(spark, 150, 60, 3, seed=4, alpha=0.15, mean_length=4.0).collect()
    words, cfg = [list(r.w) for r in rows], TopicConfig(topics=3, alpha=0.15, beta=0.05)
    b = kernels.block_of([r.doc_id for r in rows], words, [[int(x) for x in np.random.default_rng(r.doc_id).integers(0, 3, len(r.w))] for r in rows], 60, 3)
    for e in range(1, 31):
        kernels.sa_tree(b, cfg, e, CounterRng(1, "philox"))
    found = np.zeros((3, 60))
    for w, row in b.cw.items():
        found[:, w] = row
    assert match_topics((found + 0.05) / (found + 0.05).sum(axis=1, keepdims=True), planted_topics(60, 3, 4)) < 0.15


def test_operation_counts_follow_the_cost_model():
    rng = np.random.default_rng(2)
    words = [rng.integers(0, 30, n).tolist() for n in (5, 20, 60)]
    topics = [rng.integers(0, 12, len(w)).tolist() for w in words]
    cfg, n = TopicConfig(topics=12), sum(map(len, words))
    make = lambda: kernels.block_of(range(3), words, topics, 30, 12)
    b = make()
    kernels.dense(b, cfg, 1, CounterRng(1, "philox"))
    assert b.ops["traversed"] == n * 12
    b = make()
    kernels.sa_tree(b, cfg, 1, CounterRng(1, "philox"))
    assert b.ops["traversed"] <= sum(len(w) * min(len(w), 12) for w in words) and b.ops["tree_updates"] == 2 * n
    plain = make()
    kernels.sa_tree(plain, cfg, 1, CounterRng(1, "philox"), rows="hash")
    assert plain.ops["traversed"] == n * 12 >= b.ops["traversed"]
    b = make()
    kernels.mh_interleaved(b, cfg, 1, CounterRng(1, "philox"), mh_steps=3)
    assert b.ops["proposals"] == 6 * n == b.proposed


def test_edges(spark):
    with pytest.raises(ValueError):
        TopicConfig(topics=40_000)
    odd = spark.createDataFrame([(1, "a"), (2, ""), (3, None), (4, "same " * 256)], "doc_id long, text string")
    from topicspark.operators.tokens import tokenize

    t = tokenize(odd)
    state = TopicEngine(TopicConfig(topics=1, len_threshold=0, topic_threshold=0), EngineConfig(sampler="hybrid", blocks=2)).fit(encode(t, build_vocab(t)), 1)
    assert {r.doc_id: set(r.z) for r in state.collect()} == {1: {0}, 4: {0}}
    blocks = size_bounded_blocks(t.groupBy("doc_id").agg(F.count("*").alias("length")), 100).collect()
    assert {r.block < 0 for r in blocks if r.doc_id == 4} == {True}


def test_slices_in_flight_keep_every_document(spark, docs):
    engine = TopicEngine(CFG, EngineConfig(sampler="sa_tree", kernel="vector", slices=4, in_flight=2, blocks=2))
    state = engine.fit(docs, 2)
    t = flat(state)
    assert state.count() == docs.count() and check_invariants(t, word_topic(t), doc_topic(t), topic_totals(t)).count() == 0
    assert engine.history[1].loglik > engine.history[0].loglik


@pytest.mark.parametrize("sampler", ["sa_tree", "mh_twopass", "hybrid"])
def test_vector_kernels_follow_the_conditional(sampler):
    """One frozen pass over many copies of a document draws topics by the exact law."""
    from topicspark.operators import vector

    cfg, n = TopicConfig(topics=3, alpha=0.5, beta=0.1), 20_000
    words, topics = [0, 1, 0], [0, 1, 0]
    cw, ck = np.array([[2, 1, 0], [0, 2, 0]]), np.array([2, 4, 3])
    t = vector.Tokens.of(np.arange(n), [words] * n, [topics] * n)
    rows = vector.Rows.of(np.array([0, 1]), [[0, 1], [1]], [[2, 1], [2]], 3)
    if sampler == "sa_tree":
        z = vector.sa_pass(t, rows, ck, 4, cfg, 1)
        first = z[t.pos == 0]
        w = (cw[0] - [1, 0, 0] + 0.1) / (ck - [1, 0, 0] + 0.4) * (np.array([2, 1, 0]) - [1, 0, 0] + 0.5)
        assert np.abs(np.bincount(first, minlength=3) / n - w / w.sum()).max() < 0.012
        return
    draw = vector.WordDraw(rows, ck, 0.1, 0.4)
    got = draw.draw(np.zeros(n, dtype=np.int64), vector.mixed_uniform(1, 1, np.arange(n), np.zeros(n), 0))
    p = (cw[0] + 0.1) / (ck + 0.4)
    assert np.abs(np.bincount(got, minlength=3) / n - p / p.sum()).max() < 0.012
    cand = vector.doc_candidates(t, cfg, 0, 1)[t.pos == 1, 0]
    q = (np.array([2, 1, 0]) + 0.5) / 4.5
    assert np.abs(np.bincount(cand, minlength=3) / n - q).max() < 0.012
