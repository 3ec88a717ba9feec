"""The exchange between workers and servers, word slices, placement and codec inside the engine's epoch."""

import dataclasses

import numpy as np
import pytest
from pyspark.sql import functions as F

from topicspark.config import TopicConfig
from topicspark.functions.shared import shared_path
from topicspark.operators.encoding import decode_table, encode_row, encode_table
from topicspark.operators.nearest import nearest
from topicspark.operators.state import check_invariants, doc_topic, flat, topic_totals, word_topic
from topicspark.operators.tokens import build_vocab, encode
from topicspark.plans.engine import PRESETS, EngineConfig, PosteriorMean, TopicEngine, start
from topicspark.plans.exchange_pass import bitmap, bytes_moved
from topicspark.plans.meter import metered
from topicspark.plans.recovery import resume, snapshot
from topicspark.sources.corpora import corpus

CFG = TopicConfig(topics=6, len_threshold=40, topic_threshold=3)


@pytest.fixture(scope="module")
def docs(spark, sf):
    words = corpus(spark, sf, "items")
    return encode(words, build_vocab(words)).cache()


def topics_of(state):
    return {r.doc_id: list(r.z) for r in state.collect()}


def test_where_a_token_is_sampled_changes_nothing(spark, docs):
    plain = topics_of(TopicEngine(CFG, EngineConfig(sampler="sa_tree", kernel="vector", blocks=3)).fit(docs, 2))
    for options in ({"exchange": "asymmetric"}, {"exchange": "asymmetric", "placement": "range_hash", "codec": "csr"}, {"placement": "skew", "codec": "compact"}):
        engine = TopicEngine(CFG, EngineConfig(sampler="sa_tree", kernel="vector", blocks=3, **options))
        assert topics_of(engine.fit(docs, 2)) == plain


def test_servers_work_in_parts(spark):
    """No task of a server grows with the corpus: what is asked for and sent is dealt by word and by document, with the same topics and bytes."""
    docs, cfg = spark.createDataFrame([(i, [(7 * i + 11 * j) % 30 for j in range(4)]) for i in range(200)], "doc_id long, w array<int>"), TopicConfig(topics=50)
    options = {"sampler": "sa_tree", "kernel": "vector", "blocks": 40, "exchange": "asymmetric", "placement": "skew", "codec": "compact", "servers": 2}
    whole, parts = (TopicEngine(cfg, EngineConfig(block_tokens=n, **options)) for n in (500_000, 100))
    assert topics_of(parts.fit(docs, 1)) == topics_of(whole.fit(docs, 1))
    assert (whole.parts, parts.parts) == (1, 4)
    state, ex = start(docs, cfg), parts.exchange()
    assert bytes_moved(state, state, ex).first() == bytes_moved(state, state, whole.exchange()).first()
    placed, pushing = state.withColumn("block", F.lit(0)), parts.exchange(pushed=True)
    for rows, key in ((pushing.messages(placed), F.xxhash64("doc_id")), (ex.requests(placed), F.col("word_id"))):
        sizes = [r["count"] for r in rows.groupBy("server", F.pmod(key, F.lit(ex.parts))).count().collect()]
        assert max(sizes) < max(r["count"] for r in rows.groupBy("server").count().collect())


@pytest.mark.parametrize("sampler,kernel", [("mh_twopass", "vector"), ("sa_alias", "sequential")])
def test_rows_reach_their_blocks_over_many_partitions(spark, docs, sampler, kernel):
    before = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    try:
        spark.conf.set("spark.sql.shuffle.partitions", "7")
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
        plain, sent = (topics_of(TopicEngine(CFG, EngineConfig(sampler=sampler, kernel=kernel, blocks=5, **o)).fit(docs, 1)) for o in ({}, {"placement": "skew", "codec": "compact"}))
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    assert sent == plain


def test_presets_differ_and_keep_the_counts(spark, docs):
    assert len({dataclasses.astuple(e) for e in PRESETS.values()}) == len(PRESETS)
    for name in ("full", "lesion_no_slices", "all_off"):
        t = flat(TopicEngine(CFG, PRESETS[name]).fit(docs, 1))
        assert check_invariants(t, word_topic(t), doc_topic(t), topic_totals(t)).count() == 0


@pytest.mark.parametrize("options", [{"sampler": "sa_alias", "slices": 4}, {"sampler": "mh_twopass", "exchange": "asymmetric", "kernel": "vector"}, {"sampler": "sa_tree", "slices": 2}, {"sampler": "dense", "kernel": "vector"}, {"codec": "zip"}, {"placement": "random"}])
def test_options_without_effect_raise(options):
    with pytest.raises(ValueError):
        EngineConfig(**options)


def test_pushing_moves_fewer_bytes_on_baskets(spark, sf):
    words = corpus(spark, sf, "baskets")
    cfg = TopicConfig(topics=1000, topic_threshold=999)
    state = start(encode(words, build_vocab(words)), cfg).cache()
    moved = {}
    for exchange, codec in (("symmetric", "csr"), ("symmetric", "compact"), ("asymmetric", "compact")):
        engine = TopicEngine(cfg, EngineConfig(sampler="sa_tree", kernel="vector", blocks=64, exchange=exchange, placement="skew", codec=codec))
        engine.prepare(state)
        r = bytes_moved(state, state, engine.exchange(pushed=True)).first()
        moved[exchange, codec] = r.bytes_pulled + r.bytes_pushed
    assert moved["symmetric", "compact"] < moved["symmetric", "csr"]
    assert moved["asymmetric", "compact"] <= moved["symmetric", "compact"]


def test_tables_of_rows_encode_like_single_rows():
    rng, rows = np.random.default_rng(0), []
    for n in (0, 1, 5, 300, 299, 40):
        rows.append((np.sort(rng.choice(300, n, replace=False)), rng.choice([1, 200, 255, 256, 70_000], n)))
    sizes, ks, ns = np.array([len(k) for k, _ in rows]), np.concatenate([k for k, _ in rows]), np.concatenate([v for _, v in rows])
    for compact in (True, False):
        made = encode_table(sizes, ks, ns, 300, compact)
        back = decode_table(made, 300, compact)
        assert all((a == b).all() for a, b in zip(back, (sizes, ks, ns)))
        if compact:
            assert [x.as_py() for x in made] == [encode_row(k, v, 300) for k, v in rows]


def test_bitmap_of_words(spark):
    bits = bitmap(spark.createDataFrame([(0,), (63,), (64,), (200,)], "word_id int"), 201)
    assert [w for w in range(201) if int(bits[w >> 6]) >> (w & 63) & 1] == [0, 63, 64, 200]


def test_resume_with_steps_and_settings(spark, docs):
    path, settings = shared_path(spark, "resume-hybrid"), EngineConfig(sampler="hybrid", kernel="vector", exchange="asymmetric", placement="skew", codec="compact", blocks=3)
    whole = TopicEngine(CFG, settings)
    final = whole.fit(docs, 3, on_epoch=lambda e, s: snapshot(s, path, e, CFG, whole) if e == 2 else None)
    engine, state, epoch = resume(spark, path)
    assert epoch == 3 and engine.engine == settings and engine.sizes is not None
    assert topics_of(engine.fit(docs, 1, state=state, first=epoch)) == topics_of(final)


def test_posterior_means(spark, docs):
    mean, states = PosteriorMean(CFG, burn_in=1, thin=2), {}

    def look(epoch, state):
        states[epoch] = topics_of(state)
        mean(epoch, state)

    TopicEngine(CFG, EngineConfig(sampler="sa_tree", kernel="vector", blocks=2)).fit(docs, 4, on_epoch=look)
    assert mean.samples == 2
    p = {}
    for r in mean.token_topics().collect():
        p.setdefault((r.doc_id, r.pos), {})[r.topic] = r.p
    for (doc, pos), law in p.items():
        assert abs(sum(law.values()) - 1) < 1e-9 and set(law) == {states[2][doc][pos], states[4][doc][pos]}
    doc = next(iter(states[2]))
    n = len(states[2][doc])
    theta = {r.topic: r.theta for r in mean.theta().where(F.col("doc_id") == doc).collect()}
    for k, got in theta.items():
        want = np.mean([(states[e][doc].count(k) + CFG.a) / (n + 6 * CFG.a) for e in (2, 4)])
        assert abs(got - want) < 1e-9


def test_meter_sees_a_shuffle(spark):
    with metered(spark) as got:
        spark.range(10_000).repartition(4, "id").write.format("noop").mode("overwrite").save()
    assert got[0].shuffle_write > 0 and got[0].tasks > 0


def test_nearest_equals_brute_force(spark):
    rng = np.random.default_rng(1)
    v = np.round(rng.standard_normal((60, 4)), 1)
    rows = spark.createDataFrame([(i, v[i].tolist()) for i in range(60)], "id long, v array<double>").repartition(5)
    got = {(r.q, r.r): r.id for r in nearest(rows, F.col("id") % 7 == 0, 3, block=4).collect()}
    for q in range(0, 60, 7):
        s = np.round(v @ v[q], 9)
        order = [i for i in sorted(range(60), key=lambda i: (-s[i], i)) if i != q][:3]
        assert [got[q, r] for r in (1, 2, 3)] == order
