"""Plans a training run must not have, and pruning it must."""

import pytest
from pyspark.sql import functions as F

from topicspark.functions.shared import stored
from topicspark.operators import placement, samplers_sql
from topicspark.operators.state import doc_topic_rows, init_topics, with_counts
from topicspark.operators.tokens import build_vocab, doc_lengths, encode
from topicspark.queries.base import CFG, model
from topicspark.sources.corpora import corpus, table


def plan(df):
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_no_cartesian_and_no_python_in_column_forms(spark, sf):
    text = plan(samplers_sql.dense_epoch(model(spark, sf).counted(), F.col("v"), CFG, 1))
    assert "CartesianProduct" not in text and "Python" not in text and "ArrowEval" not in text


def test_document_counts_do_not_shuffle(spark, sf):
    words = corpus(spark, sf, "items")
    encode(words, build_vocab(words)).write.mode("overwrite").parquet("/tmp/topicspark-shared/plan-docs")
    docs = init_topics(spark.read.parquet("/tmp/topicspark-shared/plan-docs"), CFG)
    assert "Exchange" not in plan(doc_topic_rows(docs))


def test_columns_and_filters_reach_the_scan(spark, sf):
    text = plan(doc_lengths(corpus(spark, sf, "docs")))
    assert "ReadSchema: struct<doc_id:bigint,text:string>" in text
    text = plan(table(spark, sf, "documents").where("doc_id < 10").select("doc_id"))
    assert "PushedFilters: [IsNotNull(doc_id), LessThan(doc_id,10)]" in text


def test_prefix_sum_orders_only_chunks(spark):
    rows = spark.range(100_000).select(F.col("id").alias("word_id"), F.lit(1.0).alias("cost"))
    got = placement.prefix_sum(rows, "word_id", "cost", "run", chunk=1000)
    assert got.where("word_id = 77777").first()["run"] == 77778
    assert "hashpartitioning(_chunk" in plan(got)


def test_routing_is_broadcast(spark):
    words, bounds = spark.range(50).select(F.col("id").alias("word_id")), spark.createDataFrame([(0, 0, 24), (1, 25, 49)], "slice int, lo long, hi long")
    assert "BroadcastNestedLoopJoin" in plan(placement.route_words(words, bounds))


def test_tokens_carry_their_documents_row(spark, sf):
    m = model(spark, sf, "items")
    assert "hashpartitioning(doc_id" not in plan(m.counted())
    rows = lambda t: sorted((r.doc_id, r.pos, r.word_id, r.topic, tuple(r.cw), tuple(r.cd), tuple(r.ck)) for r in t.collect())
    assert rows(m.counted()) == rows(with_counts(m.tokens, CFG.topics))


def test_degrees_group_no_pairs(spark, sf):
    m = model(spark, sf, "items")
    got = placement.document_degrees(m.docs)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, placement.word_degrees(m.tokens).select(*got.columns).collect()))
    assert "hashpartitioning(word_id#" in plan(got) and "doc_id" not in plan(got).split("Exchange", 1)[1].split("Scan")[0]


def test_mixing_bound_reads_the_events(spark, sf):
    from topicspark.queries import all_queries

    assert "events.parquet" in plan(all_queries()["mixing_bound"](spark, sf))


@pytest.mark.parametrize("name", ["time_to_level", "join_asof_epoch", "win_lag_loglik", "mh_step_schedule", "published_speedups"])
def test_histories_read_the_events(spark, sf, name):
    from topicspark.queries import all_queries

    assert "events.parquet" in plan(all_queries()[name](spark, sf))


def test_blocks_are_as_large_as_their_events(spark, tmp_path):
    from topicspark.queries import all_queries

    events = [(0, 5), (1, 3), (13, 3), (2, 1)]
    spark.createDataFrame([(u,) for u, n in events for _ in range(n)] + [(None,)], "user_id long").write.parquet(f"{tmp_path}/events.parquet")
    blocks = [(i, {0: 5, 1: 6, 2: 1}.get(i, 0), [i % 3, (i * 2 + 1) % 3]) for i in range(12)]
    assert [tuple(r) for r in all_queries()["block_assignment"](spark, str(tmp_path)).collect()] == placement.assign_blocks(blocks, 3, 4)


def test_generated_documents_have_the_given_lengths(spark, sf):
    import numpy as np

    from topicspark.operators.generate import generate_corpus, planted_topics
    from topicspark.queries import all_queries

    want = {r.doc_id: r.length for r in doc_lengths(corpus(spark, sf, "docs")).collect()}
    assert {r.doc_id: len(r.w) for r in all_queries()["generated_corpus"](spark, sf).collect() if r.w} == want
    # whole documents at once draw what one word after the other drew
    rows, topics = generate_corpus(spark, 5, 40, 3, seed=9).collect(), planted_topics(40, 3, 9)
    for r in rows:
        rng = np.random.default_rng([9, r.doc_id])
        n = max(1, int(rng.lognormal(4.0, 0.8)))
        z = rng.choice(3, n, p=rng.dirichlet(np.full(3, 0.1)))
        assert r.z == z.tolist() and r.w == [int(rng.choice(40, p=topics[k])) for k in z]


def test_speedups_of_published_seconds(spark):
    from topicspark.operators.quality import speedups

    times = dict(zip(("sa_tree", "sa_alias", "mh_interleaved", "mh_twopass", "hybrid"), (2489.0, 2865.0, 11024.0, 4400.0, 2322.0)))
    rows = speedups(spark.createDataFrame([("PUBMED", 1, s, t) for s, t in times.items()], "corpus string, topics int, sampler string, seconds double")).collect()
    assert all(abs(r.against_own - times[r.sampler] / 2322) < 1e-12 and abs(r.best_single - 2489 / 2322) < 1e-12 for r in rows)


def test_documents_are_encoded_where_they_are(spark, sf):
    """No token meets its word or its document in a shuffle; texts under one id are still one document."""
    from topicspark.operators import tokens as T

    rows = [(1, ["b", "a", "b"]), (2, []), (3, None), (4, ["é", "a", "x"]), (5, ["x"])]
    lists = spark.createDataFrame(rows, "doc_id long, words array<string>").repartition(2)
    vocab = T.vocab_of_lists(lists)
    assert sorted(map(tuple, vocab.collect())) == [("a", 0, 2, 2), ("b", 1, 2, 1), ("x", 2, 2, 2), ("é", 3, 1, 1)]
    got = T.encode_lists(lists, vocab.where("word <> 'x'"))
    assert sorted((r.doc_id, r.w) for r in got.collect()) == [(1, [1, 0, 1]), (4, [3, 0])]
    assert "hashpartitioning" not in plan(got)
    assert T.single_ids(lists) and not T.single_ids(lists.unionByName(lists)) and not T.single_ids(lists.withColumn("doc_id", F.expr("nullif(doc_id, 1)")))


def test_models_group_documents_of_one_id(spark, tmp_path):
    spark.createDataFrame([(1, "a b"), (1, "c"), (2, "b")], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert sorted((r.doc_id, len(r.w)) for r in model(spark, str(tmp_path)).docs.collect()) == [(1, 3), (2, 1)]


def test_counts_are_not_grouped_by_distinct_keys(spark, sf):
    from topicspark.queries import all_queries

    assert "distinct" not in plan(all_queries()["count_identities"](spark, sf))
    perplexity = plan(all_queries()["perplexity"](spark, sf))
    assert "hashpartitioning(doc_id" not in perplexity


def test_bound_of_the_builtin_model_without_its_own_pass(spark):
    """From transform's mixtures, as the model's logLikelihood gives it with a topic matrix exponentiated for every document."""
    from pyspark.ml.clustering import LDA

    from topicspark.plans.baselines import count_vectors, variational_bound

    docs = spark.createDataFrame([(i, [(7 * i + j * j) % 40 + 40 * (i % 3) for j in range(i % 30)]) for i in range(90)], "doc_id long, w array<int>")
    rows = count_vectors(docs, 120).cache()
    fitted = LDA(k=4, maxIter=2, seed=42, optimizer="online", subsamplingRate=0.5).fit(rows)
    bound, tokens = variational_bound(fitted, rows, 0.25)
    assert tokens == sum(i % 30 for i in range(90))
    assert abs(bound - fitted.logLikelihood(rows)) <= 1e-4 * abs(bound)
    assert abs(-bound / tokens - fitted.logPerplexity(rows)) <= 1e-4 * abs(bound / tokens)


def test_a_large_vocabulary_goes_as_keys(spark, monkeypatch):
    """Beyond the words that go as text too, no token is shuffled; without keys a join gives the same."""
    from topicspark.operators import tokens as T

    rows = [(1, ["b", "a", "b"]), (2, []), (3, None), (4, ["é", "a", "x"]), (5, ["x"])]
    lists = spark.createDataFrame(rows, "doc_id long, words array<string>").repartition(2)
    vocab = stored(T.vocab_of_lists(lists), "keys-test")
    monkeypatch.setattr(T, "BROADCAST_WORDS", 1)
    got = T.encode_lists(lists, vocab, closed=True)
    want = [(1, [1, 0, 1]), (4, [3, 0, 2]), (5, [2])]
    assert sorted((r.doc_id, r.w) for r in got.collect()) == want and "hashpartitioning" not in plan(got)
    monkeypatch.setattr(T, "keyed_vocab", lambda _vocab: None)
    assert sorted((r.doc_id, r.w) for r in T.encode_lists(lists, vocab, closed=True).collect()) == want


def test_initial_topics_of_arrays_equal_the_column(spark):
    from topicspark.functions.draws import initial_topic

    docs = spark.createDataFrame([(7, [1] * 120), (-3, [2, 3]), (None, [4, 5]), (10**12, []), (9, [1])], "doc_id long, w array<int>")
    want = docs.select("doc_id", F.transform("w", lambda x, i: initial_topic(CFG.seed, F.col("doc_id"), i, CFG.topics).cast("short")).alias("z"))
    assert sorted(map(str, init_topics(docs, CFG).select("doc_id", "z").collect())) == sorted(map(str, want.collect()))


def test_a_full_scan_with_held_rows_shuffles_no_token(spark, sf):
    from topicspark.operators.state import held_rows
    from topicspark.plans.engine import dense_counts

    m = model(spark, sf, "items")
    v = m.vocab.count()
    got = dense_counts(m.docs, held_rows(m.cw, CFG.topics, v), CFG, v, 1)
    want = samplers_sql.dense_epoch(m.counted(), F.col("v"), CFG, 1).groupBy("word_id", F.col("new_topic").alias("topic")).agg(F.count("*").alias("m"))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    assert "Join" not in plan(got) and "Generate" not in plan(got)


def test_fold_in_with_held_rows_shuffles_no_token(spark):
    from topicspark.operators import tokens as T
    from topicspark.operators.state import held_rows
    from topicspark.streaming.streams import fold_in_held

    texts = spark.createDataFrame([(1, "b a b"), (2, ""), (3, None), (4, "a c unseen")], "doc_id long, text string")
    vocab = stored(spark.createDataFrame([("a", 0), ("b", 1), ("c", 2)], "word string, word_id int"), "fold-test")
    rows = held_rows(spark.createDataFrame([(0, 1, 2), (1, 0, 2), (2, 3, 1)], "word_id int, topic int, n long"), CFG.topics, 3)
    got = fold_in_held(texts, T.keyed_vocab(vocab), rows, 3, CFG)
    assert sorted((r.doc_id, r.pos, r.word) for r in got.collect()) == [(1, 0, "b"), (1, 1, "a"), (1, 2, "b"), (4, 0, "a"), (4, 1, "c")]
    assert "Exchange" not in plan(got.where("topic >= 0")) and "Join" not in plan(got)


def _rows(df):
    return sorted(map(tuple, df.collect()))


def test_the_sparsity_aware_pass_with_held_rows_shuffles_no_token(spark, sf):
    """F5 F6: masses and topics of the column form, from documents that stay where they are."""
    m = model(spark, sf, "items")
    for of in (lambda counted: samplers_sql.sa_masses(counted, F.col("v"), CFG).select("doc_id", "pos", "word_id", "topic", "doc_mass", "prior_mass"), lambda counted: samplers_sql.sa_tree_epoch(counted, F.col("v"), CFG, 1)):
        got = of(m.held())
        assert "Exchange" not in plan(got)
        assert _rows(got) == _rows(of(m.counted()))


def test_documents_without_id_are_not_held(spark):
    from topicspark.operators.state import held_docs

    docs = spark.createDataFrame([(None, [0, 1], [0, 1]), (7, [1], [2])], "doc_id long, w array<int>, z array<int>")
    counts = spark.createDataFrame([(0, 0, 1), (1, 1, 1), (1, 2, 1)], "word_id int, topic int, n long")
    assert held_docs(docs, counts, CFG.topics, 2) is None
    assert held_docs(docs.where("doc_id = 7"), counts, CFG.topics, 2).rows.totals[:3].tolist() == [1, 1, 1]


def test_both_sides_of_an_exchange_with_held_rows(spark, sf):
    """F1 F2: words of each side once, words of no side not at all, no token shuffled."""
    from topicspark.operators import exchange

    m = model(spark, sf, "items")
    v = m.vocab.count()
    sides = m.vocab.where("word_id % 5 > 0").select("word_id", F.when(F.col("word_id") % 2 == 0, "push").otherwise("pull").alias("side"))
    got = exchange.exchange_epoch(m.docs, v, CFG, 1, sides)
    assert "Exchange" not in plan(got)
    want = samplers_sql.sa_tree_epoch(m.counted(), F.col("v"), CFG, 1)
    assert _rows(got) == _rows(want.where("word_id % 5 > 0"))
    assert _rows(exchange.exchange_epoch(m.docs, v, CFG, 1)) == _rows(want)
    parts = [_rows(exchange.sample_words(m.docs, F.lit(v), CFG, 1, sides, side, v)) for side in ("pull", "push")]
    assert sorted(sum(parts, [])) == sorted(_rows(got))


def test_words_of_all_documents_are_summed_before_their_shuffle(spark, sf):
    """vocabulary and count rows from a row a word and step, not a row a token."""
    from topicspark.operators import tokens as T
    from topicspark.operators.state import word_topic, word_topic_of_docs

    m = model(spark, sf, "items")
    got = word_topic_of_docs(m.docs, CFG.topics)
    assert _rows(got) == _rows(word_topic(m.tokens))
    assert "Generate" not in plan(got) and "Generate" not in plan(placement.document_degrees(m.docs))
    lists = spark.createDataFrame([(1, ["b", "a", "b", None]), (2, []), (3, None)], "doc_id long, words array<string>")
    assert _rows(T.vocab_of_lists(lists).where("word is not null").select("word", "d_w", "df")) == [("a", 1, 1), ("b", 2, 1)]
