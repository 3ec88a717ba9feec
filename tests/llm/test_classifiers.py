import math
from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from topicspark.llm import langid, mlm, ngrams, quality
from topicspark.llm.common import crc_mod, table

SF = "/root/testdata/sf0.01"


def test_language_held_out_accuracy(spark):
    docs = table(spark, SF, "documents").withColumn("held_out", crc_mod("doc_id", 4) == 2)
    model = langid.train(docs.where("not held_out"))
    got = langid.identify(docs, model).where("held_out").select((F.col("lang") == F.col("lang_pred")).cast("int").alias("ok"), "score").toPandas()
    assert got["ok"].mean() > 0.97 and got["score"].between(0, 1).all()
    assert (model.weights == 0).mean() > 0.3  # the first penalty keeps weights out


def test_language_odd_cases(spark, odd, empty):
    model = langid.train(odd)
    got = langid.identify(odd, model).collect()
    assert len(got) == odd.count()
    for r in got:
        letters = r.text is not None and any(c.isalpha() for c in r.text)
        assert (r.lang_pred in ("en", "de")) == letters and (r.lang_pred == "und") == (not letters) and 0 <= r.score <= 1
    nothing = langid.train(odd.where("false"))
    assert {r.lang_pred for r in langid.identify(odd, nothing).collect()} == {"und"}
    assert langid.identify(empty, model).count() == 0


def test_temperature_is_calibrated():
    rng = np.random.default_rng(3)
    logits = rng.normal(size=(4000, 3)) * 2
    labels = np.array([rng.choice(3, p=langid.softmax(x)) for x in logits])
    assert abs(langid.fit_temperature(logits * 5, labels) - 5) < 0.6


def test_sample_is_bounded_and_spread(spark):
    keys = spark.range(5000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 10 == 0, "b").otherwise("a").alias("lang"))
    got = dict(ngrams.bounded_sample(keys, "lang", 100).groupBy("lang").count().collect())
    assert got == {"a": 100, "b": 100}


def test_quality_held_out(spark):
    docs = table(spark, SF, "documents").withColumn("held_out", crc_mod("doc_id", 3) == 1)
    labels = table(spark, SF, "labels")
    model = quality.train(docs, labels.where(crc_mod("doc_id", 3) != 1))
    got = quality.score(docs.where("held_out"), model).join(labels, "doc_id").toPandas()
    pos, neg = got[got.quality == 1].score.to_numpy(), got[got.quality == 0].score.to_numpy()
    auc = (pos[:, None] > neg[None, :]).mean() + 0.5 * (pos[:, None] == neg[None, :]).mean()
    assert auc > 0.95 and (got.predicted == got.quality).mean() > 0.95


def test_quality_votes_equal_brute_force(spark, odd, empty):
    labels = spark.createDataFrame([(i, i % 2) for i in range(0, 24)] + [(25, None)], "doc_id long, quality int")
    model = quality.train(odd, labels)
    texts = [r.text for r in odd.collect()]
    v = model.embed(texts)
    want = []
    for x in v:
        sims = [float(x @ y) for y in model.vectors]
        top = sorted(range(len(sims)), key=lambda i: -sims[i])[: model.cfg.neighbours]
        w = np.array([max(sims[i], 0) for i in top])
        want.append(float((w * model.labels[top]).sum() / w.sum()) if w.sum() > 1e-9 else float(model.labels.mean()))
    assert np.allclose(model.scores(texts), want, atol=1e-5)
    none = quality.train(odd, labels.where("false"))
    assert {r.score for r in quality.score(odd, none).collect()} == {0.5}
    assert quality.score(empty, model).count() == 0


def test_letters_are_what_isalpha_says(spark):
    rows = [(1, "½ ² Ⅷ 12 _"), (2, "the words"), (3, "мир"), (4, "日本"), (5, "ª"), (6, "123 é")]
    odd = spark.createDataFrame([(i, t, "en") for i, t in rows] + [(7, "ein Satz", "de")], "doc_id long, text string, lang string")
    got = {r.doc_id: r.lang_pred for r in langid.identify(odd, langid.train(odd)).collect()}
    assert {i for i, x in got.items() if x == "und"} == {1} | {i for i, t in rows if not any(c.isalpha() for c in t)}


def test_language_predictions_equal_brute_force(spark, odd):
    """Scores of every text from the model's own weights, term by term."""
    model = langid.train(odd)
    grams = ngrams.NGrams(model.cfg.bits, model.cfg.orders, True)
    for r in langid.identify(odd.select("doc_id", "text"), model).collect():
        if r.lang_pred == "und":
            continue
        at, n = grams.counts(r.text)
        w = [math.log1p(int(c)) * float(model.idf[f]) for f, c in zip(at, n)]
        size = math.sqrt(sum(x * x for x in w))
        z = [sum(x / size * float(model.weights[f, k]) for f, x in zip(at, w)) / model.temperature for k in range(len(model.languages))]
        p = [math.exp(x - max(z)) for x in z]
        k = max(range(len(p)), key=p.__getitem__)
        assert r.lang_pred == model.languages[k] and abs(r.score - p[k] / sum(p)) < 1e-4


MLM = mlm.MlmConfig(least_bits=6, most_bits=8, classes=4, members=4, hidden=5, batch=64, shard_words=300)


def test_masked_likelihood_against_brute_force(spark, odd):
    """The whole query: counts, slots, shards, training and the score of each word, from plain loops over the texts."""
    rows = [(r.doc_id, r.w) for r in odd.select("doc_id", mlm.hashed_words(F.coalesce("text", F.lit(""))).alias("w")).collect()]
    got = mlm.pseudo_likelihood(odd, MLM).collect()
    counts = Counter(h & 0xFFFFFFFF for _i, w in rows for h in w)
    bits = min(8, max(6, (4 * len(counts)).bit_length()))
    by_bucket = Counter()
    for h, n in counts.items():
        by_bucket[h >> (32 - bits)] += n
    ranked = sorted(range(1 << bits), key=lambda b: (-by_bucket[b], b))[:12]
    slot = {b: ranked.index(b) if b in ranked else 12 + b % 4 for b in range(1 << bits)}
    total = Counter()
    for b, n in by_bucket.items():
        total[slot[b]] += n
    keyed = odd.select("doc_id", mlm.hashed_words(F.coalesce("text", F.lit(""))).alias("w")).withColumn("row", F.xxhash64("w"))
    shards = max(1, -(-sum(counts.values()) // 300))
    parts = {}
    for r in keyed.withColumn("shard", F.pmod(F.xxhash64("doc_id", "row"), F.lit(shards))).collect():
        parts.setdefault(r.shard, []).append(r)
    slots_of = lambda w: [slot[(h & 0xFFFFFFFF) >> (32 - bits)] for h in w]
    start = mlm.Network.start(MLM, np.array([float(total[s]) for s in range(16)])).flat
    sums, seen = np.zeros(len(start)), 0
    for docs in parts.values():
        context, target = [], []
        for r in sorted(docs, key=lambda r: (r.doc_id is None, r.doc_id or 0, r.row)):
            s = slots_of(r.w)
            for i, x in enumerate(s):
                context.append([s[j] if 0 <= j < len(s) else 16 for j in (i - 2, i - 1, i + 1, i + 2)]), target.append(x)
        net = mlm.Network(MLM, start)
        for lo in range(0, len(target), 64):
            net.learn(np.array(context[lo : lo + 64], np.int16), np.array(target[lo : lo + 64], np.int16))
        sums, seen = sums + net.flat.astype(np.float64) * len(target), seen + len(target)
    vectors, hidden, bias, v, c, u, d = mlm.Network(MLM, (sums / seen).astype(np.float32)).parts
    want = []
    for doc, w in rows:
        s, score = slots_of(w), 0.0
        for i, x in enumerate(s):
            near = np.concatenate([vectors[s[j] if 0 <= j < len(s) else 16] for j in (i - 2, i - 1, i + 1, i + 2)])
            h = np.tanh(near @ hidden + bias)
            for z, k in ((h @ v + c, x // 4), (h @ u[x // 4] + d[x // 4], x % 4)):
                score += float(z[k] - np.log(np.exp(z).sum()))
            b = (w[i] & 0xFFFFFFFF) >> (32 - bits)
            score += math.log(by_bucket[b] / total[x])
        want.append((doc is None, doc or 0, len(w), score))
    have = sorted((r.doc_id is None, r.doc_id or 0, r.n_words, r.log_likelihood) for r in got)
    for a, b in zip(have, sorted(want), strict=True):
        assert a[:3] == b[:3] and abs(a[3] - b[3]) <= 2e-3 * max(1.0, abs(b[3]))
    assert all((r.n_words == 0) == (r.mean_log_likelihood is None) for r in got)


def test_masked_likelihood_does_not_hang_on_partitions(spark, odd, empty):
    one = sorted((str(r.doc_id), r.n_words, r.log_likelihood) for r in mlm.pseudo_likelihood(odd.repartition(1), MLM).collect())
    many = sorted((str(r.doc_id), r.n_words, r.log_likelihood) for r in mlm.pseudo_likelihood(odd.repartition(7), MLM).collect())
    assert all(a[:2] == b[:2] and abs(a[2] - b[2]) <= 1e-4 * max(1, abs(a[2])) for a, b in zip(one, many, strict=True))
    assert mlm.pseudo_likelihood(empty).count() == 0


def test_training_beats_frequencies(spark):
    """The trained network against the frequencies of classes and members that it starts from."""
    docs = table(spark, SF, "documents").select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    cfg = mlm.MlmConfig(shard_words=1 << 30, batch=512)
    words = docs.select("doc_id", mlm.hashed_words(F.col("text")).alias("w")).withColumn("row", F.xxhash64("w"))
    lex, flat = mlm.train(words.cache(), cfg)
    start = mlm.Network.start(cfg, lex.slot_counts)
    hashes = [np.array(r.w, dtype=np.int32) for r in words.select("w").limit(40).collect()]
    sizes = np.array([len(h) for h in hashes])
    slots = lex.slot_of[lex.buckets(np.concatenate(hashes))]
    context = start.contexts(slots, np.cumsum(sizes) - sizes, sizes)
    assert mlm.Network(cfg, flat).log_probabilities(context, slots).mean() > start.log_probabilities(context, slots).mean() + 0.03


def test_a_batch_steps_each_part_once(monkeypatch):
    """Output of all classes is stepped together, by the same numbers as plain softmaxes give; large outputs are shifted."""
    steps, step = [], mlm.Network._step
    monkeypatch.setattr(mlm.Network, "_step", lambda net, part, *more: (steps.append(part), step(net, part, *more))[1])
    net = mlm.Network.start(MLM, np.arange(16.0))
    context = np.arange(48, dtype=np.int16).reshape(12, 4) % 17
    net.learn(context, (np.arange(12, dtype=np.int16) * 5) % 16)
    assert sorted(steps) == list(range(7))
    net.parts[3] *= 1e4
    vectors, hidden, bias, v, c, u, d = (p.astype(np.float64) for p in net.parts)
    h = np.tanh(vectors[context].reshape(12, -1) @ hidden + bias)
    assert np.abs(h @ v + c).max() > 2 * mlm.PLAIN
    ln = lambda z, k: z[k] - z.max() - np.log(np.exp(z - z.max()).sum())
    want = [ln(x @ v + c, t // 4) + ln(x @ u[t // 4] + d[t // 4], t % 4) for x, t in zip(h, range(12), strict=True)]
    np.testing.assert_allclose(net.log_probabilities(context, np.arange(12, dtype=np.int16)), want, rtol=1e-3, atol=1e-3)
