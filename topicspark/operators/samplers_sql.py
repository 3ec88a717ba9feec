"""Samplers in their bulk-synchronous form: columns only, counts frozen for the pass.

Every draw is counter-based, so each pass has an exact SQL oracle and does not depend on where a token
is sampled. The input is a token table with its count rows (`state.with_counts`). The sparsity-aware pass
also takes documents whose words' rows the tasks hold (`state.HeldDocs`): the same weights and draws by whole
arrays, and no token is shuffled.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import TopicConfig
from ..functions.draws import uniform
from ..functions.special import steps_for
from . import vector
from .state import WRITTEN_OUT, HeldDocs, in_steps, laid_out_tokens, written


def _topics(k: int) -> Column:
    return F.sequence(F.lit(0), F.lit(k - 1))


def _by_topic(topics: int, of) -> Column:
    """An array of of(k) for every topic; few are written out, so that they are compiled."""
    return written([of(F.lit(k)) for k in range(topics)]) if topics <= WRITTEN_OUT else F.transform(_topics(topics), of)


def _less_own(n: Column, k: Column, own: Column, count: int) -> Column:
    return n - F.when(k == own, F.lit(count)).otherwise(F.lit(0))


def phi_weight(cw: Column, ck: Column, vocab: Column, cfg: TopicConfig) -> Column:
    return (cw + cfg.beta) / (ck + vocab * cfg.beta)


def conditional(topic: str = "topic", cfg: TopicConfig | None = None, vocab: Column | None = None) -> Column:
    """All K weights of a token's conditional, its own occurrence taken out of the counts."""
    own = F.col(topic)
    part = lambda name, k: _less_own(F.get(F.col(name), k), k, own, 1)
    return _by_topic(cfg.topics, lambda k: phi_weight(part("cw", k), part("ck", k), vocab, cfg) * (part("cd", k) + cfg.a))


def running_total(weights: Column) -> Column:
    return F.aggregate(weights, F.lit(0.0), lambda s, x: s + x)


def running_sums(rows: DataFrame, weights: str, name: str, topics: int) -> DataFrame:
    """rows with the running sums of an array column of `topics` weights."""
    if topics > WRITTEN_OUT:
        more = F.aggregate(weights, F.array().cast("array<double>"), lambda s, x: F.concat(s, F.array(F.coalesce(F.get(s, F.size(s) - 1), F.lit(0.0)) + x)))
        return rows.withColumn(name, more)
    sums = [F.lit(0.0) + F.get(weights, F.lit(0))]
    for k in range(1, topics):
        sums.append(sums[-1] + F.get(weights, F.lit(k)))
    return rows.withColumn(name, written(sums))


def first_sum(sums: str, target: Column, topics: int) -> Column:
    """The least index whose running sum reaches target; -1 if none does."""
    if topics > WRITTEN_OUT:
        return F.coalesce(F.get(F.filter(_topics(topics), lambda k: F.get(sums, k) >= target), F.lit(0)), F.lit(-1))
    out = F.when(F.get(sums, F.lit(0)) >= target, F.lit(0))
    for k in range(1, topics):
        out = out.when(F.get(sums, F.lit(k)) >= target, F.lit(k))
    return out.otherwise(F.lit(-1))


def first_reaching(weights: Column, target: Column) -> Column:
    """The same from the weights."""
    start = F.struct(F.lit(0.0).alias("s"), F.lit(0).alias("i"), F.lit(-1).alias("pick"))
    step = lambda t, x: F.struct((t["s"] + x).alias("s"), (t["i"] + 1).alias("i"), F.when((t["pick"] < 0) & (t["s"] + x >= target), t["i"]).otherwise(t["pick"]).alias("pick"))
    return F.aggregate(weights, start, step, lambda t: t["pick"])


def dense_epoch(counted: DataFrame, vocab: Column, cfg: TopicConfig, epoch: int) -> DataFrame:
    """Full scan: (doc_id, pos, word_id, topic, new_topic)."""
    rows = counted.withColumn("weights", conditional("topic", cfg, vocab))
    rows = running_sums(rows.select("doc_id", "pos", "word_id", "topic", "weights"), "weights", "sums", cfg.topics)
    rows = rows.withColumn("target", uniform(cfg.seed, epoch, F.col("doc_id"), F.col("pos"), 0) * F.get("sums", F.lit(cfg.topics - 1)) * (1 - 1e-15))
    return rows.select("doc_id", "pos", "word_id", "topic", first_sum("sums", F.col("target"), cfg.topics).alias("new_topic"))


def _held_sums(held: HeldDocs, cfg: TopicConfig, columns: str, of) -> DataFrame:
    """Rows of (doc_id, pos, word_id, topic, *columns), columns by of(tokens, some of them, their running sums of both parts)."""
    sent, vocab = held.docs.sparkSession.sparkContext.broadcast((held.rows, held.words)), held.vocab
    names = ["doc_id", "pos", "word_id", "topic", *[c.split()[0] for c in columns.split(", ")]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, words = sent.value
        for b in in_steps(batches, "w"):
            t = laid_out_tokens(pa.Table.from_batches([b]))
            for at, doc, prior in vector.sa_sums(t, rows, vocab, cfg, None if words is None else np.flatnonzero(words[t.word])):
                fixed = [t.doc[at], t.pos[at].astype(np.int32), t.word[at].astype(np.int32), t.topic[at].astype(np.int32)]
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (*fixed, *of(t, at, doc, prior))], names)

    return held.docs.select(F.col("doc_id").cast("long").alias("doc_id"), "w", "z").mapInArrow(run, f"doc_id long, pos int, word_id int, topic int, {columns}")


def sa_masses(counted: DataFrame | HeldDocs, vocab: Column, cfg: TopicConfig) -> DataFrame:
    """The two parts of the conditional's total: over the document's topics, and of the prior.

    Weights of all topics are kept with their running sums; a topic that the document lacks weighs nothing in its part.
    """
    if isinstance(counted, HeldDocs):
        return _held_sums(counted, cfg, "doc_mass double, prior_mass double", lambda t, at, doc, prior: (doc[-1], prior[-1]))
    own = F.col("topic")
    part = lambda name, k: _less_own(F.get(F.col(name), k), k, own, 1)
    rows = counted.withColumn("phi", _by_topic(cfg.topics, lambda k: phi_weight(part("cw", k), part("ck", k), vocab, cfg)))
    doc = lambda k: F.get("phi", k) * F.greatest(part("cd", k), F.lit(0))
    rows = rows.select("*", _by_topic(cfg.topics, doc).alias("doc_weights"), _by_topic(cfg.topics, lambda k: F.get("phi", k) * cfg.a).alias("prior_weights"))
    rows = running_sums(running_sums(rows, "doc_weights", "doc_sums", cfg.topics), "prior_weights", "prior_sums", cfg.topics)
    last = F.lit(cfg.topics - 1)
    return rows.withColumn("doc_mass", F.get("doc_sums", last)).withColumn("prior_mass", F.get("prior_sums", last))


def sa_tree_epoch(counted: DataFrame | HeldDocs, vocab: Column, cfg: TopicConfig, epoch: int) -> DataFrame:
    """Two-bucket draw: along the document's own topics, else along the prior part."""
    if isinstance(counted, HeldDocs):
        return _held_sums(counted, cfg, "new_topic int", lambda t, at, doc, prior: (vector.sa_search(t, at, doc, prior, cfg, epoch),))
    rows = sa_masses(counted, vocab, cfg).select("doc_id", "pos", "word_id", "topic", "doc_sums", "prior_sums", "doc_mass", "prior_mass")
    rows = rows.withColumn("x", uniform(cfg.seed, epoch, F.col("doc_id"), F.col("pos"), 1) * (F.col("doc_mass") + F.col("prior_mass")) * (1 - 1e-15))
    # one search serves both parts, so that the compiled code stays small; a draw of zero must pass the topics that weigh nothing
    in_doc = F.col("x") < F.col("doc_mass")
    rows = rows.select("doc_id", "pos", "word_id", "topic", F.when(in_doc, F.col("doc_sums")).otherwise(F.col("prior_sums")).alias("sums"), F.when(in_doc, F.greatest("x", F.lit(5e-324))).otherwise(F.col("x") - F.col("doc_mass")).alias("target"))
    return rows.select("doc_id", "pos", "word_id", "topic", first_sum("sums", F.col("target"), cfg.topics).alias("new_topic"))


def mh_accepts(u: Column, p_new: Column, p_old: Column, q_new: Column, q_old: Column) -> Column:
    """Metropolis-Hastings acceptance of a move old -> new."""
    return u <= F.least(F.lit(1.0), (p_new * q_old) / (p_old * q_new))


def doc_proposal(cfg: TopicConfig, epoch: int, draw: int | Column, z: Column, length: Column) -> Column:
    """A topic drawn from C_dk + alpha in constant time: a random token's topic, or a uniform one."""
    u = lambda j: uniform(cfg.seed, epoch, F.col("doc_id"), F.col("pos"), j if not isinstance(j, int) else j)
    nxt = draw + 1
    jump = u(draw) * (length + cfg.topics * cfg.a) < length
    return F.when(jump, F.get(z, F.floor(u(nxt) * length).cast("int")).cast("int")).otherwise(F.floor(u(nxt) * cfg.topics).cast("int"))


def word_weights(vocab: Column, cfg: TopicConfig) -> Column:
    """Weights of the word proposal, own token included; its denominator follows cfg.smoothing."""
    tail = vocab * cfg.beta if cfg.smoothing == "v_beta" else F.lit(cfg.beta)
    return _by_topic(cfg.topics, lambda k: (F.get("cw", k) + cfg.beta) / (F.get("ck", k) + tail))


def word_proposal(sums: str, cfg: TopicConfig, epoch: int, draw) -> Column:
    """Inverse of the word proposal's running sums at one uniform."""
    u = uniform(cfg.seed, epoch, F.col("doc_id"), F.col("pos"), draw)
    return first_sum(sums, u * F.get(sums, F.lit(cfg.topics - 1)) * (1 - 1e-15), cfg.topics)


def settle_few(rows: DataFrame, candidates: str, count: int, draws: int, epoch: int, cfg: TopicConfig, ratio) -> DataFrame:
    """settle for rows with `count` candidates each, written out: adds settled_topic and settled_accepted."""
    rows = rows.withColumn("settled_topic", F.col("topic").cast("int")).withColumn("settled_accepted", F.lit(0))
    for i in range(count):
        c = F.get(candidates, F.lit(i))
        u = uniform(cfg.seed, epoch, F.col("doc_id"), F.col("pos"), draws + i)
        rows = rows.withColumn("_ok", u <= F.least(F.lit(1.0), ratio(c, F.col("settled_topic"))))
        rows = rows.withColumns({"settled_topic": F.when(F.col("_ok"), c).otherwise(F.col("settled_topic")), "settled_accepted": F.col("settled_accepted") + F.col("_ok").cast("int")}).drop("_ok")
    return rows


def settle(start: Column, candidates: Column, draws: int, epoch: int, cfg: TopicConfig, ratio) -> Column:
    """Take pending candidates in turn: struct(topic, accepted). ratio(new, old) is the target ratio left after cancelling."""
    zero = F.struct(start.cast("int").alias("topic"), F.lit(0).alias("accepted"), F.lit(0).alias("i"))

    def step(t, c):
        u = uniform(cfg.seed, epoch, F.col("doc_id"), F.col("pos"), (t["i"] + draws).cast("string"))
        ok = u <= F.least(F.lit(1.0), ratio(c, t["topic"]))
        return F.struct(F.when(ok, c).otherwise(t["topic"]).alias("topic"), (t["accepted"] + ok.cast("int")).alias("accepted"), (t["i"] + 1).alias("i"))

    return F.aggregate(candidates, zero, step)


def prime(counted: DataFrame, cfg: TopicConfig, z: str = "z", length: str = "length", epoch: int = 0, count: int | None = None) -> DataFrame:
    """Document candidates for the first word pass, or after a doc pass: `candidates`."""
    n = cfg.mh_init if count is None else count
    made = written([doc_proposal(cfg, epoch, i * 2 + 400, F.col(z), F.col(length)) for i in range(n)])
    return counted.withColumn("candidates", made)


def word_pass(rows: DataFrame, vocab: Column, cfg: TopicConfig, epoch: int, generate: int, pending: int | None = None) -> DataFrame:
    """Settle pending document candidates with the word's factor alone, then draw word candidates.

    rows need cw, ck and candidates (`pending` says how many if all rows have as many); adds new_topic, proposed,
    accepted and replaces candidates.
    """
    rows = rows.withColumn("phi", _by_topic(cfg.topics, lambda k: phi_weight(F.get("cw", k), F.get("ck", k), vocab, cfg))).withColumn("pw", word_weights(vocab, cfg))
    ratio = lambda c, s: F.get("phi", c) / F.get("phi", s)
    if pending is None:
        rows = rows.withColumn("settled", settle(F.col("topic"), F.col("candidates"), 100, epoch, cfg, ratio))
        rows = rows.withColumn("settled_topic", F.col("settled.topic")).withColumn("settled_accepted", F.col("settled.accepted")).drop("settled")
    else:
        rows = settle_few(rows, "candidates", pending, 100, epoch, cfg, ratio)
    rows = running_sums(rows, "pw", "_sums", cfg.topics)
    made = written([word_proposal("_sums", cfg, epoch, 200 + i) for i in range(generate)])
    return rows.withColumn("new_topic", F.col("settled_topic")).withColumn("proposed", F.size("candidates")).withColumn("accepted", F.col("settled_accepted")).withColumn("candidates", made).drop("phi", "pw", "settled_topic", "settled_accepted", "_sums")


def doc_pass(rows: DataFrame, cfg: TopicConfig, epoch: int, vocab: Column | None = None) -> DataFrame:
    """Settle pending word candidates with the document's factor alone; no shuffle is needed for it.

    With smoothing 'beta' the word factor doesn't cancel and the ratio is corrected from ck.
    """

    def ratio(c, s):
        r = (F.get("cd", c) + cfg.a) / (F.get("cd", s) + cfg.a)
        if cfg.smoothing == "beta":
            r = r * ((F.get("ck", c) + cfg.beta) * (F.get("ck", s) + vocab * cfg.beta)) / ((F.get("ck", c) + vocab * cfg.beta) * (F.get("ck", s) + cfg.beta))
        return r

    rows = rows.withColumn("settled", settle(F.col("topic"), F.col("candidates"), 300, epoch, cfg, ratio))
    return rows.withColumn("new_topic", F.col("settled.topic")).withColumn("proposed", F.size("candidates")).withColumn("accepted", F.col("settled.accepted")).drop("settled")


def mh_chain(counted: DataFrame, vocab: Column, cfg: TopicConfig, epoch: int) -> DataFrame:
    """One generic step with a uniform proposal: candidate by draw 10, acceptance by draw 11."""
    u = lambda j: uniform(cfg.seed, epoch, F.col("doc_id"), F.col("pos"), j)
    rows = counted.withColumn("weights", conditional("topic", cfg, vocab)).withColumn("candidate", F.floor(u(10) * cfg.topics).cast("int"))
    ok = mh_accepts(u(11), F.get("weights", F.col("candidate")), F.get("weights", F.col("topic")), F.lit(1.0), F.lit(1.0))
    return rows.withColumn("accepted", ok.cast("int")).select("doc_id", "pos", "topic", "candidate", "accepted", F.when(ok, F.col("candidate")).otherwise(F.col("topic")).alias("new_topic"))


def route(length: Column, cfg: TopicConfig, topics: int | None = None) -> Column:
    """'sa' for few topics or short documents, else 'mh'."""
    k = cfg.topics if topics is None else topics
    short = length <= cfg.len_threshold if cfg.inclusive else length < cfg.len_threshold
    few = k <= cfg.topic_threshold if cfg.inclusive else k < cfg.topic_threshold
    return F.when(F.lit(few) | short, F.lit("sa")).otherwise(F.lit("mh"))


class StepController:
    """Accept and generate counts of the two passes, handed over after each pass."""

    def __init__(self, init: int = 2, cap: int = 16, balance: bool = True):
        self.accept = self.generate = init
        self.cap, self.balance = cap, balance

    def after(self, proposed: int, accepted: int) -> None:
        """What was generated is what the next pass settles; the next count is the expected tries per acceptance."""
        self.accept = self.generate
        if self.balance and proposed > 0:
            self.generate = self.cap if accepted <= 0 else min(self.cap, -(-proposed // accepted))


def step_schedule(passes: DataFrame, cap: int) -> DataFrame:
    """(pass, proposed, accepted) -> the step count that each pass asks for."""
    return passes.withColumn("steps", steps_for(F.col("proposed"), F.col("accepted"), cap))
