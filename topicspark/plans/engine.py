"""Epochs over a cluster and the training loop.

Document rows (doc_id, w, z, props) stay where they are; what moves is count rows: each block of documents
fetches the rows of its distinct words, samples against them and hands back its documents. Counts are
recomputed from the new assignments, so a retried task changes nothing. Every pass starts from a stored
table, so the plan of an epoch has a constant size.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import TopicConfig
from ..functions.draws import CounterRng
from ..functions.shared import stored
from ..operators import kernels, vector
from ..operators.encoding import csr_size, decode_table, encoded_size
from ..operators.placement import document_degrees, range_slices, skew_aware_slices, word_costs, word_degrees
from ..operators.quality import log_joint
from ..operators.samplers_sql import StepController, route
from ..operators.state import HeldRows, count_rows, doc_topic, flat, in_steps, init_topics, topic_totals, word_topic
from ..operators.state import laid_out as _laid_out
from ..operators.state import laid_out_tokens as _tokens
from .exchange_pass import Exchange, Layout, apply_changes, bitmap, exchanged_pass, make_layout, pushed_words
from .scheduler import SliceScheduler

DOC_STATE = "doc_id long, w array<int>, z array<int>, props array<array<int>>, proposed long, accepted long"


SAMPLERS = ("dense", "sa_tree", "sa_alias", "mh_interleaved", "mh_twopass", "hybrid")


@dataclass(frozen=True)
class EngineConfig:
    """How an epoch is spread. Options that a sampler can't honour raise.

    blocks: parts of the documents, 0 for one a `block_tokens` tokens (and one a core at least). slices: units of words
    that are sampled and merged one after the other, each a run of word ranges. exchange: 'symmetric' pulls count rows to
    the documents, 'asymmetric' also samples the words that are cheaper to push where their rows are. placement and
    codec say which server owns a row and how it travels; with none of them set rows meet documents in one plain join.
    """

    sampler: str = "hybrid"
    blocks: int = 8
    slices: int = 1
    in_flight: int = 1
    exchange: str = "symmetric"
    placement: str = "none"
    codec: str = "none"
    servers: int = 8
    ranges: int = 64
    rng: str = "philox"
    mh_steps: int = 1
    #: 'sequential' kernels update counts token by token inside a block; 'vector' ones freeze them for the pass.
    kernel: str = "sequential"
    #: Draws of the vector kernels: 'mix', or 'md5' for those of the column forms.
    draws: str = "mix"
    block_tokens: int = 500_000
    eval_every: int = 1
    tol: float = 0.0
    patience: int = 3

    def __post_init__(self):
        for value, known in ((self.sampler, SAMPLERS), (self.exchange, ("symmetric", "asymmetric")), (self.placement, ("none", "skew", "range_hash")), (self.codec, ("none", "compact", "csr")), (self.kernel, ("sequential", "vector"))):
            if value not in known:
                raise ValueError(f"{value} is not one of {known}")
        if self.kernel == "vector" and self.sampler not in ("sa_tree", "mh_twopass", "hybrid"):
            raise ValueError(f"{self.sampler} has no vector kernel")
        if (self.exchange == "asymmetric" or self.slices > 1) and (self.kernel != "vector" or self.sampler == "mh_twopass"):
            raise ValueError("pushed words and slices need the vector kernel of sa_tree or hybrid: an owner sees a document's counts, not its tokens")

    @property
    def explicit(self) -> bool:
        """The exchange is spelled out between workers and servers."""
        return self.exchange == "asymmetric" or self.slices > 1 or self.placement != "none" or self.codec != "none"


_OURS = {"kernel": "vector", "blocks": 0, "placement": "skew", "codec": "compact"}
#: The systems and variants that the method is compared with.
PRESETS = {
    "full": EngineConfig(sampler="hybrid", exchange="asymmetric", slices=4, **_OURS),
    "barrier_alias_ps": EngineConfig(sampler="sa_alias", placement="range_hash", codec="csr"),
    "mh_ps": EngineConfig(sampler="mh_interleaved", placement="range_hash", codec="csr"),
    "lesion_no_hybrid": EngineConfig(sampler="sa_tree", exchange="asymmetric", slices=4, **_OURS),
    "lesion_no_asymmetric": EngineConfig(sampler="hybrid", slices=4, **_OURS),
    "lesion_no_skew": EngineConfig(sampler="hybrid", exchange="asymmetric", slices=4, **_OURS | {"placement": "range_hash"}),
    "lesion_no_slices": EngineConfig(sampler="hybrid", exchange="asymmetric", **_OURS),
    "lesion_no_codec": EngineConfig(sampler="hybrid", exchange="asymmetric", slices=4, **_OURS | {"codec": "csr"}),
    "all_off": EngineConfig(sampler="sa_tree", **_OURS | {"placement": "range_hash", "codec": "csr"}),
}


def start(docs: DataFrame, cfg: TopicConfig) -> DataFrame:
    """(doc_id, w) -> DOC_STATE with random topics."""
    z = init_topics(docs, cfg).withColumn("z", F.col("z").cast("array<int>"))
    return z.select("doc_id", "w", "z", F.lit(None).cast("array<array<int>>").alias("props"), F.lit(0).cast("long").alias("proposed"), F.lit(0).cast("long").alias("accepted"))


def totals_of(state: DataFrame, topics: int) -> np.ndarray:
    out = np.zeros(topics, dtype=np.int64)
    for r in topic_totals(flat(state)).collect():  # at most `topics` rows
        out[r["topic"]] = r["n"]
    return out


def _kernel(cfg: TopicConfig, sampler: str, epoch: int, rng: str, generate: int, mh_steps: int, ck: np.ndarray, vocab: int, freeze: bool, ex: Exchange | None):
    def run(block: kernels.Block) -> None:
        draws = CounterRng(cfg.seed, rng)
        if sampler == "word_pass":
            if block.candidates is None:
                kernels.prime(block, cfg, draws)
            kernels.word_pass(block, cfg, epoch, draws, generate)
        elif sampler in ("sa_alias", "mh_interleaved"):
            getattr(kernels, sampler)(block, cfg, epoch, draws, mh_steps=mh_steps)
        else:
            getattr(kernels, sampler)(block, cfg, epoch, draws, freeze=freeze)

    def make(docs: pd.DataFrame, rows: pd.DataFrame) -> pd.DataFrame:
        if ex is None:
            cw = {int(w): np.array(c, dtype=np.int64) for w, c in zip(rows["word_id"], rows["cw"], strict=True)}
        else:
            cw = {}
            for w, payload in zip(rows["word_id"], rows["payload"], strict=True):
                _n, ks, ns = decode_table(pa.array([payload], pa.binary()), cfg.topics, ex.compact)
                cw[int(w)] = np.bincount(ks, weights=ns, minlength=cfg.topics).astype(np.int64)
        props = None
        if len(docs) and sampler == "word_pass" and all(p is not None for p in docs["props"]):
            props = [[[int(x) for x in t] for t in p] for p in docs["props"]]
        b = kernels.Block([int(d) for d in docs["doc_id"]], [np.asarray(w, dtype=np.int64) for w in docs["w"]], [np.array(z, dtype=np.int64) for z in docs["z"]], cw, ck.copy(), vocab, props)
        run(b)
        return _back(docs, b)

    return make


def _back(docs: pd.DataFrame, b: kernels.Block) -> pd.DataFrame:
    out = pd.DataFrame({"doc_id": docs["doc_id"].to_numpy(), "w": list(docs["w"]), "z": [z.astype(np.int32) for z in b.topics]})
    out["props"] = [[list(map(int, t)) for t in p] for p in b.candidates] if b.candidates is not None else None
    out["proposed"], out["accepted"] = 0, 0
    if len(out):  # a pass's totals ride on one row of the block
        out.loc[out.index[0], ["proposed", "accepted"]] = [int(b.proposed), int(b.accepted)]
    return out


def _placed(state: DataFrame, blocks: int) -> DataFrame:
    """state with block, an int as in the servers' answers: cogrouped keys of two types would be dealt to different tasks."""
    return state.withColumn("block", F.pmod("doc_id", F.lit(blocks)).cast("int"))


def _wanted(placed: DataFrame) -> DataFrame:
    """(at_block, word_id): the rows that each block needs, once."""
    return placed.select(F.col("block").alias("at_block"), F.explode(F.array_distinct("w")).alias("word_id")).distinct()


def block_pass(state: DataFrame, counts_of: DataFrame, cfg: TopicConfig, sampler: str, epoch: int, vocab: int, ck: np.ndarray, blocks: int, rng: str = "md5", generate: int = 2, mh_steps: int = 1, freeze: bool = False, ex: Exchange | None = None) -> DataFrame:
    """One pass over all documents against the count rows of `counts_of`, rows pulled once a block and word."""
    placed = _placed(state, blocks)
    if ex is None:
        rows = _wanted(placed).join(count_rows(word_topic(flat(counts_of)), "word_id", cfg.topics, "cw"), "word_id").select("at_block", "word_id", "cw")
    else:
        rows = ex.responses(placed, ex.word_rows(word_topic(flat(counts_of))))
    fn = _kernel(cfg, sampler, epoch, rng, generate, mh_steps, ck, vocab, freeze, ex)
    return placed.groupBy("block").cogroup(rows.groupBy("at_block")).applyInPandas(fn, DOC_STATE)


def doc_pass(state: DataFrame, cfg: TopicConfig, epoch: int, rng: str, generate: int, ck: np.ndarray, vocab: int) -> DataFrame:
    """Settle word candidates and draw document candidates; documents alone are enough, nothing is shuffled."""

    def run(batches):
        for docs in batches:
            b = kernels.Block([int(d) for d in docs["doc_id"]], [np.asarray(w, dtype=np.int64) for w in docs["w"]], [np.array(z, dtype=np.int64) for z in docs["z"]], {}, ck, vocab, [[[int(x) for x in t] for t in p] for p in docs["props"]])
            kernels.doc_pass(b, cfg, epoch, CounterRng(cfg.seed, rng), generate)
            yield _back(docs, b)

    return state.mapInPandas(run, DOC_STATE)


def pass_totals(state: DataFrame) -> tuple[int, int]:
    r = state.agg(F.sum("proposed"), F.sum("accepted")).first()
    return int(r[0] or 0), int(r[1] or 0)


def sparse_rows(counts: DataFrame) -> DataFrame:
    """(word_id, topic, n) -> (word_id, ks, ns): the non-zeros of each row, by topic."""
    packed = F.array_sort(F.collect_list(F.struct("topic", "n")))
    return counts.groupBy("word_id").agg(packed.alias("row")).select("word_id", F.transform("row", lambda x: x["topic"]).alias("ks"), F.transform("row", lambda x: x["n"]).alias("ns"))


def vector_pass(state: DataFrame, counts_of: DataFrame, cfg: TopicConfig, kind: str, epoch: int, vocab: int, ck: np.ndarray, blocks: int, generate: int = 2, draws: str = "mix", ex: Exchange | None = None) -> DataFrame:
    """block_pass by whole-array kernels with frozen counts: kind 'sa' or 'word'. Rows travel sparse."""
    placed = _placed(state, blocks)
    if ex is None:
        rows = _wanted(placed).join(sparse_rows(word_topic(flat(counts_of))), "word_id").select("at_block", "word_id", "ks", "ns")
    else:
        rows = ex.responses(placed, ex.word_rows(word_topic(flat(counts_of))))

    def run(docs: pa.Table, counts: pa.Table) -> pa.Table:
        t, drawn = _tokens(docs), vector.Draws(cfg.seed, draws)
        if ex is None:
            sizes, topics_of = _laid_out(counts["ks"])
            r = vector.Rows.laid_out(counts["word_id"].to_numpy().astype(np.int64), sizes, topics_of, _laid_out(counts["ns"])[1], cfg.topics)
        else:
            r = ex.rows_of(counts)
        if kind == "sa":
            return _vector_back(docs, t, vector.sa_pass(t, r, ck, vocab, cfg, epoch, draws=drawn), None, 0, 0)
        pending = _pending(docs, t)
        cand = vector.doc_candidates(t, cfg, 0, cfg.mh_init, drawn) if pending is None else pending
        z, made, accepted = vector.word_pass(t, cand, r, ck, vocab, cfg, epoch, generate, drawn)
        return _vector_back(docs, t, z, made, cand.size, accepted)

    return placed.groupBy("block").cogroup(rows.groupBy("at_block")).applyInArrow(run, DOC_STATE)


def vector_doc_pass(state: DataFrame, cfg: TopicConfig, epoch: int, generate: int, ck: np.ndarray, vocab: int, draws: str = "mix") -> DataFrame:
    """doc_pass by whole-array kernels; nothing is shuffled."""

    def run(batches):
        for batch in in_steps(batches, "w"):
            docs = pa.Table.from_batches([batch])
            t = _tokens(docs)
            cand = _pending(docs, t)
            drawn = vector.Draws(cfg.seed, draws)
            z, accepted = vector.doc_pass(t, cand, ck, vocab, cfg, epoch, drawn)
            after = vector.Tokens(t.doc, t.pos, t.word, z, t.starts, t.index)
            yield from _vector_back(docs, t, z, vector.doc_candidates(after, cfg, epoch, generate, drawn), cand.size, accepted).to_batches()

    return state.mapInArrow(run, DOC_STATE)


def dense_counts(docs: DataFrame, rows: HeldRows, cfg: TopicConfig, vocab: int, epoch: int) -> DataFrame:
    """(word_id, topic, m): counts after a full scan with frozen counts. Documents stay where they are; a step sums its own tokens first."""
    held = docs.sparkSession.sparkContext.broadcast(rows)

    def run(batches):
        for b in in_steps(batches, "w"):
            t = _tokens(pa.Table.from_batches([b]))
            keys, m = np.unique(t.word * cfg.topics + vector.dense_pass(t, held.value, vocab, cfg, epoch), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array((keys // cfg.topics).astype(np.int32)), pa.array((keys % cfg.topics).astype(np.int32)), pa.array(m)], ["word_id", "topic", "m"])

    return docs.select("doc_id", "w", "z").mapInArrow(run, "word_id int, topic int, m long").groupBy("word_id", "topic").agg(F.sum("m").alias("m"))


def _candidate_places(t: vector.Tokens, count: int) -> np.ndarray:
    """tokens x count: where a candidate lies when each document keeps its own by candidate, then by token."""
    size = np.diff(t.starts)[t.index]
    return (count * t.starts[t.index] + t.pos)[:, None] + size[:, None] * np.arange(count)


def _pending(docs: pa.Table, t: vector.Tokens) -> np.ndarray | None:
    """tokens x candidates of a block, None if a document has none yet."""
    if not len(docs) or docs["props"].null_count:
        return None
    lists = docs["props"].combine_chunks()
    return pc.list_flatten(pc.list_flatten(lists)).to_numpy(zero_copy_only=False).astype(np.int64)[_candidate_places(t, len(lists[0]))]


def _vector_back(docs: pa.Table, t: vector.Tokens, z: np.ndarray, cand: np.ndarray | None, proposed: int, accepted: int) -> pa.Table:
    n = len(docs)
    first = lambda x: pa.array(np.where(np.arange(n) == 0, int(x), 0), pa.int64())  # noqa: E731  a pass's totals ride on one row of the block
    lists = lambda starts, values: pa.ListArray.from_arrays(pa.array(starts, pa.int32()), values)
    props = pa.nulls(n, pa.list_(pa.list_(pa.int32())))
    if cand is not None:
        count = cand.shape[1]
        flat_cand = np.empty(cand.size, dtype=np.int32)
        flat_cand[_candidate_places(t, count)] = cand
        sizes = np.repeat(np.diff(t.starts), count)
        props = lists(np.arange(n + 1) * count, lists(np.concatenate([[0], np.cumsum(sizes)]), pa.array(flat_cand)))
    return pa.table({"doc_id": docs["doc_id"], "w": docs["w"], "z": lists(t.starts, pa.array(z.astype(np.int32))), "props": props, "proposed": first(proposed), "accepted": first(accepted)})


@dataclass
class EpochReport:
    epoch: int
    seconds: float
    proposed: int
    accepted: int
    loglik: float | None = None


@dataclass
class TopicEngine:
    """fit() runs epochs until `epochs`, or until the likelihood stops rising by `tol` for `patience` checks."""

    cfg: TopicConfig
    engine: EngineConfig = field(default_factory=EngineConfig)
    history: list[EpochReport] = field(default_factory=list)

    def __post_init__(self):
        self.steps = StepController(self.cfg.mh_init, self.cfg.max_steps, self.cfg.balance)
        self.vocab, self.blocks, self.parts = 0, self.engine.blocks, 1
        self.layout: Layout | None = None
        self.degrees: DataFrame | None = None
        #: (word_id, nnz): row sizes seen in the last epoch, which decide what the next one pushes.
        self.sizes: DataFrame | None = None

    def prepare(self, state: DataFrame) -> None:
        """What never changes in a run: vocabulary, blocks, degrees and the layout of words over servers."""
        e = self.engine
        self.vocab = state.select(F.explode("w").alias("x")).agg(F.count_distinct("x")).first()[0]
        tokens = state.agg(F.sum(F.size("w"))).first()[0] or 0 if e.explicit or not e.blocks else 0
        self.parts = max(1, -(-tokens // (e.servers * e.block_tokens)))
        if not e.blocks:
            self.blocks = max(state.sparkSession.sparkContext.defaultParallelism, -(-tokens // e.block_tokens))
        if e.explicit:
            lane = state.where(route(F.size("w"), self.cfg) == "sa") if e.sampler == "hybrid" else state
            self.degrees = stored(document_degrees(lane), "degrees")
            whole = self.degrees if e.sampler != "hybrid" else stored(document_degrees(state), "all-degrees")
            most = max(e.ranges, e.slices)
            self.layout = make_layout(whole, self.cfg, self.vocab, self.blocks, "range_hash" if e.placement == "range_hash" else "skew", most, e.servers, e.slices)

    def exchange(self, pushed: bool = False, unit: int | None = None) -> Exchange | None:
        """How rows move in a pass; None for a plain join."""
        e = self.engine
        if not e.explicit:
            return None
        bits = bitmap(pushed_words(self.degrees, self.cfg, self.blocks, self.sizes), self.vocab) if pushed and e.exchange == "asymmetric" else None
        return Exchange(self.cfg, self.layout, self.blocks, e.codec != "csr", bits, unit, self.parts)

    def _two_pass(self, part: DataFrame, whole: DataFrame, epoch: int) -> tuple[DataFrame, int, int]:
        e, cfg = self.engine, self.cfg
        ck = totals_of(whole, cfg.topics)
        if e.kernel == "vector":
            words = vector_pass(part, whole, cfg, "word", epoch, self.vocab, ck, self.blocks, self.steps.generate, e.draws, self.exchange())
        else:
            words = block_pass(part, whole, cfg, "word_pass", epoch, self.vocab, ck, self.blocks, e.rng, self.steps.generate, ex=self.exchange())
        a = stored(words, "word-pass")
        first = pass_totals(a)
        self.steps.after(*first)
        docs = vector_doc_pass(a, cfg, epoch, self.steps.generate, ck, self.vocab, e.draws) if e.kernel == "vector" else doc_pass(a, cfg, epoch, e.rng, self.steps.generate, ck, self.vocab)
        b = stored(docs, "doc-pass")
        second = pass_totals(b)
        self.steps.after(*second)
        return b, first[0] + second[0], first[1] + second[1]

    def _sparse(self, part: DataFrame, rest: DataFrame | None, epoch: int) -> DataFrame:
        """The sparsity-aware pass over `part`; documents of `rest` count but stay."""
        e, cfg = self.engine, self.cfg
        whole = part if rest is None else part.unionByName(rest)
        if e.kernel != "vector":
            return stored(block_pass(part, whole, cfg, "sa_tree", epoch, self.vocab, totals_of(whole, cfg.topics), self.blocks, e.rng, ex=self.exchange()), "short")
        if not e.explicit:
            return stored(vector_pass(part, whole, cfg, "sa", epoch, self.vocab, totals_of(whole, cfg.topics), self.blocks, draws=e.draws), "short")
        base = self.exchange(pushed=True)
        now = {"part": part}

        def sample(unit: int) -> DataFrame:
            mine = replace(base, unit=unit if e.slices > 1 else None)
            every = now["part"] if rest is None else now["part"].unionByName(rest)
            return stored(exchanged_pass(now["part"], every, mine, epoch, self.vocab, totals_of(every, cfg.topics), e.draws), "changes")

        def merge(changes: list[DataFrame]) -> None:
            both = changes[0]
            for more in changes[1:]:
                both = both.unionByName(more)
            now["part"] = stored(apply_changes(now["part"], both), "merged")

        SliceScheduler(part.sparkSession, e.slices, e.in_flight).run(sample, merge)
        return now["part"].withColumns({"proposed": F.lit(0).cast("long"), "accepted": F.lit(0).cast("long")})

    def epoch(self, state: DataFrame, epoch: int) -> tuple[DataFrame, int, int]:
        e, cfg = self.engine, self.cfg
        if e.sampler == "mh_twopass":
            out = self._two_pass(state, state, epoch)
        elif e.sampler == "hybrid":
            lane = route(F.size("w"), cfg)
            short, long = state.where(lane == "sa"), state.where(lane == "mh")
            some = long.limit(1).count() > 0
            done = self._sparse(short, long if some else None, epoch)
            out = done, 0, 0
            if some:
                merged, proposed, accepted = self._two_pass(long, done.unionByName(long), epoch)
                out = stored(done.unionByName(merged), "hybrid"), proposed, accepted
        elif e.sampler == "sa_tree":
            done = self._sparse(state, None, epoch)
            out = done, 0, 0
        else:
            done = stored(block_pass(state, state, cfg, e.sampler, epoch, self.vocab, totals_of(state, cfg.topics), self.blocks, e.rng, mh_steps=e.mh_steps, ex=self.exchange()), "epoch")
            out = done, *pass_totals(done)
        if e.exchange == "asymmetric":
            self.sizes = stored(word_topic(flat(out[0])).groupBy("word_id").agg(F.count("*").alias("nnz")), "size-cache")
        return out

    def fit(self, docs: DataFrame, epochs: int, state: DataFrame | None = None, first: int = 1, on_epoch=None) -> DataFrame:
        """(doc_id, w) -> DOC_STATE after training; state and first resume a run."""
        state = stored(start(docs, self.cfg), "start") if state is None else state
        self.prepare(state)
        flat_for, best = 0, -np.inf
        for epoch in range(first, first + epochs):
            began = time.time()
            state, proposed, accepted = self.epoch(state, epoch)
            report = EpochReport(epoch, time.time() - began, proposed, accepted)
            if epoch % self.engine.eval_every == 0:
                report.loglik = self.log_joint(state)
                flat_for = flat_for + 1 if report.loglik < best + self.engine.tol else 0
                best = max(best, report.loglik)
            self.history.append(report)
            if on_epoch:
                on_epoch(epoch, state)
            if self.engine.tol and flat_for >= self.engine.patience:
                break
        return state

    def log_joint(self, state: DataFrame) -> float:
        tokens = flat(state)
        return float(log_joint(word_topic(tokens), doc_topic(tokens), topic_totals(tokens), self.cfg).first()["log_joint"])

    def traffic(self, state: DataFrame, parts: int) -> DataFrame:
        """One row: entries and bytes an epoch would move with this engine's exchange and codec."""
        tokens = flat(state)
        costs = word_costs(word_degrees(tokens), self.cfg.topics, parts)
        rows = word_topic(tokens).groupBy("word_id").agg(F.count("*").alias("nnz"), F.max("n").alias("largest"))
        size = encoded_size(F.col("nnz"), F.col("largest"), self.cfg.topics) if self.engine.codec != "csr" else csr_size(F.col("nnz"))
        entries = F.col("cost") if self.engine.exchange == "asymmetric" else F.col("pull")
        return costs.join(rows, "word_id").agg(F.sum(entries).alias("entries"), F.sum(size * F.least(F.lit(parts), F.col("d_w"))).alias("pull_bytes"))

    def slices(self, state: DataFrame, parts: int, n: int) -> DataFrame:
        """(word_id, slice) by this engine's placement."""
        costs = word_costs(word_degrees(flat(state)), self.cfg.topics, parts)
        return (skew_aware_slices(costs, n) if self.engine.placement != "range_hash" else range_slices(costs, self.vocab, n)).select("word_id", "slice", "cost")


@dataclass
class PosteriorMean:
    """on_epoch callback of fit: sums of counts over the states after `burn_in` epochs, every `thin`-th, and the means they give.

    Sums are tables, replaced by the sum with each new state, so nothing grows with the epochs.
    """

    cfg: TopicConfig
    burn_in: int = 0
    thin: int = 1
    samples: int = 0
    words: DataFrame | None = None
    docs: DataFrame | None = None
    tokens: DataFrame | None = None

    def __call__(self, epoch: int, state: DataFrame) -> None:
        if epoch <= self.burn_in or (epoch - self.burn_in - 1) % self.thin:
            return
        t = flat(state)
        self.samples += 1
        self.words = self._plus(self.words, word_topic(t), ["word_id", "topic"], "posterior-words")
        self.docs = self._plus(self.docs, doc_topic(t), ["doc_id", "topic"], "posterior-docs")
        self.tokens = self._plus(self.tokens, t.select("doc_id", "pos", "topic", F.lit(1).cast("long").alias("n")), ["doc_id", "pos", "topic"], "posterior-tokens")

    @staticmethod
    def _plus(held: DataFrame | None, more: DataFrame, key: list[str], what: str) -> DataFrame:
        more = more.select(*key, "n")
        return stored(more if held is None else held.unionByName(more).groupBy(*key).agg(F.sum("n").alias("n")), what)

    def phi(self, vocab: int) -> DataFrame:
        """(topic, word_id, phi) from the mean counts, over pairs that a sample held."""
        total = self.words.groupBy("topic").agg((F.sum("n") / self.samples).alias("nk"))
        return self.words.join(F.broadcast(total), "topic").select("topic", "word_id", ((F.col("n") / self.samples + self.cfg.beta) / (F.col("nk") + vocab * self.cfg.beta)).alias("phi"))

    def theta(self) -> DataFrame:
        """(doc_id, topic, theta): the mean over samples, over pairs that a sample held."""
        length = self.docs.groupBy("doc_id").agg((F.sum("n") / self.samples).alias("length"))
        return self.docs.join(length, "doc_id").select("doc_id", "topic", ((F.col("n") / self.samples + self.cfg.a) / (F.col("length") + self.cfg.topics * self.cfg.a)).alias("theta"))

    def token_topics(self) -> DataFrame:
        """(doc_id, pos, topic, p): how often a token had each topic."""
        return self.tokens.select("doc_id", "pos", "topic", (F.col("n") / self.samples).alias("p"))
