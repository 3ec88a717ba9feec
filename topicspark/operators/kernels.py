"""Sequential samplers over one block of documents: exact counts inside the block, frozen ones outside.

A block is (doc ids, word ids, topics) with the count rows it pulled. All samplers share one state and one
counter of operations, so their costs compare on one code base. `freeze=True` holds the counts for the
whole pass and uses the draws of the column form, whose result must then be equal token by token.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np

from ..config import TopicConfig
from ..functions.draws import CounterRng
from .structures import AliasTable, HashCounts, IndexedCounts, SumTree


@dataclass
class Block:
    """Documents of a block and the counts they see. candidates: pending proposals by document and token."""

    docs: list[int]
    words: list[np.ndarray]
    topics: list[np.ndarray]
    cw: dict[int, np.ndarray]
    ck: np.ndarray
    vocab: int
    candidates: list[list[list[int]]] | None = None
    ops: Counter = field(default_factory=Counter)
    proposed: int = 0
    accepted: int = 0

    def cd(self, d: int, topics: int) -> np.ndarray:
        return np.bincount(self.topics[d], minlength=topics)


def block_of(docs: list[int], words: list, topics: list, vocab: int, k: int) -> Block:
    """A block that is the whole corpus: its counts are those of its tokens."""
    words, topics = [np.asarray(w, dtype=np.int64) for w in words], [np.asarray(z, dtype=np.int64) for z in topics]
    cw: dict[int, np.ndarray] = defaultdict(lambda: np.zeros(k, dtype=np.int64))
    ck = np.zeros(k, dtype=np.int64)
    for w, z in zip(words, topics, strict=True):
        for a, b in zip(w, z, strict=True):
            cw[int(a)][b] += 1
            ck[b] += 1
    return Block(list(docs), words, topics, dict(cw), ck, vocab)


def _phi(b: Block, w: int, cfg: TopicConfig) -> np.ndarray:
    return (b.cw[w] + cfg.beta) / (b.ck + b.vocab * cfg.beta)


def _pick(weights: np.ndarray, u: float) -> int:
    """The least index whose running sum reaches u times the total, sums taken in order."""
    run = np.cumsum(weights)
    return int(np.searchsorted(run, u * run[-1] * (1 - 1e-15), side="left"))


def dense(b: Block, cfg: TopicConfig, epoch: int, rng: CounterRng, freeze: bool = False) -> None:
    """All K weights for each token."""
    out = [z.copy() for z in b.topics]
    for d, doc in enumerate(b.docs):
        cd = b.cd(d, cfg.topics)
        for n, w in enumerate(b.words[d]):
            w, old = int(w), int(b.topics[d][n])
            b.cw[w][old] -= 1
            b.ck[old] -= 1
            cd[old] -= 1
            new = _pick(_phi(b, w, cfg) * (cd + cfg.a), rng.uniform(epoch, doc, n, 0))
            b.ops["traversed"] += cfg.topics
            put = old if freeze else new
            b.cw[w][put] += 1
            b.ck[put] += 1
            cd[put] += 1
            out[d][n] = new
            if not freeze:
                b.topics[d][n] = new
    b.topics = out


def sa_tree(b: Block, cfg: TopicConfig, epoch: int, rng: CounterRng, freeze: bool = False, rows: str = "indexed") -> None:
    """Word by word: the prior part in a sum tree over the word's factors, the rest by the document's topics."""
    tables = []
    for d in range(len(b.docs)):
        t = IndexedCounts(min(len(b.words[d]), cfg.topics) + 1) if rows == "indexed" else HashCounts(cfg.topics)
        for k in b.topics[d]:
            t.inc(int(k))
        tables.append(t)
    places = defaultdict(list)
    for d, ws in enumerate(b.words):
        for n, w in enumerate(ws):
            places[int(w)].append((d, n))
    out = [z.copy() for z in b.topics]
    for w in sorted(places):
        tree = SumTree(_phi(b, w, cfg))

        def touch(k: int, step: int, w=w, tree=tree) -> None:
            b.cw[w][k] += step
            b.ck[k] += step
            tree.update(k, (b.cw[w][k] + cfg.beta) / (b.ck[k] + b.vocab * cfg.beta))
            b.ops["tree_updates"] += 1

        for d, n in places[w]:
            old, table = int(b.topics[d][n]), tables[d]
            touch(old, -1)
            table.dec(old)
            walk = sorted(table.items()) if freeze else list(table.items())
            b.ops["traversed"] += len(walk) if rows == "indexed" else table.capacity
            part = np.array([c * tree[k] for k, c in walk])
            if freeze:
                leaves = np.array([tree[k] for k in range(cfg.topics)]) * cfg.a
                doc_mass, prior = (float(np.cumsum(part)[-1]) if len(part) else 0.0), float(np.cumsum(leaves)[-1])
                x = rng.uniform(epoch, b.docs[d], n, 1) * (doc_mass + prior) * (1 - 1e-15)
                new = walk[int(np.searchsorted(np.cumsum(part), x, side="left"))][0] if x < doc_mass else int(np.searchsorted(np.cumsum(leaves), x - doc_mass, side="left"))
            else:
                doc_mass = float(part.sum())
                x = rng.uniform(epoch, b.docs[d], n, 1) * (doc_mass + cfg.a * tree.total)
                new = walk[min(int(np.searchsorted(np.cumsum(part), x, side="right")), len(walk) - 1)][0] if x < doc_mass else tree.find((x - doc_mass) / cfg.a)
            out[d][n] = new
            put = old if freeze else new
            touch(put, 1)
            table.inc(put)
            if not freeze:
                b.topics[d][n] = new
    b.topics = out


def _block_draws(b: Block, rng: CounterRng, epoch: int, draw: int, n: int, most: int = 1 << 14) -> Iterator[list[list[float]]]:
    """n draws for each token, document by document; made for about `most` tokens at once."""
    lo = 0
    sizes = np.array([len(w) for w in b.words], dtype=np.int64)
    ends = np.cumsum(sizes)
    while lo < len(sizes):
        hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + most, side="right")))
        starts = np.cumsum(sizes[lo:hi]) - sizes[lo:hi]
        pos = np.arange(int(sizes[lo:hi].sum())) - np.repeat(starts, sizes[lo:hi])
        u = rng.blocks(epoch, np.repeat(np.array(b.docs[lo:hi], dtype=np.int64), sizes[lo:hi]), pos, draw, n).tolist()
        yield from (u[i : i + size] for i, size in zip(starts.tolist(), sizes[lo:hi].tolist(), strict=True))
        lo = hi


def sa_alias(b: Block, cfg: TopicConfig, epoch: int, rng: CounterRng, rebuild_every: int | None = None, mh_steps: int = 1) -> None:
    """Document by document: exact part over the document's topics, prior part from stale alias tables, corrected by MH."""
    every, a, beta, vb, ck = rebuild_every or cfg.topics, cfg.a, cfg.beta, b.vocab * cfg.beta, b.ck.tolist()
    # plain numbers throughout: rows are lists while the pass lasts, and sums are taken in order
    rows: dict[int, list[int]] = {}
    tables: dict[int, tuple[AliasTable, list[float], int]] = {}
    for d, u_doc in zip(range(len(b.docs)), _block_draws(b, rng, epoch, 20, 3 * mh_steps), strict=True):
        z = b.topics[d].tolist()
        cd: dict[int, int] = Counter(z)
        for n, (w, u) in enumerate(zip(b.words[d].tolist(), u_doc, strict=True)):
            cur = z[n]
            cw = rows.get(w)
            if cw is None:
                cw = rows[w] = b.cw[w].tolist()
            cw[cur] -= 1
            ck[cur] -= 1
            cd[cur] -= 1
            if not cd[cur]:
                del cd[cur]
            table, weights, left = tables.get(w, (None, None, 0))
            if left <= 0:
                table, left = AliasTable((np.array(cw) + beta) / (np.array(ck) + vb) * a), every
                weights = table.weights.tolist()
                b.ops["alias_builds"] += 1
            tables[w] = (table, weights, left - 1)
            walk, doc_mass = [], 0.0
            for k, c in cd.items():
                m = c * ((cw[k] + beta) / (ck[k] + vb))
                walk.append((k, m))
                doc_mass += m
            b.ops["traversed"] += len(walk)
            for s in range(mh_steps):
                x = u[3 * s] * (doc_mass + table.total)
                if x < doc_mass:
                    new = cur
                    for k, m in walk:
                        x -= m
                        new = k
                        if x < 0:
                            break
                else:
                    new = table.draw(u[3 * s + 1])
                n_cur, n_new = cd.get(cur, 0), cd.get(new, 0)
                phi_cur, phi_new = (cw[cur] + beta) / (ck[cur] + vb), (cw[new] + beta) / (ck[new] + vb)
                b.ops["random_reads"] += 2
                b.proposed += 1
                if u[3 * s + 2] * (phi_cur * (n_cur + a)) * (n_new * phi_new + weights[new]) <= phi_new * (n_new + a) * (n_cur * phi_cur + weights[cur]):
                    cur = new
                    b.accepted += 1
            z[n] = cur
            cw[cur] += 1
            ck[cur] += 1
            cd[cur] = cd.get(cur, 0) + 1
        b.topics[d][:] = z
    b.ck[:] = ck
    for w, cw in rows.items():
        b.cw[w][:] = cw


def mh_interleaved(b: Block, cfg: TopicConfig, epoch: int, rng: CounterRng, mh_steps: int = 1) -> None:
    """Token by token, document and word proposals in turn, each accepted or not at once."""
    tables: dict[int, AliasTable] = {}
    for d, doc in enumerate(b.docs):
        cd, z, length = b.cd(d, cfg.topics), b.topics[d], len(b.words[d])
        for n, w in enumerate(b.words[d]):
            w, old = int(w), int(z[n])
            if w not in tables:
                tables[w] = AliasTable(_phi(b, w, cfg))
                b.ops["alias_builds"] += 1
            stale, cur = tables[w], old

            def p(k: int, w=w, old=old, cd=cd) -> float:
                own = k == old
                return (b.cw[w][k] - own + cfg.beta) / (b.ck[k] - own + b.vocab * cfg.beta) * (cd[k] - own + cfg.a)

            u = rng.block(epoch, doc, n, 40, 5 * mh_steps)
            for s in range(mh_steps):
                v = u[5 * s : 5 * s + 5]
                new = int(z[int(v[1] * length)]) if v[0] * (length + cfg.topics * cfg.a) < length else int(v[1] * cfg.topics)
                b.ops["random_reads"] += 2
                b.proposed += 1
                if v[2] * p(cur) * (cd[new] + cfg.a) <= p(new) * (cd[cur] + cfg.a):
                    cur = new
                    b.accepted += 1
                new = stale.draw(v[3])
                b.ops["random_reads"] += 2
                b.proposed += 1
                if v[4] * p(cur) * stale.weights[new] <= p(new) * stale.weights[cur]:
                    cur = new
                    b.accepted += 1
            b.ops["proposals"] += 2 * mh_steps
            if cur != old:
                z[n] = cur
                for step, k in ((-1, old), (1, cur)):
                    b.cw[w][k] += step
                    b.ck[k] += step
                    cd[k] += step


def prime(b: Block, cfg: TopicConfig, rng: CounterRng, count: int | None = None, epoch: int = 0) -> None:
    """Document candidates for the next word pass."""
    n_c = cfg.mh_init if count is None else count
    made = []
    for d, doc in enumerate(b.docs):
        z, length, own = b.topics[d], len(b.words[d]), []
        for n in range(length):
            c = []
            for i in range(n_c):
                jump = rng.uniform(epoch, doc, n, 400 + 2 * i) * (length + cfg.topics * cfg.a) < length
                v = rng.uniform(epoch, doc, n, 401 + 2 * i)
                c.append(int(z[int(v * length)]) if jump else int(v * cfg.topics))
            own.append(c)
        made.append(own)
    b.candidates = made
    b.ops["proposals"] += n_c * sum(map(len, b.words))


def word_pass(b: Block, cfg: TopicConfig, epoch: int, rng: CounterRng, generate: int) -> None:
    """Word order, counts frozen: settle document candidates with the word's factor, then draw word candidates."""
    order = defaultdict(list)
    for d, ws in enumerate(b.words):
        for n, w in enumerate(ws):
            order[int(w)].append((d, n))
    tail = b.vocab * cfg.beta if cfg.smoothing == "v_beta" else cfg.beta
    new = [z.copy() for z in b.topics]
    b.proposed = b.accepted = 0
    for w in sorted(order):
        phi, weights = _phi(b, w, cfg), (b.cw[w] + cfg.beta) / (b.ck + tail)
        run = np.cumsum(weights)
        for d, n in order[w]:
            cur, doc = int(b.topics[d][n]), b.docs[d]
            for i, c in enumerate(b.candidates[d][n]):
                b.proposed += 1
                if rng.uniform(epoch, doc, n, 100 + i) <= min(1.0, phi[c] / phi[cur]):
                    cur = c
                    b.accepted += 1
            new[d][n] = cur
            b.candidates[d][n] = [int(np.searchsorted(run, rng.uniform(epoch, doc, n, 200 + i) * run[-1] * (1 - 1e-15), side="left")) for i in range(generate)]
    b.topics = new
    b.ops["proposals"] += generate * sum(map(len, b.words))


def doc_pass(b: Block, cfg: TopicConfig, epoch: int, rng: CounterRng, generate: int) -> None:
    """Document order, C_d from the assignments: settle word candidates with the document's factor, then draw document candidates."""
    b.proposed = b.accepted = 0
    for d, doc in enumerate(b.docs):
        cd, z = b.cd(d, cfg.topics), b.topics[d].copy()
        for n in range(len(z)):
            cur = int(z[n])
            for i, c in enumerate(b.candidates[d][n]):
                b.proposed += 1
                r = (cd[c] + cfg.a) / (cd[cur] + cfg.a)
                if cfg.smoothing == "beta":
                    r *= (b.ck[c] + cfg.beta) * (b.ck[cur] + b.vocab * cfg.beta) / ((b.ck[c] + b.vocab * cfg.beta) * (b.ck[cur] + cfg.beta))
                if rng.uniform(epoch, doc, n, 300 + i) <= min(1.0, r):
                    cur = c
                    b.accepted += 1
            z[n] = cur
        b.topics[d] = z
    prime(b, cfg, rng, generate, epoch)


def mh_twopass(b: Block, cfg: TopicConfig, epoch: int, rng: CounterRng, steps) -> None:
    """Word pass, then doc pass; `steps` hands the counts over after each."""
    if b.candidates is None:
        prime(b, cfg, rng)
    word_pass(b, cfg, epoch, rng, steps.generate)
    steps.after(b.proposed, b.accepted)
    totals = [b.proposed, b.accepted]
    recount(b, cfg)
    doc_pass(b, cfg, epoch, rng, steps.generate)
    steps.after(b.proposed, b.accepted)
    b.proposed, b.accepted = b.proposed + totals[0], b.accepted + totals[1]
    recount(b, cfg)


def recount(b: Block, cfg: TopicConfig) -> None:
    """Counts of a block that is the whole corpus, from its assignments."""
    fresh = block_of(b.docs, b.words, b.topics, b.vocab, cfg.topics)
    b.cw, b.ck = fresh.cw, fresh.ck


def hybrid(b: Block, cfg: TopicConfig, epoch: int, rng: CounterRng, steps) -> None:
    """Short documents (or few topics) by sa_tree first, then the long ones by mh_twopass on the merged counts."""
    few = cfg.topics <= cfg.topic_threshold
    is_sa = [few or len(w) <= cfg.len_threshold for w in b.words]
    for flag in (True, False):
        own = [i for i, s in enumerate(is_sa) if s is flag]
        if not own:
            continue
        part = Block([b.docs[i] for i in own], [b.words[i] for i in own], [b.topics[i] for i in own], b.cw, b.ck, b.vocab, [b.candidates[i] for i in own] if b.candidates and not flag else None, b.ops)
        if flag:
            sa_tree(part, cfg, epoch, rng)
        else:
            if part.candidates is None:
                prime(part, cfg, rng)
            word_pass(part, cfg, epoch, rng, steps.generate)
            steps.after(part.proposed, part.accepted)
            doc_pass(part, cfg, epoch, rng, steps.generate)
            steps.after(part.proposed, part.accepted)
            if b.candidates is None:
                b.candidates = [[] for _ in b.docs]
            for i, c in zip(own, part.candidates, strict=True):
                b.candidates[i] = c
        for i, z in zip(own, part.topics, strict=True):
            b.topics[i] = z
        recount(b, cfg)


SAMPLERS = ("dense", "sa_tree", "sa_alias", "mh_interleaved", "mh_twopass", "hybrid")


def log_joint(b: Block, cfg: TopicConfig) -> float:
    """Log joint likelihood of a block that is the whole corpus."""
    from math import lgamma

    total, ka = 0.0, cfg.topics * cfg.a
    for d in range(len(b.docs)):
        cd = b.cd(d, cfg.topics)
        total += lgamma(ka) - lgamma(ka + cd.sum()) + sum(lgamma(cfg.a + c) - lgamma(cfg.a) for c in cd if c)
    vb = b.vocab * cfg.beta
    total += sum(lgamma(vb) - lgamma(vb + c) for c in b.ck)
    return total + sum(lgamma(cfg.beta + c) - lgamma(cfg.beta) for row in b.cw.values() for c in row if c)
