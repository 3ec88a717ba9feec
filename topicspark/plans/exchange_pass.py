"""One sampling pass over a unit of words with the parameter exchange spelled out.

A server is a group of a shuffle that owns the count rows of its word ranges. In a pass each worker (a block of documents)

1. asks the servers for the rows of the words it samples itself, and sends, for the words that are pushed, one message a
   server and document: the document's count row once, and the places, words and topics of its pushed tokens;
2. samples: workers with the rows they got, servers with the messages, unpacked only there;
3. and 4. new topics of pushed tokens come back to the documents; the counts of both sides follow from the assignments.

Counts are frozen for the pass and draws depend on the token alone, so where a token is sampled changes nothing.
Rows and document rows travel encoded (`codec`), and the owner of a row follows the placement.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import TopicConfig
from ..functions.shared import stored
from ..operators import vector
from ..operators.encoding import decode_table, encode_table
from ..operators.exchange import decide_words
from ..operators.placement import greedy_servers, hash_server, range_slices, skew_aware_slices, word_costs
from ..operators.state import word_topic

#: Words that a bitmap of pushed words may cover (32 MB).
MOST_WORDS = 1 << 28
RESPONSE = "at_block int, word_id int, payload binary"
MESSAGE = "server int, doc_id long, cd binary, pos array<int>, w array<int>, z array<int>"
CHANGE = "doc_id long, pos array<int>, z array<int>"


@dataclass(frozen=True)
class Layout:
    """Word ranges (`firsts`, the least word of each, ascending), the server of each range, and its unit of synchronisation."""

    firsts: np.ndarray
    server: np.ndarray
    unit: np.ndarray

    def range_of(self, words: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.firsts, words, side="right") - 1


def make_layout(degrees: DataFrame, cfg: TopicConfig, vocab: int, parts: int, placement: str, ranges: int, servers: int, units: int) -> Layout:
    """Ranges of about equal cost dealt greedily ('skew'), or of equal word counts dealt by hash ('range_hash')."""
    costs = stored(word_costs(degrees, cfg.topics, parts), "word-costs")
    if placement == "skew":
        sliced = stored(skew_aware_slices(costs, ranges), "slices")
        owner = {r["slice"]: r["server"] for r in greedy_servers(sliced, servers).collect()}
    elif placement == "range_hash":
        sliced = range_slices(costs, max(1, vocab), ranges)
        owner = {r["slice"]: r["server"] for r in sliced.select("slice").distinct().select("slice", hash_server(F.col("slice"), servers).alias("server")).collect()}
    else:
        raise ValueError(f"unknown placement {placement}")
    rows = sorted((r["lo"], r["slice"]) for r in sliced.groupBy("slice").agg(F.min("word_id").alias("lo")).collect())  # `ranges` rows
    n = max(1, len(rows))
    return Layout(np.array([lo for lo, _ in rows], dtype=np.int64), np.array([owner[s] for _, s in rows], dtype=np.int32), np.arange(len(rows)) * units // n)


def pushed_words(degrees: DataFrame, cfg: TopicConfig, parts: int, cache: DataFrame | None) -> DataFrame:
    """(word_id) of the words that are cheaper to push, by the sizes of the last epoch if there are any."""
    return decide_words(degrees, parts, cfg.topics, cache, cfg.len_threshold).where("side = 'push'").select("word_id")


def bitmap(words: DataFrame, vocab: int) -> np.ndarray:
    """One bit a word; 64 words a row reach the driver, and the size is checked."""
    if vocab > MOST_WORDS:
        raise ValueError("too many words for a bitmap of the pushed ones")
    rows = words.groupBy(F.shiftright("word_id", 6).alias("at")).agg(F.bit_or(F.expr("shiftleft(1L, word_id & 63)")).alias("bits")).toArrow()
    out = np.zeros(vocab // 64 + 1, dtype=np.uint64)
    out[rows.column("at").to_numpy()] = rows.column("bits").to_numpy().view(np.uint64)
    return out


def _has(bits: np.ndarray | None, words: np.ndarray) -> np.ndarray:
    if bits is None:
        return np.zeros(len(words), dtype=bool)
    return (bits[words >> 6] >> (words & 63).astype(np.uint64) & np.uint64(1)).astype(bool)


def _lists(starts: np.ndarray, values: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(starts, pa.int32()), pa.array(values.astype(np.int32)))


def _laid_out(column) -> tuple[np.ndarray, np.ndarray]:
    lists = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64), pc.list_flatten(lists).to_numpy(zero_copy_only=False)


def _tokens(docs) -> vector.Tokens:
    sizes, words = _laid_out(docs.column("w"))
    return vector.Tokens.laid_out(docs.column("doc_id").to_numpy().astype(np.int64), sizes, words, _laid_out(docs.column("z"))[1])


@dataclass
class Exchange:
    """What one pass needs to know: all of it is small and goes to the tasks with the code."""

    cfg: TopicConfig
    layout: Layout
    blocks: int
    compact: bool
    pushed: np.ndarray | None = None
    unit: int | None = None
    #: A server works in so many parts, each a group of its own: what it is asked for and sent grows with the corpus, its tasks don't.
    parts: int = 1

    def mine(self, words: np.ndarray) -> np.ndarray:
        """Tokens of this unit."""
        if self.unit is None:
            return np.ones(len(words), dtype=bool)
        return self.layout.unit[self.layout.range_of(words)] == self.unit

    def tokens(self, state: DataFrame) -> DataFrame:
        """(word_id, topic) of the unit's tokens: a unit is one run of words, so the rest never leaves its array."""
        t = F.arrays_zip("w", "z")
        if self.unit is not None:
            at = np.flatnonzero(self.layout.unit == self.unit)
            lo = int(self.layout.firsts[at[0]]) if len(at) else 0
            hi = (int(self.layout.firsts[at[-1] + 1]) if at[-1] + 1 < len(self.layout.firsts) else 1 << 31) if len(at) else 0
            t = F.filter(t, lambda x: (x["w"] >= lo) & (x["w"] < hi))
        return state.select(F.explode(t).alias("t")).select(F.col("t.w").alias("word_id"), F.col("t.z").cast("int").alias("topic"))

    def word_rows(self, counts: DataFrame) -> DataFrame:
        """(word_id, topic, n) of the unit's words -> server, word_id, payload."""
        packed = F.array_sort(F.collect_list(F.struct("topic", "n")))
        rows = counts.groupBy("word_id").agg(packed.alias("row")).select("word_id", F.transform("row", lambda x: x["topic"]).alias("ks"), F.transform("row", lambda x: x["n"]).alias("ns"))

        def run(batches):
            for b in batches:
                words = b.column(0).to_numpy().astype(np.int64)
                own = np.flatnonzero(self.mine(words))
                b, words = b.take(pa.array(own)), words[own]
                sizes, ks = _laid_out(b.column(1))
                payload = encode_table(sizes, ks, _laid_out(b.column(2))[1], self.cfg.topics, self.compact)
                yield pa.RecordBatch.from_arrays([pa.array(self.layout.server[self.layout.range_of(words)]), b.column(0).cast(pa.int32()), payload], ["server", "word_id", "payload"])

        return rows.mapInArrow(run, "server int, word_id int, payload binary")

    def requests(self, placed: DataFrame) -> DataFrame:
        """(block, w) -> at_block, server, word_id: the rows that each block asks for, once."""

        def run(batches):
            for b in batches:
                sizes, words = _laid_out(b.column(1))
                block = np.repeat(b.column(0).to_numpy().astype(np.int64), sizes)
                words = words.astype(np.int64)
                go = self.mine(words) & ~_has(self.pushed, words)
                pair = np.unique(block[go] << 32 | words[go])
                words = pair & ((1 << 32) - 1)
                yield pa.RecordBatch.from_arrays([pa.array((pair >> 32).astype(np.int32)), pa.array(self.layout.server[self.layout.range_of(words)]), pa.array(words.astype(np.int32))], ["at_block", "server", "word_id"])

        return placed.select(F.col("block").cast("int").alias("block"), "w").mapInArrow(run, "at_block int, server int, word_id int").distinct()

    def responses(self, placed: DataFrame, rows: DataFrame) -> DataFrame:
        """Each server answers the requests for its rows."""

        def run(asked: pa.Table, held: pa.Table) -> pa.Table:
            words = held["word_id"].to_numpy().astype(np.int64)
            order = np.argsort(words, kind="stable")
            want = asked["word_id"].to_numpy().astype(np.int64)
            at = np.minimum(np.searchsorted(words[order], want), max(0, len(words) - 1))
            found = np.flatnonzero(words[order][at] == want) if len(words) else np.empty(0, np.int64)
            picked = held["payload"].combine_chunks().take(pa.array(order[at[found]])) if len(found) else pa.array([], pa.binary())
            return pa.table([asked["at_block"].combine_chunks().take(pa.array(found)), asked["word_id"].combine_chunks().take(pa.array(found)), picked], names=["at_block", "word_id", "payload"])

        part = F.pmod("word_id", F.lit(self.parts)).alias("part")
        return self.requests(placed).groupBy("server", part).cogroup(rows.groupBy("server", part)).applyInArrow(run, RESPONSE)

    def messages(self, placed: DataFrame) -> DataFrame:
        """(doc_id, w, z) -> MESSAGE: for each document and server its pushed tokens, with its count row once."""

        def run(batches):
            for b in batches:
                t = _tokens(b)
                go = np.flatnonzero(self.mine(t.word) & _has(self.pushed, t.word))
                server = self.layout.server[self.layout.range_of(t.word[go])]
                order = np.lexsort((t.pos[go], server, t.index[go]))
                go, server = go[order], server[order]
                first = np.flatnonzero(np.concatenate([[True], (np.diff(t.index[go]) != 0) | (np.diff(server) != 0)])) if len(go) else np.empty(0, np.int64)
                keys, counts, at_doc = t.doc_counts(self.cfg.topics)
                doc = t.index[go][first]
                n = np.diff(at_doc)[doc]
                spots = vector.ranges(at_doc[doc], n)
                cd = encode_table(n, keys[spots] % self.cfg.topics, counts[spots], self.cfg.topics, self.compact)
                starts = np.append(first, len(go))
                yield pa.RecordBatch.from_arrays([pa.array(server[first].astype(np.int32)), pa.array(t.doc[go][first]), cd, *(_lists(starts, x[go]) for x in (t.pos, t.word, t.topic))], ["server", "doc_id", "cd", "pos", "w", "z"])

        return placed.select("doc_id", "w", "z").mapInArrow(run, MESSAGE)

    def rows_of(self, table: pa.Table) -> vector.Rows:
        sizes, ks, ns = decode_table(table["payload"].combine_chunks(), self.cfg.topics, self.compact)
        go = ns > 0
        if not go.all():  # dense rows list zeros too
            sizes = np.bincount(np.repeat(np.arange(len(sizes)), sizes)[go], minlength=len(sizes))
        return vector.Rows.laid_out(table["word_id"].to_numpy().astype(np.int64), sizes, ks[go], ns[go], self.cfg.topics)

    def at_servers(self, messages: DataFrame, rows: DataFrame, epoch: int, vocab: int, ck: np.ndarray, draws: str) -> DataFrame:
        """Pushed tokens sampled where the rows are: messages are unpacked here, document by document. A server's parts all hold its rows of pushed words."""

        def wanted(batches):
            for b in batches:
                yield b.filter(pa.array(_has(self.pushed, b.column(1).to_numpy().astype(np.int64))))

        def run(sent: pa.Table, held: pa.Table) -> pa.Table:
            sizes, words = _laid_out(sent["w"])
            starts = np.concatenate([[0], np.cumsum(sizes)])
            index = np.repeat(np.arange(len(sizes)), sizes)
            doc = sent["doc_id"].to_numpy().astype(np.int64)
            t = vector.Tokens(doc[index], _laid_out(sent["pos"])[1].astype(np.int64), words.astype(np.int64), _laid_out(sent["z"])[1].astype(np.int64), starts, index)
            n, ks, ns = decode_table(sent["cd"].combine_chunks(), self.cfg.topics, self.compact)
            keys = np.repeat(np.arange(len(n)), n) * self.cfg.topics + ks
            go = ns > 0
            cd = (keys[go], ns[go], np.searchsorted(keys[go], np.arange(len(n) + 1) * self.cfg.topics))
            z = vector.sa_pass(t, self.rows_of(held), ck, vocab, self.cfg, epoch, draws=vector.Draws(self.cfg.seed, draws), doc_rows=cd) if len(words) else np.empty(0, np.int64)
            return pa.table([sent["doc_id"], sent["pos"], _lists(starts, z)], names=["doc_id", "pos", "z"])

        part = F.pmod(F.xxhash64("doc_id"), F.lit(self.parts)).cast("int").alias("part")
        held = rows.mapInArrow(wanted, rows.schema).withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(self.parts - 1))))
        return messages.groupBy("server", part).cogroup(held.groupBy("server", "part")).applyInArrow(run, CHANGE)

    def at_workers(self, placed: DataFrame, responses: DataFrame, epoch: int, vocab: int, ck: np.ndarray, draws: str) -> DataFrame:
        """The other tokens of the unit, sampled at their documents with the rows that came."""

        def run(docs: pa.Table, held: pa.Table) -> pa.Table:
            t = _tokens(docs)
            go = np.flatnonzero(self.mine(t.word) & ~_has(self.pushed, t.word))
            part = t.only(go)
            z = vector.sa_pass(part, self.rows_of(held), ck, vocab, self.cfg, epoch, draws=vector.Draws(self.cfg.seed, draws), doc_rows=t.doc_counts(self.cfg.topics)) if len(go) else np.empty(0, np.int64)
            return pa.table([docs["doc_id"], _lists(part.starts, part.pos), _lists(part.starts, z)], names=["doc_id", "pos", "z"])

        return placed.select("block", "doc_id", "w", "z").groupBy("block").cogroup(responses.groupBy("at_block")).applyInArrow(run, CHANGE)


def exchanged_pass(state: DataFrame, counts_of: DataFrame, ex: Exchange, epoch: int, vocab: int, ck: np.ndarray, draws: str = "mix") -> DataFrame:
    """Sparsity-aware pass over the unit's tokens of `state` -> CHANGE rows, the new topics by place."""
    rows = stored(ex.word_rows(word_topic(ex.tokens(counts_of))), "word-rows")
    placed = state.withColumn("block", F.pmod(F.xxhash64("doc_id"), F.lit(ex.blocks)).cast("int"))
    out = ex.at_workers(placed, ex.responses(placed, rows), epoch, vocab, ck, draws)
    if ex.pushed is not None:
        out = out.unionByName(ex.at_servers(ex.messages(placed), rows, epoch, vocab, ck, draws))
    return out


def apply_changes(state: DataFrame, changes: DataFrame) -> DataFrame:
    """New topics put in their places; the rest of each row stays."""
    by_doc = changes.groupBy("doc_id").agg(F.collect_list("pos").alias("_pos"), F.collect_list("z").alias("_z"))
    joined = state.join(by_doc, "doc_id", "left").select(*state.columns, F.flatten("_pos").alias("_pos"), F.flatten("_z").alias("_z"))
    names, at = state.columns, state.columns.index("z")

    def run(batches):
        for b in batches:
            sizes, z = _laid_out(b.column(at))
            starts = np.concatenate([[0], np.cumsum(sizes)])
            n, pos = _laid_out(b.column("_pos"))
            z = z.astype(np.int32).copy()
            z[np.repeat(starts[:-1], n) + pos] = _laid_out(b.column("_z"))[1]
            columns = [b.column(c) for c in names]
            columns[at] = _lists(starts, z)
            yield pa.RecordBatch.from_arrays(columns, names)

    return joined.mapInArrow(run, state.schema)


def bytes_moved(state: DataFrame, counts_of: DataFrame, ex: Exchange) -> DataFrame:
    """One row: bytes of the rows that servers answer with, of the messages pushed to them (four bytes a number besides the
    encoded document row), and how many of either."""
    rows = stored(ex.word_rows(word_topic(ex.tokens(counts_of))), "word-rows")
    placed = state.withColumn("block", F.pmod(F.xxhash64("doc_id"), F.lit(ex.blocks)).cast("int"))
    pulled = ex.responses(placed, rows).agg(F.count("*").alias("rows_pulled"), F.coalesce(F.sum(F.octet_length("payload")), F.lit(0)).alias("bytes_pulled"))
    size = F.octet_length("cd") + 12 * F.size("pos")
    messages = ex.messages(placed) if ex.pushed is not None else placed.sparkSession.createDataFrame([], MESSAGE)
    pushed = messages.agg(F.count("*").alias("messages"), F.coalesce(F.sum(F.size("pos")), F.lit(0)).alias("tokens_pushed"), F.coalesce(F.sum(size), F.lit(0)).alias("bytes_pushed"))
    return pulled.crossJoin(F.broadcast(pushed))
