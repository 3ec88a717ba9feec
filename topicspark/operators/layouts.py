"""The word-major layout of a corpus, and the way back from its tokens to their documents.

Tokens travel packed: those of some documents for one group of words, or of one group of documents, are one message.
A message lists its documents once; a token is a place in these documents laid end to end, and places of one word are
kept as steps from one to the next.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .state import in_steps
from .vector import ranges

#: About so many tokens are one group of words, or of documents.
GROUP_TOKENS = 2_000_000
#: Stands for a missing id.
NO_ID = -(1 << 63)
MESSAGE = "part int, payload binary"


def _planes(x: np.ndarray) -> bytes:
    """Bytes of numbers by significance, as most high ones are zero."""
    return np.ascontiguousarray(x.view(np.uint8).reshape(len(x), x.itemsize).T).tobytes()


def _numbers(raw: np.ndarray, at: int, n: int, kind) -> tuple[np.ndarray, int]:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(raw[at : at + n * size].reshape(size, n).T).view(kind).reshape(n), at + n * size


def pack(docs: np.ndarray, lengths: np.ndarray, word: np.ndarray, place: np.ndarray, topic: np.ndarray) -> bytes:
    """Tokens in the order of (word, place) -> one message."""
    first = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]])) if len(word) else np.empty(0, np.int64)
    step = np.diff(place, prepend=0)
    step[first] = place[first]
    body = b"".join([
        np.array([len(docs), len(first), len(word)], np.int64).tobytes(), _planes(np.diff(docs, prepend=0).astype(np.int64)), _planes(lengths.astype(np.int32)),
        _planes(np.diff(word[first], prepend=0).astype(np.int32)), _planes(np.diff(first, append=len(word)).astype(np.int32)), _planes(step.astype(np.int32)), _planes(topic.astype(np.int16)),
    ])
    return _pressed(body)


def pack_documents(docs: np.ndarray, lengths: np.ndarray, word: np.ndarray, topic: np.ndarray) -> bytes:
    """Whole documents, laid end to end -> one message."""
    head = np.array([len(docs), len(word)], np.int64).tobytes()
    return _pressed(b"".join([head, _planes(docs.astype(np.int64)), _planes(lengths.astype(np.int32)), _planes(word.astype(np.int32)), _planes(topic.astype(np.int16))]))


def unpack_documents(message: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    raw = _opened(message)
    (n_docs, n), at = raw[:16].view(np.int64), 16
    docs, at = _numbers(raw, at, n_docs, np.int64)
    lengths, at = _numbers(raw, at, n_docs, np.int32)
    word, at = _numbers(raw, at, n, np.int32)
    return docs, lengths.astype(np.int64), word, _numbers(raw, at, n, np.int16)[0]


def _pressed(body: bytes) -> bytes:
    return len(body).to_bytes(8, "little") + pa.compress(body, codec="zstd", asbytes=True)


def _opened(message: bytes) -> np.ndarray:
    return np.frombuffer(pa.decompress(message[8:], int.from_bytes(message[:8], "little"), codec="zstd"), np.uint8)


def unpack(message: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """docs, lengths, word, place and topic of a message."""
    raw = _opened(message)
    (n_docs, n_words, n), at = raw[:24].view(np.int64), 24
    docs, at = _numbers(raw, at, n_docs, np.int64)
    lengths, at = _numbers(raw, at, n_docs, np.int32)
    words, at = _numbers(raw, at, n_words, np.int32)
    counts, at = _numbers(raw, at, n_words, np.int32)
    step, at = _numbers(raw, at, n, np.int32)
    topic, at = _numbers(raw, at, n, np.int16)
    run, first = np.cumsum(step, dtype=np.int64), np.cumsum(counts, dtype=np.int64) - counts
    before = np.where(first > 0, run[first - 1], 0) if n else np.empty(0, np.int64)
    return np.cumsum(docs), lengths.astype(np.int64), np.repeat(np.cumsum(words), counts), run - np.repeat(before, counts), topic


def _ids(column) -> np.ndarray:
    return column.cast(pa.int64()).fill_null(NO_ID).to_numpy()


def _lists(column) -> tuple[np.ndarray, np.ndarray]:
    lists = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64), pc.list_flatten(lists).to_numpy(zero_copy_only=False)


def _dealt(key: np.ndarray, parts: int, order: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """Each part that has tokens, and its tokens in the given order."""
    order = order[np.argsort(key[order] % parts, kind="stable")]
    ends = np.searchsorted(key[order] % parts, np.arange(parts + 1))
    yield from ((p, order[ends[p] : ends[p + 1]]) for p in range(parts) if ends[p] < ends[p + 1])


def _messages(packed: list[tuple[int, bytes]]) -> pa.Table:
    return pa.table([pa.array([p for p, _ in packed], pa.int32()), pa.array([m for _, m in packed], pa.binary())], names=["part", "payload"])


def groups(docs: DataFrame) -> int:
    tokens = docs.agg(F.sum(F.size("w"))).first()[0] or 0
    return max(1, -(-tokens // GROUP_TOKENS))


def to_words(docs: DataFrame, parts: int) -> DataFrame:
    """(doc_id, w, z) -> messages to the groups of words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in in_steps(batches, "w", GROUP_TOKENS // 2):
            n, word = _lists(b.column("w"))
            topic, order = _lists(b.column("z"))[1], np.argsort(word, kind="stable")
            packed = [(p, pack(_ids(b.column("doc_id")), n, word[at], at, topic[at])) for p, at in _dealt(word, parts, order)]
            yield from _messages(packed).to_batches()

    return docs.select("doc_id", "w", "z").mapInArrow(run, MESSAGE)


def in_groups(docs: DataFrame, parts: int) -> DataFrame:
    """(doc_id, w, z) -> whole documents in messages to their groups."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in in_steps(batches, "w", GROUP_TOKENS // 2):
            ids, (n, word), topic = _ids(b.column("doc_id")), _lists(b.column("w")), _lists(b.column("z"))[1]
            starts, packed = np.cumsum(n) - n, []
            for p, own in _dealt(ids, parts, np.arange(len(ids))):
                at = ranges(starts[own], n[own])
                packed.append((p, pack_documents(ids[own], n[own], word[at], topic[at])))
            yield from _messages(packed).to_batches()

    return docs.select("doc_id", "w", "z").mapInArrow(run, MESSAGE)


def to_documents(messages: DataFrame, parts: int) -> DataFrame:
    """Messages to groups of words -> each group's tokens put in the order (word, document, place), and sent to the groups of documents."""

    def run(sent: pa.Table) -> pa.Table:
        docs, lengths, word, doc, pos, topic = (list() for _ in range(6))
        held = 0
        for m in sent["payload"]:
            ids, n, w, place, z = unpack(m.as_py())
            at = np.searchsorted(np.cumsum(n), place, side="right")
            for x, more in zip((docs, lengths, word, doc, pos, topic), (ids, n, w, at + held, place - (np.cumsum(n) - n)[at], z), strict=True):
                x.append(more)
            held += len(ids)
        docs, lengths, word, doc, pos, topic = (np.concatenate(x) for x in (docs, lengths, word, doc, pos, topic))
        ranked = np.argsort(docs, kind="stable")  # a document's tokens come in one message, so its row stands once
        rank = np.empty(len(docs), np.int64)
        rank[ranked] = np.arange(len(docs))
        docs, lengths, doc = docs[ranked], lengths[ranked], rank[doc]
        order = np.lexsort((pos, doc, word))
        packed = []
        for p, at in _dealt(docs[doc], parts, order):
            own = np.unique(doc[at])
            starts = np.cumsum(lengths[own]) - lengths[own]
            packed.append((p, pack(docs[own], lengths[own], word[at], starts[np.searchsorted(own, doc[at])] + pos[at], topic[at])))
        return _messages(packed)

    return messages.groupBy("part").applyInArrow(run, MESSAGE)


def compared(docs: DataFrame, back: DataFrame, parts: int) -> DataFrame:
    """(word_id, tokens, topic_sum, missing): tokens of the word-major layout, and those whose document has not this word and topic there."""

    def run(own: pa.Table, sent: pa.Table) -> pa.Table:
        held = [unpack_documents(m.as_py()) for m in own["payload"]]
        ids, n, words, topics = (np.concatenate(x) for x in zip(*held, strict=True)) if held else (np.empty(0, np.int64),) * 4
        starts = np.cumsum(n) - n
        ranked = np.argsort(ids, kind="stable")
        ids = ids[ranked]
        got = []
        for m in sent["payload"]:
            docs, lengths, word, place, topic = unpack(m.as_py())
            doc = np.searchsorted(np.cumsum(lengths), place, side="right")
            pos = place - (np.cumsum(lengths) - lengths)[doc]
            at = np.minimum(np.searchsorted(ids, docs), max(0, len(ids) - 1))
            row = ranked[at][doc] if len(ids) else np.zeros(len(doc), np.int64)
            ok = (ids[at] == docs)[doc] if len(ids) else np.zeros(len(doc), bool)
            ok[ok] = pos[ok] < n[row[ok]]
            spot = starts[row[ok]] + pos[ok]
            ok[ok] = (words[spot] == word[ok]) & (topics[spot] == topic[ok])
            w, of = np.unique(word, return_inverse=True)
            got.append((w, np.bincount(of), np.bincount(of, weights=topic), np.bincount(of, weights=~ok)))
        columns = [np.concatenate(x) for x in zip(*got, strict=True)] if got else [np.empty(0)] * 4
        return pa.table([pa.array(x.astype(t)) for x, t in zip(columns, (np.int32, np.int64, np.int64, np.int64), strict=True)], names=["word_id", "tokens", "topic_sum", "missing"])

    rows = in_groups(docs, parts).groupBy("part").cogroup(back.groupBy("part")).applyInArrow(run, "word_id int, tokens long, topic_sum long, missing long")
    return rows.groupBy("word_id").agg(*[F.sum(c).alias(c) for c in ("tokens", "topic_sum", "missing")])
