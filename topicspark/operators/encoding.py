"""Compact encoding of count rows, and the plain sparse format it is compared with.

A row is a 4-byte length (equal to the topics: dense, else the non-zeros), a type byte for the width of its
values (1, 2 or 4 bytes by the largest), keys if sparse (1 byte for up to 256 topics, 2 up to 65 536, else
4) and values.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def width(largest: int) -> int:
    return 1 if largest <= 255 else 2 if largest <= 65535 else 4


def key_width(topics: int) -> int:
    return 1 if topics <= 256 else 2 if topics <= 65536 else 4


def encode_row(keys, values, topics: int) -> bytes:
    keys, values = np.asarray(keys), np.asarray(values)
    order = np.argsort(keys, kind="stable")
    keys, values = keys[order], values[order]
    w = width(int(values.max()) if len(values) else 0)
    head = struct.pack("<IB", len(keys), w)
    body = values.astype(f"<u{w}").tobytes()
    return head + body if len(keys) == topics else head + keys.astype(f"<u{key_width(topics)}").tobytes() + body


def decode_row(data: bytes, topics: int) -> tuple[np.ndarray, np.ndarray]:
    n, w = struct.unpack_from("<IB", data)
    kw = key_width(topics)
    if n == topics:
        return np.arange(topics), np.frombuffer(data, f"<u{w}", n, 5).astype(np.int64)
    keys = np.frombuffer(data, f"<u{kw}", n, 5).astype(np.int64)
    return keys, np.frombuffer(data, f"<u{w}", n, 5 + n * kw).astype(np.int64)


def value_width(largest: Column) -> Column:
    return F.when(largest <= 255, 1).when(largest <= 65535, 2).otherwise(4)


def encoded_size(nnz: Column, largest: Column, topics: int) -> Column:
    """Bytes of a compact row."""
    w = value_width(largest)
    return F.when(nnz == topics, F.lit(5) + nnz * w).otherwise(F.lit(5) + nnz * (w + key_width(topics))).cast("long")


def csr_size(nnz: Column) -> Column:
    """Bytes of a row with 4-byte keys and values and a row pointer."""
    return (nnz * 8 + 8).cast("long")


def _bytes_of(values: np.ndarray, each: int) -> np.ndarray:
    """Little-endian bytes of whole numbers, `each` a number."""
    return np.ascontiguousarray(values.astype(f"<u{each}")).view(np.uint8)


def encode_table(sizes: np.ndarray, keys: np.ndarray, values: np.ndarray, topics: int, compact: bool = True) -> pa.Array:
    """All rows of a batch at once: rows lie end to end, keys ascending within a row; as `encode_row` or as 4-byte keys and values."""
    sizes, keys, values = (np.asarray(x, dtype=np.int64) for x in (sizes, keys, values))
    starts = np.cumsum(sizes) - sizes
    if compact:
        largest = np.maximum.reduceat(np.append(values, 0), np.minimum(starts, len(values))) if len(sizes) else np.empty(0, np.int64)
        w = np.where(sizes == 0, 1, np.where(largest <= 255, 1, np.where(largest <= 65535, 2, 4)))
        kw = np.where(sizes == topics, 0, key_width(topics))
    else:
        w, kw = np.full(len(sizes), 4), np.full(len(sizes), 4)
    head = 5 if compact else 8
    length = head + sizes * (w + kw)
    ends = np.concatenate([[0], np.cumsum(length)])
    out = np.zeros(int(ends[-1]), dtype=np.uint8)
    at = ends[:-1]
    out[(at[:, None] + np.arange(4)).ravel()] = _bytes_of(sizes, 4)
    if compact:
        out[at + 4] = w
    for value_bytes in (1, 2, 4):
        for key_bytes in (0, 1, 2, 4):
            rows = np.flatnonzero((w == value_bytes) & (kw == key_bytes) & (sizes > 0))
            if not len(rows):
                continue
            n = sizes[rows]
            inside = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
            source = np.repeat(starts[rows], n) + inside
            for each, what, before in ((key_bytes, keys, 0), (value_bytes, values, n * key_bytes)):
                if each:
                    spot = np.repeat(at[rows] + head + before, n) + inside * each
                    out[(spot[:, None] + np.arange(each)).ravel()] = _bytes_of(what[source], each)
    return pa.Array.from_buffers(pa.large_binary(), len(sizes), [None, pa.py_buffer(ends.astype(np.int64).tobytes()), pa.py_buffer(out.tobytes())]).cast(pa.binary())


def decode_table(payloads: pa.Array, topics: int, compact: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Payloads of encode_table -> sizes, keys and values end to end."""
    big = payloads.cast(pa.large_binary())
    ends = np.frombuffer(big.buffers()[1], dtype=np.int64)[big.offset : big.offset + len(big) + 1] if len(big) else np.zeros(1, np.int64)
    raw = np.frombuffer(big.buffers()[2], dtype=np.uint8) if len(big) and big.buffers()[2] is not None else np.empty(0, np.uint8)
    at, head = ends[:-1], 5 if compact else 8
    sizes = raw[at[:, None] + np.arange(4)].astype(np.int64) @ (1 << 8 * np.arange(4)) if len(at) else np.empty(0, np.int64)
    w = raw[at + 4].astype(np.int64) if compact else np.full(len(at), 4)
    kw = np.where(sizes == topics, 0, key_width(topics)) if compact else np.full(len(at), 4)
    starts = np.cumsum(sizes) - sizes
    keys, values = np.empty(int(sizes.sum()), np.int64), np.empty(int(sizes.sum()), np.int64)
    for value_bytes in (1, 2, 4):
        for key_bytes in (0, 1, 2, 4):
            rows = np.flatnonzero((w == value_bytes) & (kw == key_bytes) & (sizes > 0))
            if not len(rows):
                continue
            n = sizes[rows]
            inside = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
            into = np.repeat(starts[rows], n) + inside
            keys[into] = inside  # a dense row lists all topics
            for each, what, before in ((key_bytes, keys, 0), (value_bytes, values, n * key_bytes)):
                if each:
                    spot = np.repeat(at[rows] + head + before, n) + inside * each
                    what[into] = raw[spot[:, None] + np.arange(each)].astype(np.int64) @ (1 << 8 * np.arange(each))
    return sizes, keys, values


def encode_rows(rows: DataFrame, topics: int) -> DataFrame:
    """(word_id, topic, n) -> (word_id, payload)."""
    packed = rows.groupBy("word_id").agg(F.array_sort(F.collect_list(F.struct(F.col("topic").cast("int").alias("topic"), F.col("n").cast("long").alias("n")))).alias("row"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [encode_row([x["topic"] for x in r], [x["n"] for x in r], topics) for r in b.column("row").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("word_id"), pa.array(out, pa.binary())], ["word_id", "payload"])

    return packed.mapInArrow(run, "word_id int, payload binary")


def decode_rows(rows: DataFrame, topics: int) -> DataFrame:
    """(word_id, payload) -> (word_id, topic, n)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, keys, values = [], [], []
            for w, p in zip(b.column("word_id").to_pylist(), b.column("payload").to_pylist(), strict=True):
                k, v = decode_row(p, topics)
                go = v > 0
                ids.append(np.full(int(go.sum()), w)), keys.append(k[go]), values.append(v[go])
            if ids:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(ids).astype(np.int32)), pa.array(np.concatenate(keys).astype(np.int32)), pa.array(np.concatenate(values).astype(np.int64))], ["word_id", "topic", "n"])

    return rows.mapInArrow(run, "word_id int, topic int, n long")
