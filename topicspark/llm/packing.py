"""Best-fit packing of token sequences, with lower bounds that certify each partition's bin count.

Pieces are dealt to slots by a hash, each slot packs its own by best-fit decreasing (exact: an array
of open bins by residual capacity), and a dual-feasible-function bound says how few bins those pieces
could take at all. A slot whose count equals the bound is certified. Others, and every slot's least
filled bin, give up the pieces of their bins that are not full; those pieces move to fewer slots and
are packed again, until one slot is left. So what is exchanged shrinks each round and no task ever
holds more than its share of the pieces.

Texts are encoded where they are read and never shuffled: a piece carries its place, length and crc.
A document longer than a sequence is cut so that its first piece is the short one.
Defined cases: null or empty text is one piece holding the end id alone; repeated ids are packed each;
a null id is kept; an empty table gives no rows. Ties go to the lower hash of the piece.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, slots_for, text_or_empty
from .encode import encoder

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
PACKED = PIECES + ", sequence_id long, offset long, slot long, bin_fill long, slot_bins long, slot_bound long"
#: Bin numbers of a slot and round stay below this.
SPAN = 1 << 32


def cut(n: int, size: int) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces; the first is the remainder."""
    first = n % size or min(n, size)
    return [(0, first), *((s, size) for s in range(first, n, size))]


def pieces(docs: DataFrame, tokenizer: str, size: int, end_id: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs -> PIECES."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = encoder(tokenizer)
        tail = np.array([end_id], dtype=np.uint32)
        for b in batches:
            keys, texts = b.column(0), b.column(1).to_pylist()
            row, piece, start, length, crc = [], [], [], [], []
            for i, ids in enumerate(coder.ids(texts)):
                ids = np.concatenate([ids, tail])
                raw = memoryview(ids.astype("<u4", copy=False).tobytes())
                for k, (s, n) in enumerate(cut(len(ids), size)):
                    row.append(i), piece.append(k), start.append(s), length.append(n), crc.append(zlib.crc32(raw[4 * s : 4 * (s + n)]))
            yield pa.RecordBatch.from_arrays([keys.take(pa.array(row, pa.int32())), pa.array(piece, pa.int32()), *(pa.array(x, pa.int64()) for x in (start, length, crc))], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text")).mapInArrow(encode, PIECES)


def best_fit_decreasing(lengths: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, int]:
    """bin and offset of each length, and the bins used; each goes to the fullest bin that it fits."""
    bins, offsets = np.zeros(len(lengths), dtype=np.int64), np.zeros(len(lengths), dtype=np.int64)
    open_at: list[list[int]] = [[] for _ in range(size + 1)]  # by residual capacity
    have, used = 0, 0  # bit r of have: a bin with residual r is open
    for i in np.argsort(-lengths, kind="stable").tolist():
        n = int(lengths[i])
        fits = have >> n
        if fits:
            room = n + (fits & -fits).bit_length() - 1
            b = open_at[room].pop()
            if not open_at[room]:
                have &= ~(1 << room)
        else:
            b, room, used = used, size, used + 1
        bins[i], offsets[i] = b, size - room
        if left := room - n:
            open_at[left].append(b)
            have |= 1 << left
    return bins, offsets, used


def dual_feasible_bound(lengths: np.ndarray, size: int) -> int:
    """A number of bins below which no packing goes: the best of two families of dual feasible functions.

    f_t: a piece over size - t counts as a whole bin, one under t as nothing, others as they are.
    u_k: x(k+1) rounded down unless whole, over k (x the share of a bin that the piece takes).
    """
    if not len(lengths):
        return 0
    have = np.bincount(lengths, minlength=size + 1)
    n, mass = np.cumsum(have), np.cumsum(have * np.arange(size + 1))
    t = np.arange(size // 2 + 1)
    big = n[-1] - n[size - t]
    middle = mass[size - t] - np.where(t > 0, mass[np.maximum(t - 1, 0)], 0)
    best = int(np.max(big + -(-middle // size)))
    x = np.arange(size + 1)
    for k in range(1, 33):
        up = x * (k + 1)
        best = max(best, -(-int((np.where(up % size == 0, x * k, up // size * size) * have).sum()) // (size * k)))
    return best


def pack(parts: DataFrame, size: int, per_slot: int = 50_000, fan_in: int = 16) -> DataFrame:
    """PIECES -> PACKED. slot_bins and slot_bound tell how the slot that placed a piece was certified."""
    names = [x.split()[0] for x in PIECES.split(", ")]

    def repack(level: int):
        def run(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
            group = group.sort_values(["tie", *names[:3]], ignore_index=True)
            lengths = group["length"].to_numpy()
            bins, offsets, used = best_fit_decreasing(lengths, size)
            fill = np.bincount(bins, weights=lengths, minlength=used).astype(np.int64)
            out = group[names].assign(sequence_id=(level * (1 << 24) + int(key[0])) * SPAN + bins, offset=offsets, slot=int(key[0]), bin_fill=fill[bins], slot_bins=used, slot_bound=dual_feasible_bound(lengths, size))
            least = int(np.argmin(fill)) if used else -1
            return out.assign(loose=(out["bin_fill"] < size) & ((out["slot_bins"] > out["slot_bound"]) | (bins == least)))

        return run

    spark = parts.sparkSession
    rows = parts.count()
    slots = slots_for(rows, per_slot)
    state, done, level = parts, None, 0
    while True:
        tie = F.xxhash64(F.lit(level), *names)
        dealt = state.select(*names).withColumn("tie", tie).withColumn("slot", F.pmod(F.shiftright("tie", 8), F.lit(slots)).cast("long"))
        packed = materialise(dealt.groupBy("slot").applyInPandas(repack(level), PACKED + ", loose boolean"), f"packed-{level}")
        last = slots == 1
        settled = packed.drop("loose") if last else packed.where(~F.col("loose")).drop("loose")
        done = settled if done is None else done.unionByName(settled)
        if last:
            return done
        state, level = packed.where("loose"), level + 1
        slots = min(-(-slots // fan_in), slots_for(state.count(), per_slot))


def pack_documents(docs: DataFrame, tokenizer: str, size: int = 1024, end_id: int = 2, per_slot: int = 50_000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs -> PACKED: encode, cut and pack all of them."""
    return pack(materialise(pieces(docs, tokenizer, size, end_id, id_col, text_col), "pieces"), size, per_slot)
