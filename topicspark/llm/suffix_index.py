"""Exact removal of repeated passages with a logarithmic family of sparse suffix arrays.

A byte goes if a string of `length` bytes that covers it also starts earlier: in a smaller document, or
earlier in the same one. All strings are judged on the input.

Sparse suffix array. A suffix array over every byte would be larger than the texts by far, so only
sampled suffixes are indexed. Every window of `length` bytes picks the least hash among its `gram`-byte
substrings; a *run* is a stretch of consecutive windows that pick the same value. A run is one entry: the
value `a`, a hash `k` of all the bytes it spans, its document, place and number of windows. Entries are
sorted by (a, k, document, place): equal strings have equal values, so they stand side by side, which is all
that a merge-scan for long matches asks of the order (fingerprint order stands in for byte order).

Merge-scan. In sorted order, an entry whose (a, k) stood before repeats it as a whole: all its windows go.
Of the others, an entry whose `a` is alone has no window anywhere else. What remains, entries with one `a`
but other bytes around it (the edges of shared passages) and entries that repeat themselves, is settled
window by window: their bytes meet by value, and only those. Strings count as equal if both their value and
the hash of their own bytes are, 128 bits in all.

Family. `SuffixIndex` keeps levels of sorted arrays in a folder, each a table bucketed by value. A batch gets its own
array, which is merge-scanned against every level: buckets of one number meet without a shuffle, and only values
that stand on both sides go on. While two levels are of about one size the next batch first merges them into one of
twice the size, so there are logarithmically many. Earlier texts are hashed again only where an entry of theirs
shares its value with the batch. Batches must come in the order of their documents.

Defined cases: null text is empty; texts shorter than `length` lose nothing; rows that repeat an id (or
have none) are ordered by id, nulls last, then text, and count as documents of their own; an empty table
gives no rows.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from .common import drop_path, ease, materialise, release, scratch, shuffle_partitions, text_or_empty

#: place: the run's start << 32 | its windows << 1 | whether its value stands in it twice.
RUNS = "a long, k long, doc long, place long"
SPANS = "doc long, at int, windows int"
#: Bytes of regions in one batch on their way out of Python.
REGION_BYTES = 1 << 20
_BASE = 0x9E3779B97F4A7C15 | 1
_BYTE = np.random.default_rng(0x5EED).integers(0, 1 << 64, 256, dtype=np.uint64) | np.uint64(1)


@dataclass(frozen=True)
class SuffixConfig:
    length: int = 100
    gram: int = 32
    #: Most bits of the broadcast filter of shared values (16 MB).
    filter_bits: int = 27
    #: Values with more shared entries than this are settled window by window.
    frequent: int = 100_000

    @property
    def grams(self) -> int:
        return self.length - self.gram + 1


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(32))


class Rolling:
    """Hashes of substrings by differences of one running sum."""

    powers = inverses = np.ones(1, dtype=np.uint64)

    @classmethod
    def _grow(cls, n: int) -> None:
        if len(cls.powers) < n:
            n = 1 << n.bit_length()
            for name, base in (("powers", _BASE), ("inverses", pow(_BASE, -1, 1 << 64))):
                factors = np.full(n + 1, base, dtype=np.uint64)
                factors[0] = 1
                setattr(cls, name, np.cumprod(factors, dtype=np.uint64))

    def __init__(self, data: np.ndarray):
        n = len(data)
        self._grow(n + 1)
        self.sums = np.zeros(n + 1, dtype=np.uint64)
        np.cumsum(_BYTE[data] * self.powers[:n], out=self.sums[1:])

    def every(self, size: int) -> np.ndarray:
        d = self.sums[size:] - self.sums[:-size]
        return mix(d * self.inverses[: len(d)])

    def at(self, start: np.ndarray, size) -> np.ndarray:
        return mix((self.sums[start + size] - self.sums[start]) * self.inverses[start])


def sliding(values: np.ndarray, width: int, best: np.ufunc, fill: int) -> np.ndarray:
    """best over each run of `width` values, from running bests of blocks in both directions."""
    n = len(values)
    padded = np.full(-(-n // width) * width, fill, dtype=values.dtype)
    padded[:n] = values
    blocks = padded.reshape(-1, width)
    ahead = best.accumulate(blocks, axis=1).ravel()
    behind = best.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return best(behind[: n - width + 1], ahead[width - 1 : n])


def runs_of(data: np.ndarray, cfg: SuffixConfig) -> tuple[np.ndarray, ...] | None:
    """(a, k, at, windows, again) of a text's runs and its rolling hashes; None if it is too short."""
    if len(data) < cfg.length:
        return None
    roll, w = Rolling(data), cfg.grams
    grams = roll.every(cfg.gram)
    least = sliding(grams, w, np.minimum, (1 << 64) - 1)
    at = np.concatenate([[0], np.flatnonzero(least[1:] != least[:-1]) + 1])
    windows = np.diff(np.append(at, len(least)))
    k = roll.at(at, windows - 1 + cfg.length) ^ mix(windows.astype(np.uint64))
    # a gram is picked if it is the greatest of the least values of the windows around it
    edge = np.zeros(w - 1, dtype=np.uint64)
    picked = np.flatnonzero(sliding(np.concatenate([edge, least, edge]), w, np.maximum, 0) == grams)
    near = (grams[picked[1:]] == grams[picked[:-1]]) & (np.diff(picked) <= w)
    again = np.zeros(len(at), dtype=bool)
    again[np.searchsorted(at, np.minimum(picked[:-1][near], len(least) - 1), side="right") - 1] = True
    # the pair's windows may begin before its first gram: all runs of that value around it
    for p in picked[:-1][near]:
        lo, hi = np.searchsorted(at, [p - w + 1, p], side="right") - 1
        hit = np.arange(max(lo, 0), hi + 1)
        again[hit[least[at[hit]] == grams[p]]] = True
    return least[at], k, at, windows, again, roll


def _bytes_of(column: pa.Array) -> Iterator[np.ndarray]:
    for t in column:
        yield np.frombuffer((t.as_py() or "").encode("utf-8", "surrogatepass"), dtype=np.uint8)


def _long(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64))


def suffix_runs(docs: DataFrame, cfg: SuffixConfig) -> DataFrame:
    """(doc, text) -> RUNS, the entries of its sparse suffix array, not yet sorted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            parts, ids, pending = [], [], 0
            for doc, data in zip(b.column(0).to_pylist(), _bytes_of(b.column(1)), strict=True):
                if (found := runs_of(data, cfg)) is not None:
                    parts.append(found[:5]), ids.append(np.full(len(found[0]), doc, np.int64))
                    pending += len(found[0])
                if pending > 200_000:
                    yield emit(parts, ids)
                    parts, ids, pending = [], [], 0
            if parts:
                yield emit(parts, ids)

    def emit(parts: list, ids: list) -> pa.RecordBatch:
        a, k, at, n, again = (np.concatenate(x) for x in zip(*parts, strict=True))
        place = at.astype(np.int64) << 32 | n.astype(np.int64) << 1 | again
        return pa.RecordBatch.from_arrays([_long(a), _long(k), pa.array(np.concatenate(ids)), pa.array(place)], ["a", "k", "doc", "place"])

    return docs.mapInArrow(run, RUNS)


def merge_scan(entries: DataFrame) -> DataFrame:
    """Entries (with `old`, true for those of the levels) -> the same with `whole` and `shared`.

    whole: the entry repeats an earlier one byte for byte. shared: its value is picked by other bytes too, or
    by itself twice. One exchange by value; the window's buffers spill, so a value of very many entries costs
    time but no memory.
    """
    group = W.partitionBy("a")
    same = W.partitionBy("a", "k").orderBy(F.col("old").desc(), "doc", "place")
    again = F.col("place").bitwiseAND(F.lit(1)) == 1
    return entries.withColumn("whole", F.row_number().over(same) > 1).withColumn("shared", (F.min("k").over(group) != F.max("k").over(group)) | again)


def _filter_of(shared: DataFrame, bits: int) -> np.ndarray:
    """Bits of the shared entries, in 64-bit words: at most 2**(bits - 6) rows reach the driver."""
    spot = f"((k ^ doc ^ shiftleft(shiftright(place, 32), 9)) & {(1 << bits) - 1}L)"
    words = shared.select(F.expr(f"shiftright({spot}, 6)").alias("word"), F.expr(f"shiftleft(1L, cast({spot} & 63L as int))").alias("bit"))
    table = words.groupBy("word").agg(F.bit_or("bit").alias("bits")).toArrow()
    out = np.zeros(1 << (bits - 6), dtype=np.uint64)
    out[table.column("word").to_numpy()] = table.column("bits").to_numpy().view(np.uint64)
    return out


Gate = Callable[[np.ndarray, np.ndarray, int, np.ndarray, "list | None"], np.ndarray]


def _passing(b: pa.RecordBatch, gate: Gate, cfg: SuffixConfig) -> Iterator[tuple]:
    """(doc, bytes, hashes, a, at, windows, again) of each text's runs that the gate lets through."""
    owns = b.column(2).to_pylist() if b.num_columns > 2 else [None] * b.num_rows
    for doc, data, own in zip(b.column(0).to_pylist(), _bytes_of(b.column(1)), owns, strict=True):
        found = runs_of(data, cfg)
        if found is None:
            continue
        a, k, at, n, again, roll = found
        go = np.flatnonzero(gate(a, k, doc, at, own))
        if len(go):
            yield doc, data, roll, a[go], at[go], n[go], again[go]


def _stretches(places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and lengths of runs of consecutive ascending numbers."""
    if not len(places):
        return places, places
    starts = np.concatenate([[0], np.flatnonzero(np.diff(places) != 1) + 1])
    return places[starts], np.diff(np.append(starts, len(places)))


def _last_first(h: np.ndarray) -> int:
    """The last place of an array whose value did not stand before."""
    return int(np.unique(h, return_index=True)[1].max())


def shared_regions(docs: DataFrame, gate: Gate, cfg: SuffixConfig) -> DataFrame:
    """The bytes that the windows of each passing run span: a, doc, at, region, windows.

    A run that repeats itself (a word written a thousand times is one run) sends its bytes only as far as its
    windows are new; the rest follows as a row without bytes, whose windows all go.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for b in batches:
            for doc, data, roll, a, at, n, again in _passing(b, gate, cfg):
                raw = data.tobytes()
                for v, s, w, r in zip(a.view(np.int64).tolist(), at.tolist(), n.tolist(), again.tolist(), strict=True):
                    keep = 1 + _last_first(roll.at(np.arange(s, s + w), cfg.length)) if r else w
                    held.append((v, doc, s, raw[s : s + keep - 1 + cfg.length], keep))
                    size += keep + cfg.length
                    if keep < w:
                        held.append((v, doc, s + keep, None, w - keep))
                if size > REGION_BYTES:
                    yield emit(held)
                    held, size = [], 0
        if held:
            yield emit(held)

    def emit(held: list) -> pa.RecordBatch:
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.int32())
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*held, strict=True), kinds, strict=True)], ["a", "doc", "at", "region", "windows"])

    return docs.mapInArrow(run, "a long, doc long, at int, region binary, windows int")


def settle_regions(regions: DataFrame, cfg: SuffixConfig, chunk: int = 1 << 20) -> DataFrame:
    """Regions -> SPANS of their windows that stand earlier in a region of the same value.

    Regions meet by value, in the order of their documents. A task holds about `chunk` bytes of them, and of a
    value that goes on beyond those the hashes seen so far; values with very many regions do not come here.
    """
    none = np.empty(0, dtype=np.uint64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        carried = (None, none)
        for b in batches:
            alone = b.filter(pc.is_null(b.column("region")))
            if alone.num_rows:
                yield alone.select(["doc", "at", "windows"])
            b = b.filter(pc.is_valid(b.column("region")))
            # parts of about chunk bytes
            part = np.cumsum(pc.binary_length(b.column("region")).to_numpy(zero_copy_only=False)) // chunk
            edges = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), b.num_rows]
            for lo, hi in zip(edges[:-1], edges[1:], strict=True):
                if hi > lo:
                    out, carried = settle([b.slice(lo, hi - lo)], carried)
                    yield out

    def settle(held: list[pa.RecordBatch], carried: tuple) -> tuple[pa.RecordBatch, tuple]:
        t = pa.Table.from_batches(held).combine_chunks()
        a, doc, at = (t.column(c).to_numpy() for c in ("a", "doc", "at"))
        joined = t.column("region").combine_chunks()
        raw = np.frombuffer(joined.buffers()[2], dtype=np.uint8)
        ends = np.frombuffer(joined.buffers()[1], dtype=np.int32)[joined.offset : joined.offset + len(joined) + 1].astype(np.int64)
        base = int(ends[0])
        roll = Rolling(raw[base : int(ends[-1])])
        starts, n = ends[:-1] - base, np.diff(ends) - cfg.length + 1
        first = np.cumsum(n) - n
        inside = np.arange(int(n.sum())) - np.repeat(first, n)
        row = np.repeat(np.arange(len(n)), n)
        h = roll.at(inside + starts[row], cfg.length)
        # rows are in order, so the first of equal hashes is the earliest
        order = np.argsort(h, kind="stable")
        later = np.zeros(len(h), dtype=bool)
        value_of = a[row[order]]
        later[order[1:]] = (h[order[1:]] == h[order[:-1]]) & (value_of[1:] == value_of[:-1])
        value, seen = carried
        if len(seen):
            own = a[row] == value
            later[own] |= np.isin(h[own], seen)
        last = a[-1]
        tail = h[a[row] == last]
        seen = np.union1d(seen if value == last else none, tail)
        gone = np.flatnonzero(later)
        # consecutive windows of one document make one stretch; a jump of the number keeps documents apart
        spot, length = _stretches(np.stack([row[gone], at[row[gone]] + inside[gone]])[1] + row[gone].astype(np.int64) * (1 << 32))
        r = spot >> 32
        return pa.RecordBatch.from_arrays([pa.array(doc[r]), pa.array((spot & ((1 << 32) - 1)).astype(np.int32)), pa.array(length.astype(np.int32))], ["doc", "at", "windows"]), (last, seen)

    placed = regions.repartition("a").sortWithinPartitions("a", "doc", "at")
    return placed.mapInArrow(run, SPANS)


def single_windows(docs: DataFrame, gate: Gate, cfg: SuffixConfig) -> DataFrame:
    """Each window of the passing runs: a, hash, doc, at. For values too frequent to meet in one task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for doc, _data, roll, a, at, n, _again in _passing(b, gate, cfg):
                s = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + np.repeat(at, n)
                yield pa.RecordBatch.from_arrays([_long(np.repeat(a, n)), _long(roll.at(s, cfg.length)), pa.array(np.full(len(s), doc, np.int64)), pa.array(s.astype(np.int32))], ["a", "hash", "doc", "at"])

    return docs.mapInArrow(run, "a long, hash long, doc long, at int")


def repeated_spans(docs: DataFrame, scanned: DataFrame, earlier: DataFrame | None, cfg: SuffixConfig) -> DataFrame:
    """(doc, text) of a batch, its entries merge-scanned with those of `earlier` texts -> SPANS of windows that go."""
    start, windows = F.expr("cast(shiftright(place, 32) as int)").alias("at"), F.expr("cast(shiftright(place & 4294967295L, 1) as int)").alias("windows")
    out = scanned.where("whole and not old").select("doc", start, windows)
    shared = scanned.where("shared and not whole")
    n = shared.count()
    if not n:
        return out
    frequent = [r["a"] for r in shared.groupBy("a").agg(F.count("*").alias("n")).where(F.col("n") > cfg.frequent).select("a").collect()]  # at most n / frequent
    hot = np.array(sorted(frequent), dtype=np.int64)
    texts = docs if earlier is None else docs.unionByName(earlier)
    bits = min(cfg.filter_bits, max(16, (16 * n).bit_length()))
    if 4 * n <= 1 << bits:
        known = docs.sparkSession.sparkContext.broadcast(_filter_of(shared, bits))

        def listed(k: np.ndarray, doc: int, at: np.ndarray, _own: list | None) -> np.ndarray:
            spot = (k.view(np.int64) ^ np.int64(doc) ^ (at.astype(np.int64) << 9)).view(np.uint64) & np.uint64((1 << bits) - 1)
            return (known.value[spot >> np.uint64(6)] >> (spot & np.uint64(63)) & np.uint64(1)).astype(bool)

    else:  # too many for the filter: each text meets its own shared entries by a join
        texts = texts.join(shared.groupBy("doc").agg(F.collect_list(start).alias("own")), "doc")

        def listed(k: np.ndarray, doc: int, at: np.ndarray, own: list | None) -> np.ndarray:
            return np.isin(at, np.array(own or [], dtype=np.int64))

    def gate(want_hot: bool) -> Gate:
        return lambda a, k, doc, at, own: listed(k, doc, at, own) & (np.isin(a.view(np.int64), hot) == want_hot)

    out = out.unionByName(settle_regions(shared_regions(texts, gate(False), cfg), cfg))
    if len(hot):
        before = F.lag("doc").over(W.partitionBy("a", "hash").orderBy("doc", "at"))
        out = out.unionByName(single_windows(texts, gate(True), cfg).withColumn("before", before).where("before is not null").select("doc", "at", F.lit(1).alias("windows")))
    return out


def cut(text: bytes, spans: list[tuple[int, int]], length: int) -> tuple[bytes, int, int]:
    """What is left of a text without the bytes under its repeated windows; bytes and maximal runs removed."""
    data = np.frombuffer(text, dtype=np.uint8)
    edge = np.zeros(len(data) + 1, dtype=np.int64)
    at = np.array([s for s, _ in spans], dtype=np.int64)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + np.array([n for _, n in spans], dtype=np.int64) - 1 + length, -1)
    gone = np.cumsum(edge[:-1]) > 0
    n_spans = int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum()) if len(gone) else 0
    return data[~gone].tobytes(), int(gone.sum()), n_spans


def numbered(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """docs -> doc, id, text, row (all columns of docs): doc is the id where ids are whole and differ, else a number in the order of id and text."""
    rows = docs.select(F.col(id_col).cast("long").alias("id"), text_or_empty(text_col).alias("text"), F.struct(*[docs[c] for c in docs.columns]).alias("row"))
    odd = rows.groupBy("id").agg(F.count("*").alias("n")).where("n > 1 or id is null").limit(1).count()
    if not odd:
        return rows.select(F.col("id").alias("doc"), "id", "text", "row")
    order = (F.col("id").asc_nulls_last(), F.col("text").asc())
    # ranges of rows in order; a row's number grows with its range and its place there
    ranged = rows.repartitionByRange(shuffle_partitions(docs.sparkSession), *order).sortWithinPartitions(*order)
    return materialise(ranged.select(F.monotonically_increasing_id().alias("doc"), "id", "text", "row"), "numbered")


#: So many earlier documents are found by broadcast of their numbers, more by a shuffle of the earlier texts.
WANTED = 100_000
LEVEL = "a long, k long, doc long, place long, whole boolean, shared boolean"


class SuffixIndex:
    """The levels of an index in a folder that all executors share, each a parquet table bucketed by value.

    levels.json lists them; a level is written whole before it is listed and dropped after, so a lost run
    leaves the last listed state. `keep_texts` off: the caller hands the earlier texts to `add` instead of a copy here.
    """

    def __init__(self, spark, path: str, cfg: SuffixConfig | None = None, keep_texts: bool = True):
        self.spark, self.path, self.cfg, self.keep_texts = spark, path.rstrip("/"), cfg or SuffixConfig(), keep_texts
        self.levels: list[dict] = []
        self.passing: list[str] = []
        self.buckets, self.turn = shuffle_partitions(spark), 0
        state = spark.read.format("text").option("wholetext", True)
        try:
            found = json.loads(state.load(f"{self.path}/state").first()[0])
            self.levels, self.buckets, self.turn = found["levels"], found["buckets"], found["turn"]
        except Exception as missing:  # noqa: BLE001
            if "PATH_NOT_FOUND" not in str(missing):
                raise

    def _save(self) -> None:
        found = json.dumps({"levels": self.levels, "buckets": self.buckets, "turn": self.turn})
        self.spark.createDataFrame([(found,)], "value string").coalesce(1).write.mode("overwrite").text(f"{self.path}/state")

    def _table(self, level: dict) -> DataFrame:
        if not self.spark.catalog.tableExists(level["table"]):  # an index that another session wrote
            kinds = LEVEL.replace("long", "bigint")
            self.spark.sql(f"CREATE TABLE {level['table']} ({kinds}) USING parquet CLUSTERED BY (a) INTO {self.buckets} BUCKETS LOCATION '{self.path}/{level['name']}'")
        return self.spark.table(level["table"])

    def _write(self, entries: DataFrame, name: str) -> dict:
        """Entries as a sorted array: one exchange by value, scanned for repeats within, in buckets."""
        scanned = merge_scan(entries.select("a", "k", "doc", "place").withColumn("old", F.lit(False)).repartition(self.buckets, "a"))
        level = {"name": name, "table": f"suffix_{uuid.uuid4().hex}"}
        scanned.drop("old").write.mode("overwrite").format("parquet").option("path", f"{self.path}/{name}").bucketBy(self.buckets, "a").saveAsTable(level["table"])
        return level | {"entries": self._table(level).count()}

    def _keep(self, df: DataFrame, what: str) -> DataFrame:
        """A table that lasts as long as the batch."""
        path = scratch(self.spark, what)
        df.write.parquet(path)
        ease(self.spark)
        self.passing.append(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def _drop(self, level: dict) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {level['table']}")
        drop_path(self.spark, f"{self.path}/{level['name']}")

    def _merge(self) -> None:
        """Equal-sized levels become one: after this each level is less than half as large as the one before."""
        gone = []
        while len(self.levels) > 1 and 2 * self.levels[-1]["entries"] > self.levels[-2]["entries"]:
            b, a = self.levels.pop(), self.levels.pop()
            both = self._table(a).where("not whole").unionByName(self._table(b).where("not whole"))
            self.levels.append(self._write(both, f"level-{self.turn}-{len(gone)}"))
            gone += [a, b]
        if gone:
            self._save()
        for level in gone:
            self._drop(level)

    def _against(self, mine: DataFrame) -> DataFrame:
        """The batch's array merge-scanned with all levels: its repeats, and the entries of the levels that they need."""
        met = None
        for level in self.levels:  # buckets meet: no shuffle
            other = self._table(level).where("not whole").join(mine.select("a").hint("shuffle_hash"), "a", "left_semi")
            met = other if met is None else met.unionByName(other)
        own = mine.withColumn("old", F.lit(False))
        if met is None:
            return own.where("whole or shared")
        met = self._keep(met.withColumn("old", F.lit(True)), "met")
        values = self._keep(met.select("a").distinct(), "met-values")
        again = own.join(values.hint("shuffle_hash"), "a", "left_semi").unionByName(met).drop("whole", "shared")
        rest = own.where("whole or shared").join(values.hint("shuffle_hash"), "a", "left_anti")
        return merge_scan(again).where("whole or shared").unionByName(rest)

    def _earlier(self, scanned: DataFrame, texts: DataFrame | None) -> DataFrame | None:
        """Of the earlier texts those whose bytes are needed."""
        if texts is None:
            return None
        wanted = self._keep(scanned.where("old and shared and not whole").select("doc").distinct(), "wanted")
        n = wanted.count()
        return texts.join(F.broadcast(wanted) if n <= WANTED else wanted.hint("shuffle_merge"), "doc", "left_semi") if n else None

    def add(self, docs: DataFrame, earlier: DataFrame | None = None) -> DataFrame:
        """Index a batch (doc, text) and return its SPANS; documents must follow those of earlier batches."""
        self.turn += 1
        self._merge()
        level = self._write(suffix_runs(docs, self.cfg), f"level-{self.turn}")
        scanned = self._keep(self._against(self._table(level)), "scanned")
        if self.keep_texts:
            if self.turn > 1:
                earlier = self.spark.read.parquet(*[f"{self.path}/texts-{t}" for t in range(1, self.turn)])
            docs.select("doc", "text").write.mode("overwrite").parquet(f"{self.path}/texts-{self.turn}")
        first = docs.agg(F.min("doc")).first()[0]
        spans = repeated_spans(docs, scanned, self._earlier(scanned, earlier), self.cfg)
        spans = materialise(spans.where(F.col("doc") >= first) if first is not None else spans, "spans")
        self.levels.append(level)
        self._save()
        for path in self.passing:
            drop_path(self.spark, path)
        self.passing = []
        release(self.spark)
        return spans

    def close(self) -> None:
        """Drop all levels."""
        for level in self.levels:
            self._drop(level)
        self.levels = []


#: Batches that a whole table is cut into.
BATCHES = 3


def remove_repeats(docs: DataFrame, cfg: SuffixConfig | None = None, id_col: str = "doc_id", text_col: str = "text", batches: int = BATCHES, whole_rows: bool = False) -> DataFrame:
    """docs -> doc_id, n_bytes, n_removed, n_spans, kept (binary); with whole_rows also row, all columns of docs, and kept_text.

    The documents are cut at quantiles of their order into batches that go through a `SuffixIndex` one after the
    other. kept_text leaves out characters that lost some of their bytes.
    """
    cfg = cfg or SuffixConfig()
    rows = numbered(docs, id_col, text_col)
    texts = rows.select("doc", "text")
    cuts = texts.select(F.percentile_approx("doc", [i / batches for i in range(1, batches)])).first()[0] or [] if batches > 1 else []
    index = SuffixIndex(docs.sparkSession, scratch(docs.sparkSession, "suffix-index"), cfg, keep_texts=False)
    spans, edges = None, [None, *sorted(set(cuts)), None]
    for lo, hi in zip(edges[:-1], edges[1:], strict=True):
        part = texts if lo is None else texts.where(F.col("doc") > lo)
        part = part if hi is None else part.where(F.col("doc") <= hi)
        got = index.add(part, None if lo is None else texts.where(F.col("doc") <= lo))
        spans = got if spans is None else spans.unionByName(got)
    index.close()
    lists = spans.groupBy("doc").agg(F.collect_list(F.struct("at", "windows")).alias("spans"))
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept"] + ["row", "kept_text"] * whole_rows

    def run(pieces: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (whole.slice(lo, 512) for whole in pieces for lo in range(0, whole.num_rows, 512)):
            out = []
            for t, spans in zip(b.column(1), b.column(2), strict=True):
                raw = (t.as_py() or "").encode("utf-8", "surrogatepass")
                pairs = list(zip(spans.values.field("at").to_pylist(), spans.values.field("windows").to_pylist(), strict=True)) if spans.is_valid else []
                out.append((len(raw), *((raw, 0, 0) if not pairs else cut(raw, pairs, cfg.length))))
            size, kept, removed, n = zip(*out, strict=True) if out else ([], [], [], [])
            columns = [b.column(0), pa.array(size, pa.int64()), pa.array(removed, pa.int64()), pa.array(n, pa.int64()), pa.array(kept, pa.binary())]
            if whole_rows:
                columns += [b.column(3), pa.array([k.decode("utf-8", "ignore") for k in kept], pa.string())]
            yield pa.RecordBatch.from_arrays(columns, names)

    joined = rows.join(lists.hint("shuffle_merge"), "doc", "left").select("id", "text", "spans", *["row"] * whole_rows)
    schema = StructType().add("doc_id", "long").add("n_bytes", "long").add("n_removed", "long").add("n_spans", "long").add("kept", "binary")
    if whole_rows:
        schema = schema.add(rows.schema["row"]).add("kept_text", "string")
    return joined.mapInArrow(run, schema)
