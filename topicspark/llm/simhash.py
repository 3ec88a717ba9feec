"""SimHash near-duplicates with pigeonring filtering.

A fingerprint bit is 1 if it is set in over half of the XXH64 hashes of a text's word shingles.
Fingerprints within `radius` bits link; documents in one component of links are near-duplicates.

Candidates. The 64 bits are cut into radius + 1 segments on a ring. If two fingerprints differ in at
most `radius` bits, some start of the ring has every chain of l consecutive segments from it within
l * radius / segments differing bits (the pigeonring principle). For the chain of one that is 0 bits and
for the chain of two 1 bit, so the pair shares a bucket: the start, its segment, and the next segment
with one bit wiped. Longer chains are checked pair by pair before the full Hamming check.

Work follows the documents, not the pairs. Equal fingerprints are one node. Every bucket links its
members to two hubs (its least and its greatest node), which joins nearly all of a large group.
In a bucket that still holds several components, members outside the largest of them (the minority) are
compared with all members: of any two in different components one is in the minority, so nothing is missed,
and members of the group itself are never compared with each other. Hubs and leading components are
aggregates, and each join after the hubs' has a stored table on both sides, so that AQE can split a bucket of very many rows.

Several prints. The bits of more prints are made from the same shingle hashes. `drop_near_duplicates` finds candidates
by any of them and judges a pair by all of them together, which estimates the similarity of the texts.

Defined cases: null or empty text (or blanks alone) has fingerprint 0, which links like any other;
fewer words than a shingle are one shingle; repeated shingles count each; rows that repeat an id are
returned each; a null id is kept and never names a component unless all members are null.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise, release, shuffle_partitions, text_or_empty
from .components import components

BITS = 64


def shingle_hashes(text: str, width: int, seed: int = 42) -> np.ndarray:
    """XXH64 of each run of `width` blank-separated words, A-Z lower-cased, joined by single blanks."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, dtype=np.uint64)
    flat = b" ".join(words)
    if len(words) <= width:
        return np.array([xxhash.xxh64_intdigest(flat, seed)], dtype=np.uint64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    n = len(words) - width + 1
    hashed = xxhash.xxh64_intdigest
    return np.fromiter((hashed(flat[s:e], seed) for s, e in zip(starts[:n].tolist(), ends[width - 1 :].tolist(), strict=True)), np.uint64, n)


def mixed(hashes: np.ndarray, turn: int) -> np.ndarray:
    """The hashes themselves (turn 0) or others made from them, one set a turn."""
    if not turn:
        return hashes
    x = hashes + np.uint64(turn * 0x9E3779B97F4A7C15 & (1 << 64) - 1)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def simhash(hashes: np.ndarray) -> int:
    if not len(hashes):
        return 0
    ones = np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, width: int = 4, id_col: str = "doc_id", text_col: str = "text", prints: int = 1) -> DataFrame:
    """docs -> doc_id, text_hash, fps (each print's 64 bits as a signed long)."""
    schema = "doc_id long, text_hash long, fps array<long>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            hashed = (shingle_hashes(t.as_py(), width) for t in b.column(2))
            fps = np.array([[simhash(mixed(h, k)) for k in range(prints)] for h in hashed], dtype=np.uint64).reshape(-1, prints)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(fps) + 1) * prints, pa.int32()), pa.array(fps.view(np.int64).ravel()))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), lists], ["doc_id", "text_hash", "fps"])

    text = text_or_empty(text_col)
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("text_hash"), text.alias("text")).mapInArrow(run, schema)


def most_bits(similarity: float, prints: int) -> int:
    """Differing bits of all prints together that stand for a Jaccard similarity of the shingle sets.

    Sets of one size with Jaccard similarity s have the cosine 2 s / (1 + s), and a bit differs with the angle's share of pi.
    """
    return math.floor(prints * BITS * math.acos(2 * similarity / (1 + similarity)) / math.pi)


def segments(radius: int) -> list[tuple[int, int]]:
    """(shift, width) of radius + 1 segments of about equal width."""
    n = radius + 1
    edges = [BITS * i // n for i in range(n + 1)]
    return [(edges[i], edges[i + 1] - edges[i]) for i in range(n)]


def _segment(fp: Column, shift: int, width: int) -> Column:
    return F.shiftrightunsigned(fp, shift).bitwiseAND(F.lit((1 << width) - 1))


def bucket_keys(fp: Column, radius: int) -> Column:
    """All buckets of a fingerprint: for each start, its segment and the next with one bit wiped."""
    seg, out = segments(radius), []
    if len(seg) == 1:  # radius 0: equal fingerprints alone, which are one node already
        return F.array().cast("array<bigint>")
    most = 2 * max(width for _, width in seg)
    for i, (shift, width) in enumerate(seg):
        shift2, width2 = seg[(i + 1) % len(seg)]
        for j in range(width2):
            wiped = _segment(fp, shift2, width2).bitwiseAND(F.lit(~(1 << j)))
            tag = F.shiftleft(F.lit(len(out)).cast("long"), most)  # starts differ in width, so the tag stands above the widest
            out.append(tag + F.shiftleft(_segment(fp, shift, width), width2) + wiped)
    return F.array(*out)


def within(x: Column, radius: int) -> Column:
    """Of the bits in which two fingerprints differ: the ring's longer chains first, then the full distance."""
    seg = segments(radius)
    n = len(seg)
    counts = [F.bit_count(_segment(x, *s)) for s in seg]
    ring = F.lit(False)
    for i in range(n):
        chain, total = F.lit(True), F.lit(0)
        for k in range(min(n - 1, 4)):
            total = total + counts[(i + k) % n]
            chain = chain & (total <= (k + 1) * radius // n)
        ring = ring | chain
    return ring & (F.bit_count(x) <= radius)


def near(fps_a: Column, fps_b: Column, radius: int, prints: int, total: int | None) -> Column:
    """Some print within the radius, and all together within total."""
    if prints == 1 and total is None:
        return within(F.get(fps_a, F.lit(0)).bitwiseXOR(F.get(fps_b, F.lit(0))), radius)
    differ = F.zip_with(fps_a, fps_b, lambda x, y: x.bitwiseXOR(y))
    some = F.exists(differ, lambda x: within(x, radius))
    return some if total is None else (F.aggregate(differ, F.lit(0), lambda n, x: n + F.bit_count(x)) <= total) & some


def hub_edges(nodes: DataFrame, keyed: list[DataFrame], fit) -> tuple[DataFrame, DataFrame]:
    """(key, node) -> the rows of buckets with several members, and links of members to their bucket's hubs.

    Tables of different keys follow each other, and each is shuffled once: hubs and members are read from the same
    files, which go before the next table. A row is two numbers, and a bucket's rows are passed over twice in one task.
    """
    shared = None
    for rows in keyed:
        dealt = rows.repartition("key")
        hubs = dealt.groupBy("key").agg(F.min("node").alias("lo"), F.max("node").alias("hi")).where("lo < hi")
        several = materialise(dealt.join(hubs.hint("shuffle_hash"), "key"), "buckets")
        release(nodes.sparkSession)
        shared = several if shared is None else shared.unionByName(several)
    pair = lambda hub: shared.where(F.col("node") != F.col(hub)).select(F.least("node", hub).alias("u"), F.greatest("node", hub).alias("v"))
    pairs = materialise(pair("lo").unionByName(pair("hi")).distinct(), "pairs")
    prints = lambda side: nodes.select(F.col("node").alias(side), F.col("fps").alias(f"fps_{side}")).hint("shuffle_merge")
    half = materialise(pairs.join(prints("u"), "u"), "half-pairs")
    return shared.select("key", "node"), half.join(prints("v"), "v").where(fit(F.col("fps_u"), F.col("fps_v"))).select("u", "v")


def cross_edges(nodes: DataFrame, shared: DataFrame, first: DataFrame, fit) -> DataFrame:
    """Links (of components) between members of one bucket that are in different components."""
    sizes = first.groupBy("component").agg(F.count("*").alias("size"))
    known = materialise(first.join(materialise(sizes, "sizes").hint("shuffle_merge"), "component"), "sized")
    prints = materialise(nodes.select("node", "fps").join(known.hint("shuffle_merge"), "node", "left"), "prints")
    named = shared.join(prints.hint("shuffle_merge"), "node")
    named = materialise(named.select("key", "node", "fps", F.coalesce("component", "node").alias("component"), F.coalesce("size", F.lit(1).cast("long")).alias("size")), "named")
    # a largest component of a bucket leads it; of several any will do, and it is stored
    lead = named.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.max_by("component", "size").alias("lead")).where("lo < hi")
    lead = materialise(lead.select("key", "lead"), "leads")
    few = named.join(lead.hint("shuffle_merge"), (named["key"] == lead["key"]) & (named["component"] != lead["lead"])).select(named["key"], "node", "fps", "component")
    few = materialise(few, "minority")
    met = few.alias("a").join(named.alias("b").hint("shuffle_merge"), (F.col("a.key") == F.col("b.key")) & (F.col("a.component") != F.col("b.component")) & fit(F.col("a.fps"), F.col("b.fps")))
    return met.select(F.col("a.component").alias("u"), F.col("b.component").alias("v"))


def link(nodes: DataFrame, radius: int, prints: int = 1, total: int | None = None) -> DataFrame:
    """(node, fps) -> (node, component); two nodes link if some print of theirs is within radius, and all together within total.

    Nodes without a link are left out.
    """
    fit = lambda a, b: near(a, b, radius, prints, total)
    keyed = []
    for t in range(prints):
        part = nodes.select(F.explode(bucket_keys(F.get("fps", F.lit(t)), radius)).alias("key"), "node")
        keyed.append(part.withColumn("key", F.col("key") + F.lit(t << 50)) if t else part)
    shared, links = hub_edges(nodes, keyed, fit)
    first = materialise(components(links), "first-components")
    merged = materialise(components(cross_edges(nodes, shared, first, fit)).select(F.col("node").alias("component"), F.col("component").alias("final")), "merged")
    # a node without a link to a hub may still have one across components
    alone = merged.join(first.select("component").distinct(), "component", "left_anti").select(F.col("component").alias("node"), F.col("final").alias("component"))
    return first.join(merged.hint("shuffle_merge"), "component", "left").select("node", F.coalesce("final", "component").alias("component")).unionByName(alone)


def _linked(docs: DataFrame, width: int, radius: int, prints: int, total: int | None, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Stored fingerprints (doc_id, text_hash, fps, node), nodes (node, fps, the least row `least`) and links (node, component)."""
    node = F.get("fps", F.lit(0)) if prints == 1 else F.xxhash64("fps")
    made = materialise(fingerprints(docs, width, id_col, text_col, prints).withColumn("node", node), "fingerprints")
    row = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "text_hash")
    least = made.groupBy("node").agg(F.min(row).alias("least"), F.first("fps").alias("fps"))
    nodes = materialise(least.repartition(shuffle_partitions(docs.sparkSession), "node"), "nodes")
    return made, nodes, materialise(link(nodes.select("node", "fps"), radius, prints, total), "linked")


def near_duplicates(docs: DataFrame, width: int = 4, radius: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs -> doc_id, fingerprint (16 hex digits), component_id (least id reachable)."""
    made, nodes, linked = _linked(docs, width, radius, 1, None, id_col, text_col)
    least = linked.join(nodes, "node").groupBy("component").agg(F.min("least.doc_id").alias("component_id"))
    # only linked fingerprints have an id other than their own least
    moved = materialise(linked.join(materialise(least, "least").hint("shuffle_merge"), "component").select("node", "component_id", F.lit(True).alias("moved")), "moved")
    by_node = nodes.join(moved.hint("shuffle_merge"), "node", "left").select("node", F.when(F.col("moved"), F.col("component_id")).otherwise(F.col("least.doc_id")).alias("component_id"))
    return made.join(materialise(by_node, "by-node").hint("shuffle_merge"), "node", "left").select("doc_id", F.lpad(F.lower(F.hex("node")), 16, "0").alias("fingerprint"), "component_id")


#: So many dropped rows are found by broadcast of their numbers, more by a shuffle of the texts.
DROPPED = 200_000


def drop_near_duplicates(docs: DataFrame, width: int = 5, radius: int = 4, prints: int = 4, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without all but one of each group of near-duplicates, all columns kept.

    Several prints of one set of shingle hashes: rows link if some print of theirs is within `radius` bits and all prints
    together are as near as texts of the `similarity` are (`most_bits`). Of a group the row of the least id stays (null
    ids last, then the least hash of the text); of rows with one id and one text one stays.
    """
    made, nodes, linked = _linked(docs, width, radius, prints, most_bits(similarity, prints), id_col, text_col)
    best = materialise(linked.join(nodes.select("node", "least"), "node").groupBy("component").agg(F.min("least").alias("best")), "best")
    moved = linked.join(best.hint("shuffle_merge"), "component").select("node", "best")
    stays = nodes.select("node", "least").join(materialise(moved, "moved").hint("shuffle_merge"), "node", "left").select("node", F.coalesce("best", "least").alias("best"))
    of_row = made.join(materialise(stays, "stays").hint("shuffle_merge"), "node").select("doc_id", "text_hash", ((F.col("best.text_hash") == F.col("text_hash")) & F.col("best.doc_id").eqNullSafe(F.col("doc_id"))).alias("stays"))
    # rows that repeat an id and a text are one row here; the kept one stands for them
    rows = of_row.groupBy("doc_id", "text_hash").agg(F.min("stays").alias("stays"), F.count("*").alias("n"))
    marked = materialise(rows.where("not stays or n > 1").select(F.xxhash64(F.coalesce("doc_id", F.lit(0)), F.col("doc_id").isNull(), "text_hash").alias("mark"), "stays"), "marked")
    own = F.xxhash64(F.coalesce(F.col(id_col).cast("long"), F.lit(0)), F.col(id_col).isNull(), F.xxhash64(text_or_empty(text_col)))
    held = marked.count()
    near = lambda rows: F.broadcast(rows) if held <= DROPPED else rows.hint("shuffle_merge")
    numbered = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), own.alias("mark"))
    single = numbered.join(near(marked.select("mark")), "mark", "left_anti")
    repeated = numbered.join(near(marked.where("stays").select("mark")), "mark", "left_semi").groupBy("mark").agg(F.first("row").alias("row"))
    return single.select("row").unionByName(repeated.select("row")).select(*[F.col("row")[c].alias(c) for c in docs.columns])
