"""Document fingerprints by consistent weighted sampling, in DataFrame functions only.

A text is a bag of weighted terms: its lower-cased words (blank-separated), each weighing as often as it
occurs. For each sample k every term draws r, c ~ Gamma(2, 1) and b ~ U(0, 1) from hashes of (term, k)
alone, t = floor(ln w / r + b), and the term with the least ln c - r (t - b + 1) is the sample, together
with its t. Two texts agree in a sample with probability sum min / sum max of their weights, the
generalised Jaccard similarity, so the share of agreeing samples estimates it. A fingerprint keeps 32
bits of each sample, as 8 hex digits.

Plan. Each document meets the next one (descending id) without a global sort in one task: ids are cut
into ranges at quantiles, a window runs inside each range, and the first document of each range is
copied into the range above it. The texts are shuffled once, by range; explode, counting terms (by runs
in a sorted array of hashes) and the per-document minima all stay in that partitioning, inside
whole-stage code. Equal draws serve a document and its edited text at once.

Defined cases: null text is empty; a text without words has the fingerprint of the lone empty term;
rows that repeat an id are ordered by text and next to each other; null ids come last, before the
wrap-around; one document alone is its own next one; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import shuffle_partitions, text_or_empty

SAMPLES = 32


def edited(text: Column, n_chars: Column, following: Column) -> Column:
    """The last third of a text replaced by as much of the start of the next one."""
    cut = F.floor(n_chars / 3).cast("int")
    return F.concat(F.substring(text, F.lit(1), n_chars.cast("int") - cut), F.substring(following, F.lit(1), cut))


def term_hashes(text: Column, side: int = 0) -> Column:
    """Hashes of all words, repeats included, their last bit `side`; a text without words has the empty term."""
    mark = lambda w: F.shiftleft(F.xxhash64(w), 1).bitwiseOR(F.lit(side))
    words = _let(F.array_remove(F.split(F.lower(text), r"\s+"), ""), lambda w: F.when(F.size(w) == 0, F.array(F.lit(""))).otherwise(w))
    return F.transform(words, mark)


def _let(value: Column, body) -> Column:
    """body(value) with value computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def weighted_terms(original: Column, changed: Column) -> Column:
    """Two texts -> array of (term, weight, sides: 1 the first, 2 the second, 3 both), by runs of a sorted array; nulls between.

    A term's hash is even, with its last bit set for the second text, so the two runs of a term stand side
    by side. Where they are equally long the first one speaks for both and the second is null.
    """
    both = F.sort_array(F.concat(term_hashes(original), term_hashes(changed, 1)))

    def runs(s: Column) -> Column:
        starts = F.filter(F.sequence(F.lit(0), F.size(s) - 1), lambda i: (i == 0) | (F.get(s, i) != F.get(s, i - 1)))

        def entries(p: Column) -> Column:
            end = lambda j: F.coalesce(F.get(p, j), F.size(s))

            def entry(i: Column, j: Column) -> Column:
                h, n = F.get(s, i), end(j + 1) - i
                first = h.bitwiseAND(F.lit(1)) == 0
                after = F.coalesce(F.get(s, end(j + 1)) == h + 1, F.lit(False)) & (end(j + 2) - end(j + 1) == n)
                before = F.coalesce((F.get(s, i - 1) == h - 1) & (i - F.get(p, j - 1) == n), F.lit(False))
                row = lambda sides: F.struct(F.shiftright(h, 1).alias("term"), n.alias("w"), sides.alias("sides"))
                return F.when(first, row(F.when(after, F.lit(3)).otherwise(F.lit(1)))).when(~before, row(F.lit(2)))

            return F.transform(p, entry)

        return _let(starts, entries)

    return _let(both, runs)


def _unit(h: Column, low: bool) -> Column:
    """31 bits of a hash as a number strictly between 0 and 1."""
    bits = h.bitwiseAND(F.lit(0x7FFFFFFF)) if low else F.shiftrightunsigned(h, 33)
    return (bits.cast("double") + 0.5) / float(1 << 31)


def sample_draws(k: int) -> tuple[Column, Column, Column, Column]:
    """r, ln c and b of sample k for the column `term`, and a hash whose upper 32 bits none of them uses."""
    h1, h2, h3 = (F.xxhash64("term", F.lit(3 * k + i)) for i in range(3))
    r = -F.ln(_unit(h1, True) * _unit(h1, False))
    return r, F.ln(-F.ln(_unit(h2, True) * _unit(h2, False))), _unit(h3, True), h3


def with_next(docs: DataFrame, per_range: int = 512) -> DataFrame:
    """(doc_id, text) -> piece (range), doc_id, text, extra, following: the text of the next document.

    `extra` rows are the copies of each range's first document; they close the range above it.
    """
    spark = docs.sparkSession
    n = docs.select("doc_id").count()
    ranges = max(1, min(20_000, max(n // per_range, 2 * shuffle_partitions(spark) if n > per_range else 1)))
    cuts = docs.select(F.percentile_approx("doc_id", [i / ranges for i in range(1, ranges)] or [0.5], 20 * ranges)).first()[0] or []
    cuts = sorted(set(cuts)) if ranges > 1 else []
    # ranges count upwards as ids go down; null ids belong to the last one
    piece = F.lit(len(cuts)) - _position(cuts, F.col("doc_id")) if cuts else F.lit(0)
    placed = docs.withColumn("piece", F.when(F.col("doc_id").isNull(), F.lit(len(cuts))).otherwise(piece))
    heads = placed.groupBy("piece").agg(F.max("doc_id").alias("head"), F.count("*").alias("n")).orderBy("piece").collect()  # one row a range
    if not heads:
        return docs.select(F.lit(0).alias("piece"), "doc_id", "text", F.lit(False).alias("extra"), F.lit(1).alias("rank"), F.col("text").alias("following")).limit(0)
    above = {h["piece"]: heads[i - 1]["piece"] for i, h in enumerate(heads)}  # the first range closes the last one
    to = F.create_map(*[F.lit(x) for h in heads for x in (h["piece"], above[h["piece"]])])
    head = F.create_map(*[x for h in heads for x in (F.lit(h["piece"]), F.lit(h["head"]).cast("bigint"))])
    is_head = F.col("doc_id").eqNullSafe(head[F.col("piece")])
    copies = F.when(is_head, F.array(F.struct(F.col("piece").alias("piece"), F.lit(False).alias("extra")), F.struct(to[F.col("piece")].alias("piece"), F.lit(True).alias("extra")))).otherwise(F.array(F.struct(F.col("piece").alias("piece"), F.lit(False).alias("extra"))))
    spread = placed.select("doc_id", "text", F.explode(copies).alias("c")).select("c.piece", "doc_id", "text", "c.extra")
    w = W.partitionBy("piece").orderBy("extra", F.col("doc_id").desc_nulls_last(), "text")
    return spread.select("piece", "doc_id", "text", "extra", F.row_number().over(w).alias("rank"), F.lead("text").over(w).alias("following"))


def _position(cuts: list, x: Column, block: int = 128) -> Column:
    """How many of the ascending cuts are below x: first by every block-th one, then inside one block."""
    below = lambda values, add=0: F.size(F.filter(values, lambda c: c < x)) + add
    all_cuts = F.array(*[F.lit(c) for c in cuts])
    if len(cuts) <= block:
        return below(all_cuts)
    coarse = below(F.array(*[F.lit(c) for c in cuts[block - 1 :: block]]))
    return _let(coarse, lambda i: i * block + below(F.slice(all_cuts, i * block + 1, block)))


def fingerprints(docs: DataFrame, samples: int = SAMPLES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs -> doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next."""
    rows = with_next(docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text")))
    rows = rows.withColumn("n_chars", F.char_length("text").cast("long")).withColumn("changed", edited(F.col("text"), F.col("n_chars"), F.coalesce("following", F.lit(""))))
    keys = ["piece", "rank"]
    # the digest as four longs: a string among the aggregates would turn the hash aggregate into a sort
    rows = rows.withColumn("sha", F.sha2(F.col("changed").cast("binary"), 256))
    carried = ["doc_id", "size", *(f"sha{i}" for i in range(4))]
    rows = rows.withColumn("size", F.when(F.col("extra"), -F.col("n_chars") - 1).otherwise(F.col("n_chars")))
    rows = rows.withColumns({f"sha{i}": F.conv(F.substring("sha", 16 * i + 1, 16), 16, -10).cast("long") for i in range(4)})
    rows = rows.select(*keys, *carried, weighted_terms(F.col("text"), F.col("changed")).alias("bag"))
    # the outer form: for the inner one the optimizer adds a filter on the size that works every bag out twice
    terms = rows.select(*keys, *carried, F.explode_outer("bag").alias("e")).where("e is not null")
    # a row takes part in the minima of the sides it belongs to: all bits set keep it out of the other
    out = lambda side: F.when(F.col("e.sides").bitwiseAND(F.lit(side)) == 0, F.lit((1 << 63) - 1)).otherwise(F.lit(0).cast("long"))
    terms = terms.select(*keys, *carried, F.col("e.term").alias("term"), F.ln(F.col("e.w").cast("double")).alias("lw"), out(1).alias("out_a"), out(2).alias("out_b"))
    picks = []
    for k in range(samples):
        r, ln_c, b, tag = sample_draws(k)
        t = F.floor(F.col("lw") / r + b)
        # values lie between -77 and 4: a fixed-point order in the upper bits of one long, 24 bits of (term, t) below
        order = ((ln_c - r * (t - b + 1.0) + 100.0) * float(1 << 32)).cast("long")
        packed = F.shiftleft(order, 24).bitwiseOR(F.shiftrightunsigned(tag, 40).bitwiseXOR(t.bitwiseAND(F.lit((1 << 24) - 1))))
        picks += [(f"{side}{k}", packed.bitwiseOR(F.col(f"out_{side}"))) for side in ("a", "b")]
    return _minima(terms, keys, carried, picks, samples)


def _minima(terms: DataFrame, keys: list[str], carried: list[str], picks: list, samples: int) -> DataFrame:
    """The least value's mark of each pick by document, then fingerprints, edited and next likeness."""
    least = terms.groupBy(*keys).agg(*(F.max(c).alias(c) for c in carried), *(F.min(v).alias(n) for n, v in picks))
    sig = {s: F.array(*[F.col(f"{s}{k}") for k in range(samples)]) for s in "ab"}
    w = W.partitionBy("piece").orderBy("rank")
    digest = F.concat(*[F.lpad(F.lower(F.hex(f"sha{i}")), 16, "0") for i in range(4)])
    both = least.select(*keys, "doc_id", F.col("size").alias("n_chars"), digest.alias("edited_sha256"), sig["a"].alias("a"), sig["b"].alias("b")).withColumn("n", F.lead("a").over(w))
    like = lambda x, y: F.size(F.filter(F.zip_with(x, y, lambda p, q: p == q), lambda same: same)) / float(samples)
    text = lambda x: F.array_join(F.transform(x, lambda v: F.lpad(F.lower(F.hex(F.xxhash64(v).bitwiseAND(F.lit(0xFFFFFFFF)))), 8, "0")), "")
    return both.where("n_chars >= 0").select("doc_id", "n_chars", "edited_sha256", text(F.col("a")).alias("fingerprint"), text(F.col("b")).alias("edited_fingerprint"), like(F.col("a"), F.col("b")).alias("near_edited"), F.coalesce(like(F.col("a"), F.col("n")), F.lit(1.0)).alias("near_next"))
