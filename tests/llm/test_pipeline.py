import random

import corpus_pipeline
from topicspark.llm import simhash
from topicspark.llm.common import table
from topicspark.llm.decontam import words_of

from .conftest import prose
from .test_packing import check
from .test_simhash import near_rows
from .test_suffix_index import brute as removed_from


def test_stages_against_brute_force(spark, sf):
    docs = table(spark, sf, "documents")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert len(names) == 5
    stages = dict(corpus_pipeline.STAGES)
    kept = stages["language_id"](spark, docs, sf)
    assert kept.columns == docs.columns
    rows = kept.collect()
    assert len(rows) > 0.95 * docs.count()
    # near duplicates: one document of each group
    out = stages["simhash_near_dedup"](spark, kept, sf).collect()
    ordered = sorted(rows, key=lambda r: r.doc_id)
    label = near_rows([(r.doc_id, r.text) for r in ordered])
    assert sorted(r.doc_id for r in out) == sorted({ordered[x].doc_id for x in label})
    # repeated passages
    near = spark.createDataFrame(out, docs.schema)
    passages = stages["suffix_array_dedup"](spark, near, sf).collect()
    ordered = sorted(out, key=lambda r: r.doc_id)
    lost = {r.doc_id: b for r, b in zip(ordered, removed_from([r.text.encode() for r in ordered], 100))}
    for r in passages:
        if lost[r.doc_id][1] == 0:
            assert r == next(x for x in out if x.doc_id == r.doc_id)
        else:
            assert 0 <= lost[r.doc_id][0] - lost[r.doc_id][1] - len(r.text.encode()) <= 8 * lost[r.doc_id][2] and r.n_chars == len(r.text)
    assert {r.doc_id for r in out} - {r.doc_id for r in passages} <= {d for d, b in lost.items() if b[0] - b[1] < 8}
    # benchmark passages
    left = spark.createDataFrame(passages, docs.schema)
    clean = stages["benchmark_decontamination"](spark, left, sf).collect()
    items = [" ".join(words_of(r.text)) for r in table(spark, sf, "benchmark").collect()]
    holds = {r.doc_id for r in passages if any(f" {t} " in f" {' '.join(words_of(r.text))} " for t in items)}
    gone = {r.doc_id for r in passages} - {r.doc_id for r in clean}
    assert gone >= holds and len(gone) <= len(holds) + 2
    packed = stages["best_fit_packing"](spark, spark.createDataFrame(clean, docs.schema), sf).collect()
    used, least = check(packed, [(r.doc_id, r.text) for r in clean], 1024)
    assert used <= least + 1
    assert sorted((r.doc_id, r.piece, r.length, r.ids_crc32) for r in corpus_pipeline.run(spark, sf).collect()) == sorted((r.doc_id, r.piece, r.length, r.ids_crc32) for r in packed)


def test_odd_documents_pass_every_stage(spark, sf, odd, empty):
    docs = odd.select("doc_id", "text", "lang", "source", "n_chars", "fp", "score", "kept")
    for _name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns
        docs = spark.createDataFrame(out.collect(), docs.schema)
    assert corpus_pipeline.STAGES[-1][1](spark, docs, sf).count() > 0
    for _name, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, sf).count() == 0
    twins = simhash.near_duplicates(odd).count()
    assert twins == odd.count()


def test_passages_leave_row_by_row(spark, sf):
    """Rows that repeat a number, or have none, each keep what is theirs."""
    rng = random.Random(8)
    t = [prose(rng, 60) for _ in range(6)]
    shared = prose(rng, 40)
    rows = [(1, t[0] + shared), (2, t[1]), (2, shared + t[2]), (4, t[3]), (4, t[4]), (None, shared + t[5])]
    docs = spark.createDataFrame([(i, x, len(x)) for i, x in rows], "doc_id long, text string, n_chars long").repartition(2)
    got = sorted(((r.doc_id is None, r.doc_id or 0, r.text) for r in corpus_pipeline.remove_repeated_passages(spark, docs, sf).collect()))
    order = sorted(rows, key=lambda r: (r[0] is None, r[0] or 0, r[1]))
    want = []
    for (i, x), b in zip(order, removed_from([x.encode() for _i, x in order], 100)):
        want.append((i is None, i or 0, b[0] - b[1]))
    assert sorted((a, b, len(x)) for a, b, x in got) == sorted(want) and len(got) == 6
    assert (False, 2, t[1]) in got and (False, 4, t[3]) in got and (False, 4, t[4]) in got


def test_odd_rows_in_and_out(spark, sf, odd, odd_rows):
    """Row counts of the two stages that join, with repeated and missing ids, against brute force."""
    docs = odd.select("doc_id", "text", "lang", "source", "n_chars")
    order = sorted(odd_rows, key=lambda r: (r[0] is None, r[0] or 0, r[1] or ""))
    label = near_rows([(r[0], r[1]) for r in order])
    near = corpus_pipeline.drop_near_duplicates(spark, docs, sf)
    assert near.count() == len(set(label))
    lost = removed_from([(r[1] or "").encode() for r in order], 100)
    cut = corpus_pipeline.remove_repeated_passages(spark, docs, sf).collect()
    gone = sum(1 for r, b in zip(order, lost) if b[1] and not (r[1] or "").strip() or b[0] and b[0] == b[1])
    assert len(cut) == len(odd_rows) - gone
