"""Packed tokens of the word-major layout and their way back."""

import numpy as np
from pyspark.sql import functions as F

from topicspark.operators import layouts


def test_messages_come_back_as_packed():
    rng = np.random.default_rng(2)
    docs, lengths = np.array([5, layouts.NO_ID, 10**15, -4]), np.array([40, 0, 900, 60])
    word, topic = rng.integers(0, 50, 1000).astype(np.int32), rng.integers(0, 999, 1000).astype(np.int16)
    at = np.argsort(word, kind="stable")
    for pick in (at, at[:1], at[:0]):
        got = layouts.unpack(layouts.pack(docs, lengths, word[pick], pick, topic[pick]))
        assert all(a.tolist() == b.tolist() for a, b in zip(got, (docs, lengths, word[pick], pick, topic[pick])))


def test_every_token_that_differs_counts_as_missing(spark, monkeypatch):
    rows = [(1, [3, 4, 3], [0, 1, 2]), (-9, [4], [5]), (None, [3, 7], [1, 1]), (8, [7, 7], [2, 3]), (9, [], [])]
    other = [(1, [3, 4, 4], [0, 1, 2]), (-9, [4], [6]), (None, [3, 7], [1, 1]), (8, [7], [2]), (9, [], [])]
    one, two = (spark.createDataFrame(x, "doc_id long, w array<int>, z array<short>") for x in (rows, other))
    for parts in (1, 3):
        back = layouts.to_documents(layouts.to_words(one, parts), parts)
        same = {tuple(r) for r in layouts.compared(one, back, parts).collect()}
        assert same == {(3, 3, 3, 0), (4, 2, 6, 0), (7, 3, 6, 0)}
        assert {tuple(r) for r in layouts.compared(two, back, parts).collect()} == {(3, 3, 3, 1), (4, 2, 6, 1), (7, 3, 6, 1)}
        gone = layouts.compared(two.where("doc_id > 1"), back, parts).agg(F.sum("missing")).first()[0]
        assert gone == 7
