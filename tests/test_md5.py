"""Whole-array draws against hashlib, number by number, and their pace."""

import time

import numpy as np

from topicspark.functions import md5
from topicspark.functions.draws import CounterRng


def test_array_draws_equal_single_ones():
    rng, one = np.random.default_rng(1), CounterRng(42, "md5")
    doc = np.concatenate([[0, 9, 10, 99, 10**9 - 1, 10**9, 2**32, 10**18, 2**63 - 1, -7], rng.integers(0, 10 ** rng.integers(1, 18, 500))])
    pos = np.concatenate([np.arange(10) * 11, rng.integers(0, 10 ** rng.integers(1, 9, 500))])
    for epoch, draw in ((0, 0), (1, 301), (12345, 403)):
        assert md5.uniforms(42, epoch, doc, pos, draw).tolist() == [one.uniform(epoch, int(d), int(p), draw) for d, p in zip(doc, pos)]
    assert md5.initial_topics(42, doc, pos, 10).tolist() == [one.topic(int(d), int(p), 10) for d, p in zip(doc, pos)]


def test_array_draws_are_several_times_faster():
    one, n = CounterRng(42, "md5"), 200_000
    doc, pos = np.arange(n) + 100_000, np.arange(n) % 900 + 100
    began = time.process_time()
    md5.uniforms(42, 1, doc, pos, 300)
    whole = time.process_time() - began
    began = time.process_time()
    for d in range(n // 10):
        one.uniform(1, d, d, 300)
    assert whole * 3 < (time.process_time() - began) * 10
