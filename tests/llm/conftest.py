"""Documents with every odd case, small enough for brute force."""

import random

import pytest

LETTERS = "the of and to in is that for with on as at by from or an be this which".split()


def prose(rng, n):
    return " ".join(rng.choice(LETTERS) + rng.choice(["", "ing", "ed", "tion", "er"]) for _ in range(n))


@pytest.fixture(scope="session")
def odd_rows():
    rng = random.Random(5)
    base = [prose(rng, rng.randint(1, 160)) for _ in range(30)]
    passage = prose(rng, 70)
    texts = [*base, base[3], base[3], base[4] + " tail", "start " + base[4], passage + " " + base[5], base[6] + " " + passage + " end"]
    texts += [None, "", "   \n\t ", "word", "WORD", "<|endoftext|> inside", "é" * 150, "ab" * 400, "the the the " * 60, prose(rng, 3000), "日本語 текст " * 5, "\x1c odd \x85 space"]
    rows = [(i, t, "en" if i % 2 else "de", f"s{i % 3}", len(t) if t is not None else None) for i, t in enumerate(texts)]
    return rows + [(7, rows[7][1], "en", "s1", 1), (7, "another text with the id of seven", None, None, None), (None, "a row without an id", "en", "s0", 5)]


SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def odd(spark, odd_rows):
    # extra columns whose names clash with those the operators make
    from pyspark.sql import functions as F

    names = ("fp", "score", "digest", "component", "spans", "kept", "a", "k", "key", "rank", "piece", "slot")
    return spark.createDataFrame(odd_rows, SCHEMA).repartition(3).withColumns({c: F.lit("clash") for c in names})


@pytest.fixture(scope="session")
def unique(spark, odd_rows):
    return spark.createDataFrame([r for r in odd_rows[:-3]], SCHEMA).repartition(3)


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)
