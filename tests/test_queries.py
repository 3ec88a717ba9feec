"""Every registered query of the reference's own methods against its SQL, on the smallest tables."""

import math
import os

import duckdb
import pytest

from topicspark.queries import all_oracles, all_queries

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def norm(v):
    if v is None or (isinstance(v, float) and math.isnan(v)):
        return None
    if hasattr(v, "item"):
        v = v.item()
    if isinstance(v, float):
        return round(v, 6) + 0.0
    return v if isinstance(v, (int, bool)) else str(v)


def table_of(rows, columns, names):
    at = [columns.index(n) for n in names]
    out = [tuple(norm(r[i]) for i in at) for r in rows]
    return sorted((tuple(float(x) if isinstance(x, (int, float)) and not isinstance(x, bool) else x for x in r) for r in out), key=lambda r: tuple((x is None, str(x)) for x in r))


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        if os.path.exists(f"{sf}/{t}.parquet"):
            c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return c


@pytest.mark.parametrize("name", sorted(all_queries()))
def test_query(spark, sf, con, name):
    df = all_queries()[name](spark, sf)
    rows, columns = [tuple(r) for r in df.collect()], df.columns
    sql = all_oracles().get(name)
    if sql is None:
        assert columns
        return
    cursor = con.execute(sql)
    theirs = [d[0] for d in cursor.description]
    assert sorted(theirs) == sorted(columns)
    want = table_of(cursor.fetchall(), theirs, sorted(columns))
    got = table_of(rows, columns, sorted(columns))
    assert len(got) == len(want)
    for a, b in zip(got, want):
        assert all(x == y or (isinstance(x, float) and isinstance(y, float) and math.isclose(x, y, rel_tol=1e-9, abs_tol=2e-6)) for x, y in zip(a, b)), (a, b)
