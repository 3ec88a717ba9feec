import base64
import gzip  # noqa: F401
import hashlib

import numpy as np
from pyspark.sql import functions as F

from topicspark.llm import warc
from topicspark.llm.common import scratch

HTML = ["<p>one</p>", "", None, "<p>one</p>", "fake\r\n\r\nWARC/1.1\r\nWARC-Type: response\r\nContent-Length: 3\r\n\r\nabc\r\n\r\n", "WARC/1.1\r\nContent-Length: 0\r\n\r\n\r\n\r\n", "é" * 50, "tail\r\n\r\n", "x" * 70000, "<p>one</p>"]


def pages(spark):
    rows = [(i, f"http://h/{i}" if i % 3 else None, h) for i, h in enumerate(HTML)]
    return spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("payload", F.lit("clash")).withColumn("record_type", F.lit("clash"))


def brute(least):
    out, groups = {}, {}
    data = {i: (h or "").encode() for i, h in enumerate(HTML)}
    for i, b in data.items():
        groups.setdefault(b, []).append(i)
    for i, b in data.items():
        top = max(groups[b])
        revisit = len(b) >= least and i != top
        out[i] = (len(b), base64.b32encode(hashlib.sha1(b).digest()).decode(), "revisit" if revisit else "response", top if revisit else None)
    return out


def test_roundtrip_with_magic_in_payloads(spark):
    for least in (0, 1, 20):
        path = scratch(spark, "warc-test")
        warc.write_archives(pages(spark), path, least, records_per_file=4)
        got = warc.read_archives(spark, path).collect()
        assert {r.page_id: (r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in got} == brute(least)
        assert len(got) == len(HTML) and all(r.chain_ok and r.digest_ok for r in got)


def test_nulls_repeats_and_empty(spark):
    rows = spark.createDataFrame([(None, None, "a"), (1, None, "a"), (1, "u", "a"), (None, None, None)], "page_id long, url string, html string")
    path = scratch(spark, "warc-test")
    warc.write_archives(rows, path)
    got = sorted((r.page_id or -1, r.record_type, r.refers_to or -1) for r in warc.read_archives(spark, path).collect())
    assert got == [(-1, "response", -1), (-1, "revisit", 1), (1, "response", -1), (1, "response", -1)]
    path = scratch(spark, "warc-test")
    warc.write_archives(rows.limit(0), path)
    assert warc.read_archives(spark, path).count() == 0


def test_chain_rejects_and_reports_damage():
    record = b"WARC/1.1\r\nWARC-Type: response\r\nContent-Length: 2\r\n\r\nhi\r\n\r\n"
    data = record + record + b"junk" + record
    found = list(warc.candidates_of("f", data))
    keep, end = warc.reached(np.array([c[1] for c in found]), np.array([c[2] for c in found]))
    assert keep.tolist() == [True, True, False] and end == 2 * len(record) < len(data)
    assert warc.reached(np.array([5]), np.array([9]))[0].tolist() == [False]


def test_headers_of_any_length(spark):
    """A url of 100 KB, one that ends in a version line, and a payload of very many version lines."""
    urls = ["u", "data:," + "x" * 100_000, "http://h/WARC/1.1", "v", "é" * 60_000]
    html = ["a", "b", "a", "WARC/1.1\r\n" * 50_000, "c"]
    rows = spark.createDataFrame([(i, u, h) for i, (u, h) in enumerate(zip(urls, html))], "page_id long, url string, html string").coalesce(1)
    path = scratch(spark, "warc-test")
    warc.write_archives(rows, path)
    got = sorted(warc.read_archives(spark, path).collect(), key=lambda r: r.page_id)
    assert [r.url for r in got] == urls and all(r.chain_ok and r.digest_ok for r in got)
    assert [(r.record_type, r.payload_bytes) for r in got] == [("revisit", 1), ("response", 1), ("response", 1), ("response", 500_000), ("response", 1)]
