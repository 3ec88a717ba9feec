"""WARC archives: Spark's text writer makes them, chunk-free scanning and pointer jumping read them.

Writing. One row is one record; the text writer's line separator is the blank-line pair that ends a
record, so each part file is a byte-exact archive of uncompressed records and commits like any Spark
output. Equal payloads are found by digest: the row with the largest page id keeps the payload as a
`response`, the others become `revisit` records that name it.

Reading (boundary-chain verification). The magic `WARC/1.` may also stand inside a payload, so
finding it proves nothing. Tasks emit a candidate for every place where a record header parses, with
the offset of the record that would follow it. From offset 0 of a file, pointer jumping over
candidate -> successor then marks what the chain reaches; only those are records. A chain that ends
before the file does shows a damaged file (`chain_ok` false), its reached prefix is still returned.

Defined cases: null html is the empty payload; a null url writes an empty target; rows that repeat a
page id with an equal payload are all responses if that id is the largest of its group; a null
page_id sorts below all others and is written as an empty id; an empty table gives no rows.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise

#: Fixed by the format: version line, record separator.
MAGIC, RECORD_END = "WARC/1.1", "\r\n\r\n"
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"

#: So many shared payloads are found by broadcast of their digests.
FEW = 500_000
#: An archive file is read whole by one task.
FILE_BYTES = 256 << 20

RECORD_SCHEMA = """file string, offset long, successor long, page_id long, url string, record_type string,
    refers_to long, payload_digest string, payload_bytes long, stored_bytes long, digest_ok boolean, chain_ok boolean"""


def base32_sha1(payload: Column) -> Column:
    """Upper-case base32 of the SHA-1 of a binary column, with JVM expressions only: 5 bits a letter."""
    digest = F.sha1(payload)
    blocks = []
    for i in range(8):  # 20 bits each: 5 hex digits, 4 letters
        bits = F.conv(F.substring(digest, 5 * i + 1, 5), 16, 10).cast("int")
        blocks += [F.substring(F.lit(BASE32), F.shiftright(bits, s).bitwiseAND(F.lit(31)) + 1, F.lit(1)) for s in (15, 10, 5, 0)]
    return F.concat(*blocks)


def plan_records(pages: DataFrame, min_revisit_bytes: int = 0) -> DataFrame:
    """pages -> page_id, url, payload, payload_bytes, payload_digest, record_type, refers_to.

    Only digests are aggregated (partially before the shuffle). What comes back is one row for each payload that several
    pages share; up to FEW of them go to the pages, so that no payload is shuffled, more meet them in a join whose left
    side may be skewed, which AQE splits.
    """
    rows = pages.select("page_id", F.coalesce("url", F.lit("")).alias("url"), F.coalesce("html", F.lit("")).alias("payload")).withColumn("payload_bytes", F.octet_length("payload").cast("long"))
    rows = rows.withColumn("payload_digest", base32_sha1(F.col("payload").cast("binary")))
    keepers = rows.where(F.col("payload_bytes") >= min_revisit_bytes).groupBy("payload_digest").agg(F.max("page_id").alias("keeper"), F.count("*").alias("n")).where("n > 1").drop("n")
    keepers = materialise(keepers, "keepers")
    keepers = F.broadcast(keepers) if keepers.count() <= FEW else keepers.hint("shuffle_merge")
    revisit = F.col("page_id") < F.col("keeper")
    revisit = F.coalesce(revisit | (F.col("page_id").isNull() & F.col("keeper").isNotNull()), F.lit(False)) & (F.col("payload_bytes") >= min_revisit_bytes)
    return (
        rows.join(keepers, "payload_digest", "left")
        .withColumn("record_type", F.when(revisit, F.lit("revisit")).otherwise(F.lit("response")))
        .withColumn("refers_to", F.when(revisit, F.col("keeper")))
        .select("page_id", "url", "payload", "payload_bytes", "payload_digest", "record_type", "refers_to")
    )


def _record_text(date: str) -> Column:
    page = F.coalesce(F.col("page_id").cast("string"), F.lit(""))
    uri = F.regexp_replace("url", r"[\r\n]+", "%0A")
    is_revisit = F.col("record_type") == "revisit"
    body = F.when(is_revisit, F.lit("")).otherwise(F.col("payload"))
    lines = [
        F.lit(MAGIC), F.concat(F.lit("WARC-Type: "), F.col("record_type")), F.concat(F.lit("WARC-Record-ID: <urn:page:"), page, F.lit(">")), F.lit(f"WARC-Date: {date}"), F.concat(F.lit("WARC-Target-URI: "), uri),
        F.concat(F.lit("WARC-Payload-Digest: sha1:"), F.col("payload_digest")), F.concat(F.lit("X-Payload-Length: "), F.col("payload_bytes")),
        F.when(is_revisit, F.concat(F.lit("WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest\r\nWARC-Refers-To: <urn:page:"), F.coalesce(F.col("refers_to").cast("string"), F.lit("")), F.lit(">"))),
        F.lit("Content-Type: text/html; charset=utf-8"), F.concat(F.lit("Content-Length: "), F.octet_length(body)),
    ]
    return F.concat(F.concat_ws("\r\n", *lines), F.lit(RECORD_END), body)


def write_archives(pages: DataFrame, path: str, min_revisit_bytes: int = 0, records_per_file: int = 4096, date: str = "1970-01-01T00:00:00Z") -> None:
    """Write all pages as archives below `path`.

    A file holds at most records_per_file records, and so few that the longest record that often is no more than
    FILE_BYTES (one record at least), so a reader's task is bounded.
    """
    plan = plan_records(pages, min_revisit_bytes).select(_record_text(date).alias("value"))
    sizes = pages.select((F.coalesce(F.octet_length("html"), F.lit(0)) + F.coalesce(F.octet_length("url"), F.lit(0))).alias("n"))
    longest = (sizes.agg(F.max("n")).first()[0] or 0) + 1024
    plan.write.option("lineSep", RECORD_END).option("maxRecordsPerFile", max(1, min(records_per_file, FILE_BYTES // longest))).text(path)


_MAGIC = re.compile(rb"WARC/1\.[01]\r\n")
_LINE = re.compile(rb"([!-9;-~]+):[ \t]*([^\r\n]*)\r\n")


def candidates_of(file: str, data: bytes) -> Iterator[tuple]:
    """Every place of `data` where a whole header with a length parses, with what it says; false ones included.

    Headers may have any length. Version lines before one blank line share its header's lines, which are read
    once: a field counts for those that stand before its last line. So the work is linear in the bytes.
    """
    end, last = -1, {}
    for m in _MAGIC.finditer(data):
        if end < m.end() - 2:
            end = data.find(b"\r\n\r\n", m.end() - 2)
            if end < 0:
                return
            last = {x[1].lower(): (x.start(), x[2]) for x in _LINE.finditer(data, m.end(), end + 2)}

        def field(name: bytes, default: bytes = b"", since: int = m.end(), last: dict = last) -> bytes:
            at, value = last.get(name, (-1, b""))
            return value if at >= since else default

        length = field(b"content-length")
        if not length.isdigit():
            continue
        start = end + 4
        stop = start + int(length)
        if data[stop : stop + 4] != b"\r\n\r\n":
            continue
        payload = memoryview(data)[start:stop]
        page = lambda name: int(x[1]) if (x := re.match(rb"<urn:page:(-?\d+)>", field(name))) else None
        kind = field(b"warc-type").decode("latin-1")
        said = field(b"warc-payload-digest").removeprefix(b"sha1:").decode("latin-1")
        own = base64.b32encode(hashlib.sha1(payload).digest()).decode()
        full = field(b"x-payload-length", length)
        yield file, m.start(), stop + 4, page(b"warc-record-id"), field(b"warc-target-uri").decode("utf-8", "replace"), kind, page(b"warc-refers-to"), said or own, int(full) if full.isdigit() else len(payload), len(payload), kind == "revisit" or said in ("", own)


def reached(offsets: np.ndarray, successors: np.ndarray) -> tuple[np.ndarray, int]:
    """Which candidates the chain from offset 0 reaches, by pointer jumping, and where it ends.

    Node n is a sink for successors that are no candidate. Each round doubles the length of the known
    prefix of the chain and squares the jump, so the rounds are the logarithm of the records.
    """
    n = len(offsets)
    order = np.argsort(offsets, kind="stable")
    at, to = offsets[order], successors[order]
    jump = np.searchsorted(at, to)
    jump = np.append(np.where((jump < n) & (at[np.minimum(jump, n - 1)] == to), jump, n), n)
    mark = np.zeros(n + 1, dtype=bool)
    mark[0 if n and at[0] == 0 else n] = True
    while True:
        more = mark.copy()
        more[jump[mark]] = True
        if (more == mark).all():
            break
        mark, jump = more, jump[jump]
    hit = mark[:n]
    end = int(to[hit].max()) if hit.any() else 0
    back = np.zeros(n, dtype=bool)
    back[order] = hit
    return back, end


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """Archives below `path` -> RECORD_SCHEMA, one row for each record that the chain from its file's start reaches.

    A file is read whole by one task (binaryFile), so memory is bounded by the file size; its candidates
    then meet by file, a few hundred bytes each.
    """

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = [x.split()[0] for x in RECORD_SCHEMA.replace("\n", " ").split(",")][:-1]
        for b in batches:
            for file, size, data in zip(b["path"], b["length"], b["content"], strict=True):
                out = pd.DataFrame(list(candidates_of(file, data)), columns=names)
                for c in ("page_id", "refers_to"):
                    out[c] = out[c].astype("Int64")
                yield out.assign(size=size)

    def chain(group: pd.DataFrame) -> pd.DataFrame:
        keep, end = reached(group["offset"].to_numpy(), group["successor"].to_numpy())
        return group[keep].drop(columns="size").assign(chain_ok=end == int(group["size"].iloc[0]))

    files = spark.read.format("binaryFile").load(path).select("path", "length", "content")
    found = files.mapInPandas(scan, RECORD_SCHEMA.replace("chain_ok boolean", "size long"))
    return found.groupBy("file").applyInPandas(chain, RECORD_SCHEMA)
