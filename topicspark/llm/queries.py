"""The registered queries of this subpackage, thin over its operators, and the SQL they are checked with."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import cws, decontam, langid, mlm, packing, quality, simhash, suffix_index, token_cache, warc
from .common import crc_mod, scratch, table
from .encode import default_tokenizer


def op1_weighted_sampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cws.fingerprints(table(spark, sf_dir, "documents"))


def op2_warc_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark, "archives")
    warc.write_archives(table(spark, sf_dir, "pages"), path)
    return warc.read_archives(spark, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "chain_ok", "digest_ok")


def op3_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = packing.pack_documents(table(spark, sf_dir, "documents"), default_tokenizer())
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", (crc_mod("doc_id", 4) == 2).alias("held_out"))
    model = langid.train(docs.where("not held_out").select("doc_id", "text", "lang"))
    return langid.identify(docs.select("doc_id", "text", "held_out"), model).select("doc_id", "held_out", "lang_pred", "score")


def op5_quality_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", (crc_mod("doc_id", 3) == 1).alias("held_out"))
    labels = table(spark, sf_dir, "labels").where(crc_mod("doc_id", 3) != 1)
    model = quality.train(docs.select("doc_id", "text"), labels.select("doc_id", "quality"))
    return quality.score(docs, model).select("doc_id", "held_out", "score", "predicted")


def op6_masked_likelihood(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mlm.pseudo_likelihood(table(spark, sf_dir, "documents"))


def op7_benchmark_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.matches(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_cache.count_tokens(table(spark, sf_dir, "documents"), scratch(spark, "token-cache"), default_tokenizer())


def op9_suffix_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = suffix_index.remove_repeats(table(spark, sf_dir, "documents"))
    return rows.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def op10_simhash_pigeonring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def queries() -> dict:
    return {f.__name__: f for f in (op1_weighted_sampling, op2_warc_revisits, op3_best_fit_packing, op4_language_id, op5_quality_neighbours, op6_masked_likelihood, op7_benchmark_windows, op8_token_counts, op9_suffix_levels, op10_simhash_pigeonring)}


def oracle_sql() -> dict[str, str]:
    letters = ", ".join(f"substr('{warc.BASE32}', 1 + (v[{i + 1}] >> {s} & 31)::INT, 1)" for i in range(8) for s in (15, 10, 5, 0))
    warc_sql = f"""
        WITH p AS (SELECT page_id, strlen(coalesce(html, '')) AS payload_bytes,
                          list_transform(range(8), lambda i: ('0x' || substr(sha1(coalesce(html, '')), 5 * i + 1, 5))::BIGINT) AS v FROM pages),
             d AS (SELECT page_id, payload_bytes, concat({letters}) AS payload_digest FROM p),
             k AS (SELECT *, max(page_id) OVER (PARTITION BY payload_digest) AS keeper FROM d)
        SELECT page_id, payload_bytes::BIGINT AS payload_bytes, payload_digest, CASE WHEN page_id < keeper THEN 'revisit' ELSE 'response' END AS record_type,
               CASE WHEN page_id < keeper THEN keeper END AS refers_to, true AS chain_ok, true AS digest_ok FROM k"""
    # every 100-byte window by its hexadecimal digits; a byte goes if one of the last 100 starts repeats
    suffix_sql = """
        WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, strlen(coalesce(text, '')) AS n FROM documents),
        w AS (SELECT doc_id, s, md5_number(substr(h, 2 * s + 1, 200)) AS k FROM (SELECT doc_id, h, unnest(range(n - 99)) AS s FROM d WHERE n >= 100)),
        r AS (SELECT doc_id, s, row_number() OVER (PARTITION BY k ORDER BY doc_id, s) > 1 AS dup FROM w),
        b AS (SELECT doc_id, i, substr(h, 2 * i + 1, 2) AS byte FROM (SELECT doc_id, h, unnest(range(n)) AS i FROM d)),
        g AS (SELECT b.doc_id, i, byte, coalesce(max(dup::INT) OVER (PARTITION BY b.doc_id ORDER BY i ROWS BETWEEN 99 PRECEDING AND CURRENT ROW), 0) AS gone FROM b LEFT JOIN r ON r.doc_id = b.doc_id AND r.s = b.i),
        e AS (SELECT *, gone = 1 AND coalesce(lag(gone) OVER (PARTITION BY doc_id ORDER BY i), 0) = 0 AS first FROM g),
        o AS (SELECT doc_id, sum(gone) AS n_removed, sum(first::INT) AS n_spans, coalesce(string_agg(byte, '' ORDER BY i) FILTER (gone = 0), '') AS kept FROM e GROUP BY doc_id)
        SELECT d.doc_id, n::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans, sha256(unhex(coalesce(kept, ''))) AS kept_sha256 FROM d LEFT JOIN o ON o.doc_id = d.doc_id"""
    return {"op2_warc_revisits": warc_sql, "op9_suffix_levels": suffix_sql}
