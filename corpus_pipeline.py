"""The corpus pipeline: each stage's result is written as Parquet and read again as the next one's documents.

Every stage takes all that its predecessor kept. All but the last return the columns of documents.
Defined cases: null texts are rejected by language ID; an empty table passes through as an empty table;
repeated ids are judged row by row, and of rows with one id and one text one stays; columns
besides those of documents pass through untouched until the last stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topicspark.llm import decontam, langid, packing, simhash, suffix_index
from topicspark.llm.common import crc_mod, scratch, table
from topicspark.llm.encode import default_tokenizer

#: Documents whose language is less sure than this go, as do those without a letter.
LEAST_SCORE = 0.5


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Language ID: documents without a letter, or of no language that is at least half sure, go."""
    model = langid.train(docs.where(crc_mod("doc_id", 4) != 2).select("doc_id", "text", "lang"))
    judged = langid.identify(docs.withColumn("_text", F.col("text")), model, "_text")
    return judged.where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SCORE)).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """SimHash near-dedup (five-word shingles, similarity of 0.8 by all bits of three prints): one document of a group stays."""
    return simhash.drop_near_duplicates(docs)


def remove_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Suffix-array dedup: repeated passages leave the texts; a text that was nothing else goes.

    Cut characters at the edge of a removed passage go too. n_chars follows the text.
    """
    left = suffix_index.remove_repeats(docs, whole_rows=True)
    changed, row = F.col("n_removed") > 0, F.col("row")
    fresh = {"text": F.col("kept_text"), "n_chars": F.char_length("kept_text").cast("long")}
    out = left.where(~changed | (F.trim("kept_text") != ""))
    return out.select(*[F.when(changed, fresh[c]).otherwise(row[c]).alias(c) if c in fresh else row[c].alias(c) for c in docs.columns])


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Benchmark decontamination: documents that hold a benchmark item go."""
    return decontam.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Best-fit packing into sequences of 1024 tokens."""
    packed = packing.pack_documents(docs, default_tokenizer())
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


STAGES = [("language_id", identify_language), ("simhash_near_dedup", drop_near_duplicates), ("suffix_array_dedup", remove_repeated_passages), ("benchmark_decontamination", decontaminate), ("best_fit_packing", pack)]

#: Tokenizer ids and XXH64 are out of SQL's reach; tests/llm/test_pipeline.py holds run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        path = scratch(spark, f"stage-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return STAGES[-1][1](spark, docs, sf_dir)
