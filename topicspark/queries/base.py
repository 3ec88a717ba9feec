"""What the registered queries share: corpora in both engines, the initial state, SQL fragments.

SQL strings are DuckDB's. The names of common table expressions: tok, vocab, z (tokens with ids and
topics), cw, cd, ck, v (vocabulary size), len (document lengths).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import TopicConfig
from ..functions.shared import stored
from ..operators.state import HeldDocs, count_rows, counted_docs, doc_topic_rows, flat, held_docs, init_topics, meet, topic_totals, totals_literal, word_topic, word_topic_of_docs
from ..operators.tokens import build_vocab, encode, encode_lists, single_ids, vocab_of_lists
from ..sources.corpora import corpus, corpus_lists, table

CFG = TopicConfig(topics=10)
K, ALPHA, BETA, SEED = CFG.topics, CFG.a, CFG.beta, CFG.seed
WORDS = r"'[\p{L}\p{N}]+'"


@dataclass
class Model:
    """A corpus with its initial topics."""

    words: DataFrame
    vocab: DataFrame
    docs: DataFrame
    tokens: DataFrame

    @property
    def size(self) -> DataFrame:
        """One row: v, the vocabulary's size."""
        return self.vocab.agg(F.count("*").alias("v"))

    def counted(self, topics: int = K) -> DataFrame:
        """Tokens with count rows and v."""
        return counted_docs(self.docs, topics, self.vocab.count()).withColumn("v", F.lit(self.vocab.count()).cast("long"))

    def held(self, topics: int = K) -> DataFrame | HeldDocs:
        """Documents whose words' count rows the tasks hold; `counted` where they can't be held."""
        found = held_docs(self.docs, word_topic_of_docs(self.docs, topics), topics, self.vocab.count())
        return self.counted(topics) if found is None else found

    def with_word_rows(self, tokens: DataFrame, topics: int = K) -> DataFrame:
        """Tokens made from this model's documents, with cw, ck and v alone."""
        cw = count_rows(self.cw, "word_id", topics, "cw")
        v = self.vocab.count()
        return meet(tokens, cw, v).withColumn("ck", totals_literal(self.docs, topics)).withColumn("v", F.lit(v).cast("long"))

    cw = property(lambda self: word_topic(self.tokens))
    cd = property(lambda self: doc_topic_rows(self.docs))
    ck = property(lambda self: topic_totals(self.tokens))


def model(spark: SparkSession, sf_dir: str, key: str = "docs", cfg: TopicConfig = CFG) -> Model:
    """Vocabulary and documents are stored, as every count reads them again. Documents of one id are grouped by it, if there are any."""
    lists, words = corpus_lists(spark, sf_dir, key), corpus(spark, sf_dir, key)
    if single_ids(lists):
        vocab = stored(vocab_of_lists(lists), "model-vocab")
        docs = stored(init_topics(encode_lists(lists, vocab, closed=True), cfg), "model-docs")
    else:
        vocab = stored(build_vocab(words), "model-vocab")
        docs = stored(init_topics(encode(words, vocab), cfg), "model-docs")
    return Model(words, vocab, docs, flat(docs))


def _texts(key: str) -> str:
    """doc_id and w (a list of words) of a corpus."""
    line = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_shipdate"
    of_text = lambda doc, text, source: f"SELECT {doc} AS doc_id, regexp_extract_all(lower({text}), {WORDS}) AS w FROM {source}"
    of_lines = lambda doc, word, source: f"SELECT {doc} AS doc_id, list({word} ORDER BY {line}) AS w FROM {source} GROUP BY {doc}"
    bare = r"regexp_replace(regexp_replace(html, '<(script|style)[^>]*>.*?</(script|style)>', ' ', 'gis'), '<[^>]*>', ' ', 'gs')"
    return {
        "items": of_text("item_id", "text", "benchmark"),
        "docs": of_text("doc_id", "text", "documents"),
        "docs_short": f"SELECT * FROM ({of_text('doc_id', 'text', 'documents')}) WHERE len(w) <= 199",
        "docs_long": f"SELECT * FROM ({of_text('doc_id', 'text', 'documents')}) WHERE len(w) >= 600",
        "turns": of_text("conv_id * 1000 + turn", "text", "conversations"),
        "threads": of_text("doc_id", "text", "(SELECT conv_id AS doc_id, string_agg(text, ' ' ORDER BY turn) AS text FROM conversations GROUP BY conv_id)"),
        "web": of_text("page_id", bare, "pages"),
        "baskets": of_lines("l_orderkey", "l_partkey::VARCHAR", "lineitem"),
        "suppliers": of_lines("l_suppkey", "l_partkey::VARCHAR", "lineitem"),
        "shoppers": of_lines("o_custkey", "l_partkey::VARCHAR", "lineitem JOIN orders ON l_orderkey = o_orderkey"),
        "brandmix": of_lines("l_suppkey", "concat_ws(' ', p_brand, p_type)", "lineitem JOIN part ON l_partkey = p_partkey"),
        "clicks": "SELECT user_id AS doc_id, list(event_type || ':' || coalesce(json_extract_string(props, '$.k'), '') ORDER BY ts, event_id) AS w FROM events GROUP BY user_id",
    }[key]


def uniform_sql(epoch, draw, alias: str = "") -> str:
    a = f"{alias}." if alias else ""
    return f"(('0x' || substr(md5('{SEED}:' || {epoch} || ':' || {a}doc_id || ':' || {a}pos || ':' || {draw}), 1, 13))::BIGINT / 4503599627370496.0)"


def tok_sql(key: str) -> str:
    return f"tok AS (SELECT doc_id, unnest(range(len(w)))::INT AS pos, unnest(w) AS word FROM ({_texts(key)}))"


def base_sql(key: str = "docs", topics: int = K) -> str:
    """WITH ... of a corpus with its initial topics and counts."""
    return f"""WITH {tok_sql(key)},
        vocab AS (SELECT word, (row_number() OVER (ORDER BY word) - 1)::INT AS word_id, count(*) AS d_w, count(DISTINCT doc_id) AS df FROM tok GROUP BY word),
        z AS (SELECT t.doc_id, t.pos, v.word_id, (('0x' || substr(md5('{SEED}:0:' || t.doc_id || ':' || t.pos || ':0'), 1, 8))::BIGINT % {topics})::INT AS topic FROM tok t JOIN vocab v USING (word)),
        cw AS (SELECT word_id, topic, count(*) AS n FROM z GROUP BY ALL),
        cd AS (SELECT doc_id, topic, count(*) AS n FROM z GROUP BY ALL),
        ck AS (SELECT topic, count(*) AS n FROM z GROUP BY ALL),
        v AS (SELECT count(*) AS v FROM vocab),
        len AS (SELECT doc_id, count(*) AS length FROM z GROUP BY ALL)"""


def on(sql: str, key: str) -> str:
    """A query over the default corpus, over another one."""
    return sql.replace(base_sql(), base_sql(key))


def weights_sql(topics: int = K, state: str = "z") -> str:
    """Further expressions: wts (doc_id, pos, word_id, topic, k, cdk, phi) with the own token taken out."""
    return f""", ks AS (SELECT unnest(range({topics}))::INT AS k),
        wts AS (SELECT z.doc_id, z.pos, z.word_id, z.topic, ks.k, coalesce(d.n, 0) - (z.topic = ks.k)::INT AS cdk,
                (coalesce(w.n, 0) - (z.topic = ks.k)::INT + {BETA}) / (coalesce(c.n, 0) - (z.topic = ks.k)::INT + v.v * {BETA}) AS phi
            FROM {state} z CROSS JOIN ks CROSS JOIN v LEFT JOIN cw w ON w.word_id = z.word_id AND w.topic = ks.k
            LEFT JOIN cd d ON d.doc_id = z.doc_id AND d.topic = ks.k LEFT JOIN ck c ON c.topic = ks.k)"""


def dense_sql(epoch: int = 1) -> str:
    """Further expressions after weights_sql: dense (doc_id, pos, word_id, topic, new_topic)."""
    return f""", run AS (SELECT *, sum(phi * (cdk + {ALPHA})) OVER (PARTITION BY doc_id, pos ORDER BY k ROWS UNBOUNDED PRECEDING) AS s FROM wts),
        tot AS (SELECT doc_id, pos, max(s) AS total FROM run GROUP BY ALL),
        dense AS (SELECT doc_id, pos, word_id, topic, min(k) AS new_topic FROM run JOIN tot USING (doc_id, pos)
            WHERE s >= {uniform_sql(epoch, 0)} * total * (1 - 1e-15) GROUP BY ALL)"""


__all__ = ["ALPHA", "BETA", "CFG", "K", "SEED", "WORDS", "Model", "base_sql", "corpus", "dense_sql", "model", "on", "table", "tok_sql", "uniform_sql", "weights_sql", "_texts"]
