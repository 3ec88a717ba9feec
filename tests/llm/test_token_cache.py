from topicspark.llm import token_cache
from topicspark.llm.common import scratch
from topicspark.llm.encode import Encoder, default_tokenizer


def test_counts_and_reuse(spark, odd, odd_rows, empty):
    path, tok = scratch(spark, "cache"), default_tokenizer()
    got = token_cache.count_tokens(odd, path, tok, limit=50).collect()
    e = Encoder(tok)
    want = sorted((-1 if i is None else i, len((t or "").encode()), len(e.slow.encode(t or "", add_special_tokens=False).ids)) for i, t, *_ in odd_rows)
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.n_bytes, r.n_tokens) for r in got) == want
    assert all(r.over_limit == (r.n_tokens > 50) for r in got)
    version = token_cache.tokenizer_digest(tok)
    stored = spark.read.parquet(path)
    distinct = len({t or "" for _i, t, *_ in odd_rows})
    assert stored.count() == distinct == token_cache.read_cache(spark, path, version).count()
    token_cache.count_tokens(odd, path, tok).collect()  # nothing is missing: nothing is encoded or appended
    assert spark.read.parquet(path).count() == distinct
    assert token_cache.read_cache(spark, path, "other version").count() == 0
    assert token_cache.count_tokens(empty, scratch(spark, "cache"), tok).count() == 0
