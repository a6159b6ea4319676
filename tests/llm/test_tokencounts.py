import uuid

import duckdb
from livejoin import _tokenizer_assets
from tokenizers import Tokenizer

from livejoin.llm import tokencounts as tc


def test_batches_are_idempotent_and_additive(spark):
    rollup = tc.Rollup(spark, f"/tmp/checkpoints/livejoin/test-{uuid.uuid4().hex}")
    schema = "source string, lang string, tokenizer_version string, n_tokens long, extra string"
    rows = lambda *x: spark.createDataFrame([(*r, "x") for r in x], schema)
    assert rollup.totals().count() == 0
    first = rows(("a", "en", "1", 5), ("a", "en", "1", 7), (None, "en", "1", None), ("b", None, "1", 2))
    assert rollup.commit("one", tc.signed(first, 1)) and not rollup.commit("one", tc.signed(first, 1))
    rollup.commit("two", tc.signed(rows(("b", None, "1", 2)), -1))
    rollup.commit("three", tc.revised(rows(("a", "en", "1", 5)), rows(("a", "en", "2", 9))))
    rollup.commit("none", tc.signed(rows(), 1))
    # A batch that broke off half-way doesn't count and may be committed again.
    spark.createDataFrame([("z", "z", "1", 1, 1)], "source string, lang string, tokenizer_version string, n_docs long, n_tokens long").write.parquet(f"{rollup.path}/batch=four")
    import os

    os.remove(f"{rollup.path}/batch=four/_SUCCESS")
    got = {tuple(r) for r in rollup.totals().collect()}
    assert got == {("a", "en", "1", 1, 7), ("a", "en", "2", 1, 9), (None, "en", "1", 1, 0)}
    assert rollup.commit("four", tc.signed(rows(("c", "de", "1", 3)), 1))
    assert ("c", "de", "1", 1, 3) in {tuple(r) for r in rollup.totals().collect()}


def test_query_equals_counting_one_by_one(spark):
    """The first version by the tokenizers library, the second by the ranks themselves; signed batches by plain addition."""
    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    library.encode_special_tokens = True
    multi = tc.encoding(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), ())
    want = {}
    for i, text, lang, source in duckdb.sql("SELECT doc_id, text, lang, source FROM '/root/testdata/sf0.01/documents.parquet'").fetchall():
        if i % 7 == 3:
            continue
        version = "byte_bpe_multi_50k" if i % 5 == 0 else "byte_bpe_50k"
        n = len(multi.encode_ordinary(text or "")) if i % 5 == 0 else len(library.encode(text or "", add_special_tokens=False).ids)
        a, b = want.get((source, lang, version), (0, 0))
        want[source, lang, version] = a + 1, b + n
    got = {(r.source, r.lang, r.tokenizer_version): (r.n_docs, r.n_tokens) for r in tc.op7_token_rollups(spark, "/root/testdata/sf0.01").collect()}
    assert got == want


def test_odd_texts(spark):
    rows = [(1, None, "a", None), (2, "", "a", "en"), (3, "<|endoftext|> é\u0000 \U0001F600", None, "en"), (4, "word " * 100_000, "b", "en"), (4, "x" * 50_000, "b", "en"), (4, "x" * 50_000, "b", "en")]
    docs = spark.createDataFrame([(*r, 7) for r in rows], "doc_id long, text string, source string, lang string, n_tokens long")
    encoder = tc.encoding(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), ())
    got = sorted(r.n_tokens for r in tc.counted(docs, "byte_bpe_50k").collect())
    assert got == sorted(len(encoder.encode_ordinary(r[1] or "")) for r in rows) and got[:2] == [0, 0]
    assert tc.counted(docs.where("false"), "byte_bpe_50k").count() == 0
