import hashlib

from livejoin import _tokenizer_assets
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from livejoin.llm import bpe

SAMPLE = "It's the 1st — naïve café… don't  stop\n\n now <|endoftext|> ok! 日本語 　x  "


def reference():
    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def test_query_equals_the_library(spark):
    long = " ".join(f"word{k % 997} it's {k}" for k in range(40_000))
    texts = [SAMPLE, None, "", " ", long, long, "x" * 70_000, SAMPLE * 200, "a<|endof", "é" * 40_000, long[:50_000] + "<|endoftext|>" + long[50_000:]]
    docs = spark.createDataFrame([(k if k else None, t, "clash") for k, t in enumerate(texts)], "doc_id long, text string, ids string")
    got = {r.doc_id: r for r in bpe.digests(docs).collect()}
    assert len(got) == len(texts)
    for k, text in enumerate(texts):
        ids = reference().encode(text or "", add_special_tokens=False).ids
        row = got[k if k else None]
        assert row.n_tokens == len(ids)
        assert row.ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert row.decoded_sha256 == hashlib.sha256(reference().decode(ids, skip_special_tokens=False).encode()).hexdigest()
    assert bpe.digests(docs.where("false")).count() == 0


@settings(max_examples=150, deadline=None)
@given(st.text(alphabet=st.sampled_from(list("ab 'st\n\té !1<|endoftext|>")), max_size=400), st.lists(st.integers(0, 400), max_size=6))
def test_repair_is_exact_for_any_cuts(text, cuts):
    store = bpe.ChunkStore(bpe.encoding(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), (("<|endoftext|>", 50256),)))
    at = sorted({0, len(text), *(c for c in cuts if c < len(text))})
    chunks = [text[i:j].encode() for i, j in zip(at, at[1:]) if j > i]
    ids = store.document(chunks) if chunks else []
    assert list(ids) == reference().encode(text, add_special_tokens=False).ids
