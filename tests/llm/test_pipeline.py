import hashlib

import duckdb
import numpy as np
from livejoin import _tokenizer_assets
from tokenizers import Tokenizer

import corpus_pipeline
from livejoin.llm import decontaminate, nearcopies, quality
from test_nearcopies import least

SF = "/root/testdata/sf0.01"


def test_each_stage_against_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    stages, kept = [docs], docs
    for _, stage in corpus_pipeline.STAGES:
        kept = stage(spark, kept, SF).cache()
        stages.append(kept)
    texts = [{r.doc_id: r.text for r in s.collect()} for s in stages[:-1]]
    assert all(s.columns == docs.columns for s in stages[:-1])
    # 1: what the classifier says
    want = {r.doc_id for r in quality.classify(docs).where("kept").collect()}
    assert set(texts[1]) == want and texts[1] == {k: texts[0][k] for k in want}
    # 2: least id of each component over pairs of similarity 0.8 or more
    find = least(texts[1]).get
    assert texts[2] == {i: t for i, t in texts[1].items() if find(i) == i}
    # 3: bytes covered by strings of smaller documents
    first, want = {}, {}
    for i in sorted(texts[2]):
        raw = texts[2][i].encode()
        gone = np.zeros(len(raw), bool)
        for p in range(len(raw) - 49):
            if first.setdefault(raw[p : p + 50], i) < i:
                gone[p : p + 50] = True
        want[i] = np.frombuffer(raw, np.uint8)[~gone].tobytes().decode("utf-8", "ignore")
    assert texts[3] == want
    # 4: whole items never stay, and only documents that hold shingles of items go
    items = [x[0] for x in duckdb.sql(f"SELECT text FROM '{SF}/benchmark.parquet'").fetchall()]
    assert not any(x in t for t in texts[4].values() for x in items)
    shingles = {" ".join(w[k : k + 5]) for x in items for w in [x.lower().split()] for k in range(max(1, len(w) - 4))}
    for i in set(texts[3]) - set(texts[4]):
        w = texts[3][i].lower().split()
        assert sum(" ".join(w[k : k + 5]) in shingles for k in range(len(w))) >= 5
    # 5: the library
    tokenizer = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    got = {r.doc_id: r for r in stages[5].collect()}
    assert set(got) == set(texts[4])
    for i, t in texts[4].items():
        ids = tokenizer.encode(t, add_special_tokens=False).ids
        assert (got[i].n_tokens, got[i].ids_sha256) == (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest())


def test_odd_rows(spark):
    rows = [(1, None, "en", "a", 0), (2, "", None, None, None), (None, "A text of no known number, but fine and long enough to keep it.", "en", "a", 3), (3, "The same words in the same order, twice under one number.", "en", "b", 4), (3, "The same words in the same order, twice under one number.", "en", "b", 4)]
    docs = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, lang string, source string, n_chars long, fp string")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF).cache()
    assert sorted(str(r.doc_id) for r in docs.collect()) == ["3", "None"]
    empty = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, SF).count() == 0


def test_rows_without_an_id_and_with_repeated_ids(spark):
    item = duckdb.sql(f"SELECT text FROM '{SF}/benchmark.parquet' ORDER BY item_id LIMIT 1").fetchall()[0][0]
    clean = "words that nobody else has written down in this order so far, one after another until the end of it"
    rows = [(7, f"before it {item} after it"), (None, f"in front {item} and behind"), (None, clean), (7, clean + " twice"), (8, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = decontaminate.without_contaminated(docs, spark.read.parquet(f"{SF}/benchmark.parquet"))
    assert sorted(map(str, kept.collect())) == sorted(map(str, docs.where("text IS NULL OR text LIKE 'words that%'").collect()))
    many = " ".join(f"w{k}" for k in range(100))
    rows = [(5, many), (5, many), (5, "something else under the same number"), (None, many + " x"), (None, many), (None, "alone without a number"), (None, "alone without a number"), (9, None), (4, "")]
    docs = spark.createDataFrame([(*r, "a") for r in rows], "doc_id long, text string, row string")
    kept = sorted((str(r.doc_id), r.text) for r in nearcopies.without_near_copies(docs).collect())
    assert kept == [("4", ""), ("5", "something else under the same number"), ("5", many), ("None", "alone without a number")]
