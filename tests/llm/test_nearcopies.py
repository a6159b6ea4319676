import random

import numpy as np

import corpus_pipeline
from livejoin.llm import common, nearcopies


def shingles(text):
    words = (text or "").encode().lower().split()
    return {b" ".join(words[k : k + 5]) for k in range(max(1, len(words) - 4))} if words else set()


def least(texts):
    """The smallest id of each component, by all pairs."""
    sets = {i: shingles(t) for i, t in texts.items()}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in sets:
        for j in sets:
            if i < j and 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: find(i) for i in sets}


def planted(seed=7):
    """Copies with 1 to 9 changed words, copies of those, junk, repeated lines, and a passage that many share."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 6)))
    passage, texts = [word() for _ in range(30)], {}
    for _ in range(25):
        body = [word() for _ in range(rng.choice([3, 12, 60, 150, 400]))]
        if rng.random() < 0.5:
            body += passage
        texts[len(texts)] = " ".join(body)
        for _ in range(rng.randint(0, 6)):
            copy = list(body)
            for _ in range(rng.randint(0, max(1, len(copy) // 40))):
                copy[rng.randrange(len(copy))] = word()
            texts[len(texts)] = " ".join(copy)
    for n in (20, 21, 400, 401):
        texts[len(texts)] = "a b c d e f g " * n
    ids = list(texts)
    rng.shuffle(ids)
    return dict(zip(ids, texts.values(), strict=True))


def test_components_equal_all_pairs(spark):
    texts = planted()
    docs = spark.createDataFrame([(i, t) for i, t in texts.items()], "doc_id long, text string").repartition(3)
    want = least(texts)
    assert len(set(want.values())) < len(want) - 20
    for cell in (4096, 3):
        assert {r.id: r.component for r in nearcopies.near_copies(docs, cell=cell).collect()} == want


def test_stage_removes_copies_of_similarity_080_to_095(spark):
    rng = random.Random(1)
    base = [str(rng.random()) for _ in range(204)]  # 200 shingles; a changed word inside costs five
    texts = {1: " ".join(base)}
    for changed in (1, 2, 3, 4):
        copy = list(base)
        for k in range(changed):
            copy[20 + 40 * k] = "changed"
        texts[10 + changed] = " ".join(copy)
    texts[20] = " ".join(base[:100]) + " " + " ".join(str(rng.random()) for _ in range(104))
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    assert sorted(r.doc_id for r in corpus_pipeline.distinct(spark, docs, "").collect()) == [1, 20]


def test_odd_rows(spark):
    rows = [(5, None), (3, ""), (7, "Some words that are here, and here"), (None, "some words  that are here, and here"), (7, "Some words that are here, and here"), (1, "x " * 50_000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted((str(r.id), r.component) for r in nearcopies.near_copies(docs).collect()) == [("1", 1), ("3", 3), ("5", 3), ("7", 7), ("7", 7), ("None", 7)]
    assert nearcopies.near_copies(docs.where("false")).count() == 0


def test_simhash_index_gives_links(spark, monkeypatch):
    rng = np.random.default_rng(3)
    base = rng.integers(-(2**63), 2**63 - 1, 40)
    fps = [int(b) ^ (sum(1 << int(k) for k in rng.choice(63, d, replace=False))) for b in base for d in (0, 0, 3, 4)]
    nodes = [(k, fp) for k, fp in enumerate(fps)]
    got = nearcopies._near_prints(spark.createDataFrame(nodes, "node long, fp long"), 4).collect()
    root = list(range(len(fps)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for r in got:
        root[max(find(r.a), find(r.b))] = min(find(r.a), find(r.b))
    assert all(find(i) == find(j) for i in range(len(fps)) for j in range(i) if bin((fps[i] ^ fps[j]) & (2**64 - 1)).count("1") <= 4)
    seen, index = [], nearcopies.near_links
    monkeypatch.setattr(nearcopies, "near_links", lambda nodes, radius: seen.append(radius) or index(nodes, radius))
    text = " ".join(f"word{k}" for k in range(300))
    docs = spark.createDataFrame([(1, text), (2, text + " more"), (3, "another text of a few words")], "doc_id long, text string")
    assert [r.doc_id for r in corpus_pipeline.distinct(spark, docs, "").orderBy("doc_id").collect()] == [1, 3] and seen == [4]


def test_what_was_written_on_the_way_is_deleted(spark, tmp_path, monkeypatch):
    docs = spark.createDataFrame([(k, f"one text of {k} and some words more") for k in range(20)], "doc_id long, text string")
    monkeypatch.setattr(common, "shared_dir", lambda spark: str(tmp_path))
    assert corpus_pipeline.distinct(spark, docs, "").count() == 20
    assert [p.name.split("-")[0] for p in (tmp_path / "livejoin").iterdir()] == ["copies"]
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled", None) is None
