import hashlib
import random

import numpy as np
import pytest

from livejoin.llm import suffix


def brute(rows, length=50):
    texts = [(2**63 - 1 if i is None else i, (t or "").encode()) for i, t in rows]
    first = {}
    for i, t in texts:
        for p in range(len(t) - length + 1):
            w = t[p : p + length]
            first[w] = min(first.get(w, i), i)
    out = []
    for i, t in texts:
        gone = np.zeros(len(t) + 1, bool)
        for p in range(len(t) - length + 1):
            if first[t[p : p + length]] < i:
                gone[p : p + length] = True
        spans = int((gone[1:] & ~gone[:-1]).sum() + gone[0]) if len(t) else 0
        kept = bytes(b for b, g in zip(t, gone) if not g)
        out.append((None if i == 2**63 - 1 else i, len(t), int(gone[: len(t)].sum()), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def run(spark, rows, **options):
    from pyspark.sql import functions as F

    docs = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, block string").repartition(3)
    found = suffix.remove_repeats(docs, **options)
    gone = F.aggregate("spans", F.lit(0).cast("long"), lambda s, x: s + x["end"] - x["start"])
    got = found.select("id", "n_bytes", gone, F.size("spans"), F.sha2("kept", 256)).collect()
    return sorted((tuple(x) for x in got), key=str)


@pytest.mark.parametrize(("seed", "hot"), [(1, 4096), (2, 2)])
def test_equals_brute_force(spark, seed, hot):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abé ") for _ in range(rng.randint(1, 6)))
    passages = [" ".join(word() for _ in range(rng.randint(8, 60))) for _ in range(6)]
    rows = [(None, passages[0] * 2), (500, None), (501, ""), (502, passages[1]), (502, passages[1] + passages[2]), (503, "ab" * 300), (504, "x" + "ab" * 200), (505, "q" * 49), (506, "q" * 50), (507, "q" * 51)]
    for k in range(120):
        parts = [" ".join(word() for _ in range(rng.randint(0, 40))) for _ in range(3)]
        for p in rng.sample(passages, rng.randint(0, 3)):
            i, j = sorted(rng.sample(range(len(p) + 1), 2)) if rng.random() < 0.6 else (0, len(p))
            parts.insert(rng.randrange(len(parts) + 1), p[i:j])
        rows.append((rng.randrange(400) if k % 10 else 7, "".join(parts)))
    rows += [(600 + k, rows[20][1]) for k in range(20)]
    assert run(spark, rows, hot=hot, bucket_bytes=20_000) == brute(rows)


def test_empty(spark):
    assert suffix.remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_intervals():
    assert sorted(suffix.interval_tree(np.array([3, 5, 5, 2, 0, 4]), 2)) == [(2, 0, 4), (3, 0, 3), (4, 5, 6), (5, 1, 3)]
