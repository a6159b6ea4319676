import math
import random

import pytest
from pyspark.sql import functions as F

from livejoin.llm import topk


def brute(rows, k, scale=64.0):
    sound = [(i, [math.floor(scale * float(x)) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    out = []
    for i, v in sound:
        if i % 3 == 0:
            scores = sorted((-sum(a * b for a, b in zip(v, w)), j) for j, w in sound if j != i)[:k]
            out += [(i, r + 1, j, -s) for r, (s, j) in enumerate(scores)]
    return sorted(out)


@pytest.mark.parametrize("case", ["plain", "ties", "few", "large"])
def test_equals_brute_force(spark, case):
    rng = random.Random(case)
    if case == "ties":
        rows = [(k * 7 - 300, rng.choice([[1.0, 0.5], [0.5, 1.0]])) for k in range(400)]
    elif case == "few":
        rows = [(k, [rng.random(), 1.0]) for k in range(5)]
    elif case == "large":
        rows = [(k, [rng.uniform(-1, 1) * 1e7 for _ in range(3)]) for k in range(60)]
    else:
        rows = [(k, [rng.gauss(0, 1) for _ in range(8)]) for k in range(150)]
    rows += [(1000, None), (1001, [None, 1.0]), (1002, [float("nan"), 1.0]), (1003, [float("inf"), 1.0]), (None, [1.0, 1.0])]
    if case != "large":
        rows += [rows[1], rows[3]] if rows[1][0] % 3 and rows[3][0] % 3 else []
    df = spark.createDataFrame([(i, v, 1) for i, v in rows], "vec_id long, embedding array<double>, score int").repartition(3)
    got = topk.top_k(df, F.col("vec_id") % 3 == 0, k=6, query_rows=16, candidate_rows=50).collect()
    assert sorted(tuple(r) for r in got) == brute(rows, 6)


def test_empty(spark):
    df = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert topk.top_k(df, F.lit(True)).count() == 0
