import random

import pytest
from pyspark.sql import functions as F

from livejoin.llm import sharding


def brute_capacity(sizes, shards):
    def fits(c):
        if max(sizes) > c:
            return False
        n, used = 1, 0
        for s in sizes:
            if used + s > c:
                n, used = n + 1, 0
            used += s
        return n <= shards

    low, high = 0, sum(sizes)
    while low < high:
        m = (low + high) // 2
        low, high = (low, m) if fits(m) else (m + 1, high)
    return low


@pytest.mark.parametrize("seed", range(6))
def test_capacity_is_least(spark, seed):
    rng = random.Random(seed)
    keys = sorted(rng.sample(range(-500, 10**rng.randint(4, 9)), 700))
    sizes = [rng.choice([1, 5, rng.randint(1, 300), 20_000 if seed == 3 and k == 350 else 7]) for k in range(700)]
    shards = rng.choice([2, 5, 24])
    df = spark.createDataFrame(list(zip(keys, sizes)), "key long, size long")
    cuts, capacity = sharding.cut_keys(df, shards, fan=40)
    assert capacity == brute_capacity(sizes, shards)
    loads = [0] * (len(cuts) + 1)
    for k, s in zip(keys, sizes):
        loads[sum(k >= c for c in cuts)] += s
    assert len(loads) <= shards and max(loads) <= capacity
    if seed != 3:
        assert len(loads) == shards and min(loads) >= sum(sizes) / shards - max(sizes)


def test_a_giant_group_leaves_the_rest_even(spark):
    sizes = [10] * 100 + [4000] + [10] * 200
    df = spark.createDataFrame(list(enumerate(sizes)), "key long, size long")
    cuts, capacity = sharding.cut_keys(df, 5, fan=16)
    loads = [0] * 5
    for k, s in enumerate(sizes):
        loads[sum(k >= c for c in cuts)] += s
    assert capacity == 4000 and sorted(loads)[-1] == 4000 and min(loads) >= 600


@pytest.mark.parametrize("seed", range(4))
def test_even_cuts_over_single_groups(seed):
    """With all groups known singly no shard exceeds the least capacity."""
    rng = random.Random(seed)
    sizes = [rng.choice([1, 3, rng.randint(1, 90)]) for _ in range(rng.randint(3, 200))]
    shards = rng.randint(2, 12)
    capacity = brute_capacity(sizes, shards)
    cuts, hidden = sharding.even_cuts([sharding.Range(k, k, 1, s, s, s) for k, s in enumerate(sizes)], shards, capacity, sum(sizes))
    bounds = [0, *cuts, len(sizes)]
    assert not hidden and bounds == sorted(bounds) and all(sum(sizes[a:b]) <= capacity for a, b in zip(bounds, bounds[1:]))


def test_long_text(spark):
    docs = spark.createDataFrame([(k, "x" * 3_000_000 if k == 4 else "y" * k) for k in range(9)], "doc_id long, text string")
    got = {r.id: r for r in sharding.contiguous_shards(docs, shards=3).collect()}
    assert got[4].size == 3_000_008 and sum(r.shard == got[4].shard for r in got.values()) == 1


def test_rows(spark):
    rng = random.Random(9)
    texts = [None, "", "same", "é" * 40] + ["t%d" % k * rng.randint(1, 30) for k in range(60)]
    rows = [(None if k == 3 else k, rng.choice(texts), "x") for k in range(300)] + [(5, "same", "x"), (5, "other", "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, shard string")
    got = sharding.contiguous_shards(docs, shards=7).collect()
    assert len(got) == len(rows)
    per = {}
    for r in got:
        per.setdefault(r.shard, []).append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in per.values())
    joined = docs.withColumn("c", F.coalesce(F.crc32("text"), F.lit(0))).collect()
    where = {}
    for r in got:
        where.setdefault(r.text_crc32, set()).add(r.shard)
    assert all(len(v) == 1 for c, v in where.items() if c and c in {x.c for x in joined})
    assert sharding.contiguous_shards(docs.where("false")).count() == 0
