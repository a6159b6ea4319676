import random
from itertools import combinations

import numpy as np
import pytest
import xxhash

from livejoin.llm import simhash
from livejoin.llm.common import components


def plain_fingerprint(text, width=4, seed=42):
    words = (text or "").encode().lower().split()
    shingles = [b" ".join(words[k : k + width]) for k in range(max(1, len(words) - width + 1))] if words else []
    hashes = [xxhash.xxh64_intdigest(s, seed) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def groups(ids, links):
    root = {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_family_covers():
    for agree, size in ((4, 3), (5, 3), (4, 4), (2, 2)):
        family = simhash.covering_family(agree, size)
        assert all(any(set(t) <= set(c) for t in family) for c in combinations(range(8), agree))
    assert len(simhash.covering_family(4, 3)) == 20


def test_fingerprint():
    for text in (None, "", "one", "A b C d", "a b c d e f g a b c d", "é É x\ty\nz w " * 50, " x  y "):
        assert simhash.fingerprint((text or "").encode(), 4, 42) == plain_fingerprint(text)


@pytest.mark.parametrize("cell", [4096, 3])
def test_components_equal_all_pairs(spark, cell):
    rng = random.Random(cell)
    centres = [rng.getrandbits(64) for _ in range(12)]
    prints = {rng.getrandbits(64) for _ in range(150)}
    for c in centres:
        at = c
        for _ in range(12):  # chains and clouds
            for b in rng.sample(range(64), rng.randint(1, 5)):
                at ^= 1 << b
            prints.add(at if rng.random() < 0.5 else c ^ (1 << rng.randrange(64)))
    prints = sorted(prints)
    signed = np.array(prints, np.uint64).view(np.int64).tolist()
    df = spark.createDataFrame([(x,) for x in signed], "fp long")
    links = simhash.near_links(df, cell=cell)
    want = groups(signed, [(a, b) for (p, a), (q, b) in combinations(zip(prints, signed), 2) if (p ^ q).bit_count() <= 4])
    got = {r.node: r.root for r in components(links).collect()}
    assert all(got.get(x, x) == want[x] for x in signed)
    assert links.count() < 20 * len(prints)


def test_odd_rows(spark):
    rows = [(5, None), (3, ""), (9, " \n"), (7, "Some words that are here, and here"), (None, "some words that are here, and here"), (7, "Some words that are here, and here"), (1, "x " * 50_000)]
    docs = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, fp int")
    got = sorted((str(r.id), r.component) for r in simhash.near_duplicates(docs).collect())
    assert got == sorted([("5", 3), ("3", 3), ("9", 3), ("7", 7), ("None", 7), ("7", 7), ("1", 1)])
    assert simhash.near_duplicates(docs.where("false")).count() == 0
