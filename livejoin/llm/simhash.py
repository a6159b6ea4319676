"""SimHash near-duplicates through a byte-position inverted index with count filtering.

Two 64-bit fingerprints that differ in at most `radius` bits agree in at least 8 - radius of their 8 bytes, position by position. That is the guaranteed count. A posting list for one positional byte holds 1/256 of all fingerprints, so tallying single bytes touches the square of the corpus. The index therefore holds conjunctions of positional bytes: a covering family of position sets, such that any 8 - radius agreeing positions contain one set of the family. All pairs that can reach the count meet in at least one posting list, where the tally of shared positional bytes is taken and pairs below the count are passed over; the rest are verified bit by bit.

Only links that join two parts of a posting list are kept (a spanning forest), never all pairs. Equal fingerprints are one node. Posting lists above `cell` entries are cut into cells (each pair of slices meets in one cell), so no task holds more than two slices.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from livejoin.llm.common import components, written

BYTES = 8
#: Shingles hashed at once, so that a very long text needs little memory.
STEP = 1 << 16


def fingerprint(text: bytes | None, width: int, seed: int) -> int:
    """Unsigned 64-bit SimHash of the word shingles of a text; 0 for a text without words."""
    words = (text or b"").lower().split()
    if not words:
        return 0
    joined, hashed = b" ".join(words), xxhash.xxh64_intdigest
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    count = max(1, len(words) - width + 1)
    first, last = starts[:count], ends[min(width, len(words)) - 1 :]
    ones = np.zeros(64, np.int64)
    for k in range(0, count, STEP):
        hashes = np.array([hashed(joined[i:j], seed) for i, j in zip(first[k : k + STEP].tolist(), last[k : k + STEP].tolist(), strict=True)], np.uint64)
        ones += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > count, bitorder="little").tobytes(), "little")


def with_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 4, seed: int = 42) -> DataFrame:
    """(id, fp): fp is the fingerprint as a signed long. A null text has no words."""
    kind = docs.schema[id_col].dataType

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.array([fingerprint(x.as_py(), width, seed) for x in batch.column(1)], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found.view(np.int64))], names=["id", "fp"])

    return docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("text")).mapInArrow(run, f"id {kind.simpleString()}, fp long")


def covering_family(agree: int, size: int) -> list[tuple[int, ...]]:
    """Position sets of the given size such that every set of `agree` of the 8 positions contains one. For size 3 of 4: three parts in a ring, triples inside a part or with two members in a part and one in the next."""
    if size == 3 and agree == 4:
        part = lambda p: p % 3
        return [t for t in combinations(range(BYTES), 3) if len({part(p) for p in t}) == 1 or any(sorted(part(p) for p in t) == sorted((c, c, (c + 1) % 3)) for c in range(3))]
    return list(combinations(range(BYTES), min(size, agree)))


def _key(fp: Column, which: int, positions: tuple[int, ...]) -> Column:
    key = F.lit(which).cast("long")
    for p in positions:
        key = F.shiftleft(key, 8).bitwiseOR(F.shiftrightunsigned(fp, 8 * p).bitwiseAND(F.lit(255)))
    return key


def spanning_links(fps: np.ndarray, radius: int, agree: int) -> tuple[np.ndarray, np.ndarray]:
    """Links that connect whatever pairs within radius connect: breadth-first, each node is compared once with those not yet reached."""
    left, rest = [], np.unique(fps)
    right: list[int] = []
    while len(rest):
        front, rest = [rest[0]], rest[1:]
        while front and len(rest):
            at = front.pop()
            differ = rest ^ at
            may = np.flatnonzero((differ.view(np.uint8).reshape(-1, BYTES) == 0).sum(axis=1) >= agree)
            near = np.zeros(len(rest), bool)
            near[may] = np.bitwise_count(differ[may]) <= radius
            if near.any():
                found = rest[near]
                rest = rest[~near]
                left += [int(at)] * len(found)
                right += found.tolist()
                front += list(found)
    return np.array(left, np.uint64), np.array(right, np.uint64)


def near_links(nodes: DataFrame, radius: int = 4, size: int = 3, cell: int = 4096) -> DataFrame:
    """Links (a, b) between distinct fingerprints of nodes(fp); their components are those of all pairs within the radius."""
    agree = BYTES - radius
    if agree < 1:
        raise ValueError("the byte index needs a radius of 7 or less")
    family = covering_family(agree, size)
    postings = nodes.select("fp", F.explode(F.array(*[_key(F.col("fp"), k, p) for k, p in enumerate(family)])).alias("key"))
    sizes = postings.groupBy("key").agg(F.count("*").alias("n")).where("n > 1").select("key", F.ceil(F.col("n") / cell).cast("int").alias("slices"))
    slice_of = F.expr("cast(pmod(xxhash64(fp), slices) as int)")
    cells = (
        postings.join(sizes, "key")
        .withColumn("own", slice_of)
        .withColumn("other", F.explode(F.sequence(F.lit(0), F.col("slices") - 1)))
        .select("key", (F.least("own", "other") * F.col("slices") + F.greatest("own", "other")).alias("cell"), "fp")
    )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def links(keys: np.ndarray, fps: np.ndarray) -> pa.RecordBatch:
            cuts = np.flatnonzero(np.any(keys[1:] != keys[:-1], axis=1)) + 1
            bounds = np.concatenate(([0], cuts, [len(keys)]))
            both = [spanning_links(fps[i:j], radius, agree) for i, j in zip(bounds[:-1], bounds[1:], strict=True) if j - i > 1]
            a, b = (np.concatenate([x[k] for x in both] or [np.array([], np.uint64)]) for k in (0, 1))
            once = np.unique(np.stack([a, b], axis=1), axis=0) if len(a) else np.zeros((0, 2), np.uint64)
            return pa.RecordBatch.from_arrays([pa.array(once[:, k].copy().view(np.int64)) for k in (0, 1)], names=["a", "b"])

        held_keys, held = np.zeros((0, 2), np.int64), np.zeros(0, np.uint64)
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = np.stack([batch.column(k).to_numpy() for k in (0, 1)], axis=1)
            keys, fps = np.concatenate([held_keys, keys]), np.concatenate([held, batch.column(2).to_numpy().view(np.uint64)])
            open_from = int(np.flatnonzero(np.any(keys != keys[-1], axis=1))[-1] + 1) if np.any(keys != keys[-1]) else 0
            if open_from:
                yield links(keys[:open_from], fps[:open_from])
            held_keys, held = keys[open_from:], fps[open_from:]
        if len(held):
            yield links(held_keys, held)

    dealt = cells.select("key", F.col("cell").cast("long").alias("cell"), "fp").repartition("key", "cell").sortWithinPartitions("key", "cell")
    return dealt.mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 4, radius: int = 4, seed: int = 42, size: int = 3) -> DataFrame:
    """One row per row of docs: (id, fp, component): component is the smallest id among the rows reachable over links of at most `radius` differing bits.

    Null or wordless texts have fingerprint 0 and are linked like any other. A null id is kept and takes no part in the minimum. Repeated rows are repeated. An empty table gives an empty result. Columns other than the two named are not read.
    """
    prints = written(with_fingerprints(docs, id_col, text_col, width, seed), "fingerprints")
    nodes = prints.groupBy("fp").agg(F.min("id").alias("first_id"))
    found = components(near_links(nodes.select("fp"), radius, size))
    rooted = nodes.join(found, nodes.fp == found.node, "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root"))
    rooted = written(rooted, "rooted")
    smallest = rooted.groupBy("root").agg(F.min("first_id").alias("component"))
    return prints.join(rooted.join(smallest, "root").select("fp", "component"), "fp").select("id", "fp", "component")


def op5_simhash_dedup(spark, sf_dir: str) -> DataFrame:
    from livejoin.llm.common import table

    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select(F.col("id").alias("doc_id"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("component").alias("component_id"))
