"""Near copies by SimHash and by the exact Jaccard similarity of their word shingles.

SimHashes within a few bits are found by the index of `simhash` and then compared exactly. Most texts of similarity 0.8 lie about ten bits apart, out of that index's reach, so lists of shingles give the pairs it can't:

1. Shingles are put in one global order, rare ones first. The counts behind the order are kept in a table of fixed size (slots of hashes); any order gives the same pairs, a good one gives short lists.
2. Two sets of similarity s or more share one of the first n - ceil(s * n) + 1 shingles of each, so only those are indexed. Pairs that meet in a list are passed over if their sizes, the places of the shingle or their 64-bit SimHashes (of the sets; more than `radius` bits apart) rule the similarity out.
3. What is left is compared exactly. The first round takes the pairs from the SimHash index and compares each entry with the nearest and the first of its list and those in the list's middle, and joins what is alike; the second takes all pairs that are still in different components, so a large group of copies isn't compared with itself.

Equal sets are one node. Lists above `cell` entries are cut into cells, as in `simhash`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.llm.common import components, discard, written
from livejoin.llm.simhash import near_links

SLOT_BITS, CHUNKS = 20, 256
#: Odd constants that weigh the words of a shingle, and those of the final mix.
WEIGHTS = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3], np.uint64)
MIX = (np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53))
STEP = 1 << 14
#: Entries of a list that all others are compared with at first.
HUBS = 3
#: Texts whose sets a task holds at once.
SLICE = 128
EPS = 1e-9


def shingle_set(text: bytes | None, width: int, seed: int) -> np.ndarray:
    """Sorted hashes of the distinct word shingles; a text of fewer than `width` words is one shingle."""
    words = (text or b"").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    hashed = xxhash.xxh64_intdigest
    each = np.fromiter((hashed(w, seed) for w in words), np.uint64, len(words))
    width = min(width, len(words))
    count = len(words) - width + 1
    out = np.zeros(count, np.uint64)
    for k in range(width):
        out += each[k : k + count] * WEIGHTS[k]
    for factor in MIX:
        out ^= out >> np.uint64(33)
        out *= factor
    return np.unique(out ^ (out >> np.uint64(33)))


def set_fingerprint(hashes: np.ndarray) -> int:
    """SimHash of a set: signed, each shingle counts once."""
    ones = np.zeros(64, np.int64)
    for k in range(0, len(hashes), STEP):
        ones += np.unpackbits(hashes[k : k + STEP].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(hashes), bitorder="little").tobytes(), "little", signed=True)


def set_key(hashes: np.ndarray) -> int:
    return int(np.uint64(xxhash.xxh64_intdigest(hashes.tobytes())).astype(np.int64))


def prefix_size(n: int, similarity: float) -> int:
    return n - int(np.ceil(similarity * n - EPS)) + 1 if n else 0


def _ranks(texts: DataFrame, width: int, seed: int) -> np.ndarray:
    """A rank for each slot of hashes, from the number of sets with a shingle in it: steps of a quarter of a doubling."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << SLOT_BITS, np.int64)
        for batch in batches:
            for x in batch.column(0):
                np.add.at(total, (shingle_set(x.as_py(), width, seed) >> np.uint64(64 - SLOT_BITS)).astype(np.int64), 1)
        yield pa.RecordBatch.from_arrays([pa.array(range(CHUNKS), pa.int32()), pa.array([x.tobytes() for x in total.reshape(CHUNKS, -1)], pa.binary())], names=["chunk", "data"])

    def add(group: pa.Table) -> pa.Table:
        total = sum(np.frombuffer(x.as_py(), np.int64) for x in group.column("data"))
        rank = np.round(4 * np.log2(np.maximum(total, 1))).astype(np.uint8)
        return pa.table({"chunk": group.column("chunk")[:1], "data": pa.array([rank.tobytes()], pa.binary())})

    ranks = np.zeros((CHUNKS, (1 << SLOT_BITS) // CHUNKS), np.uint8)
    for row in texts.select("text").mapInArrow(count, "chunk int, data binary").groupBy("chunk").applyInArrow(add, "chunk int, data binary").collect():
        ranks[row.chunk] = np.frombuffer(row.data, np.uint8)
    return ranks.reshape(-1)


def _indexed(texts: DataFrame, ranks: np.ndarray, width: int, seed: int, similarity: float) -> DataFrame:
    """(id, row, node, n, fp, prefix) for each row."""
    kind = texts.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, SLICE):
                part = batch.slice(start, SLICE)
                node, size, fp, prefix = [], [], [], []
                for x in part.column(2):
                    hashes = shingle_set(x.as_py(), width, seed)
                    node.append(set_key(hashes))
                    size.append(len(hashes))
                    fp.append(set_fingerprint(hashes))
                    order = np.argsort(ranks[(hashes >> np.uint64(64 - SLOT_BITS)).astype(np.int64)], kind="stable")
                    prefix.append(hashes[order[: prefix_size(len(hashes), similarity)]].view(np.int64))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(node, pa.int64()), pa.array(size, pa.int32()), pa.array(fp, pa.int64()), pa.array(prefix, pa.list_(pa.int64()))], names=["id", "row", "node", "n", "fp", "prefix"])

    return texts.select("id", "row", "text").mapInArrow(run, f"id {kind}, row long, node long, n int, fp long, prefix array<long>")


def hubs(fps: np.ndarray, ends: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs of each entry with the HUBS entries of its list whose SimHashes lie nearest to the list's middle (its majority, bit by bit). Copies of a text lie around it, farther from each other than from it, so they meet in what is in the middle."""
    for start, end in zip(np.append(0, ends[:-1]).tolist(), ends.tolist(), strict=True):
        if end - start <= 3:
            continue
        part = fps[start:end]
        bits = np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1)
        middle = np.packbits(2 * bits.sum(axis=0, dtype=np.int64) > len(part)).view(part.dtype)
        order = np.argsort(np.bitwise_count((part ^ middle).view(np.uint64)), kind="stable")
        for h in order[:HUBS]:
            others = np.delete(np.arange(start, end), h)
            yield np.full(len(others), start + h), others


def met(lists: np.ndarray, fps: np.ndarray, sizes: np.ndarray, at: np.ndarray, apart: np.ndarray | None, similarity: float, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs of entries of one list that may be alike. lists: rows of equal values are neighbours. apart: entries of equal value need no look; without it only the nearest and the first before each entry are given, and its list's hubs."""
    total = len(fps)
    ends = np.append(np.flatnonzero(np.any(lists[1:] != lists[:-1], axis=1)) + 1, total)
    end = np.repeat(ends, np.diff(np.append(0, ends)))
    least = np.full(total, 65, np.int64)
    nearest, first = np.full(total, -1), np.full(total, -1)
    left, right = [], []
    i, d = np.arange(total), 1
    share = similarity / (1 + similarity)

    def fits(i: np.ndarray, j: np.ndarray, far: np.ndarray) -> np.ndarray:
        ok = (far <= radius) & (np.minimum(sizes[i] - at[i], sizes[j] - at[j]) >= share * (sizes[i] + sizes[j]) - EPS)
        return ok & (np.minimum(sizes[i], sizes[j]) >= similarity * np.maximum(sizes[i], sizes[j]) - EPS)

    while len(i := i[i + d < end[i]]):
        j = i + d
        far = np.bitwise_count((fps[i] ^ fps[j]).view(np.uint64))
        ok = fits(i, j, far)
        if apart is not None:
            ok &= apart[i] != apart[j]
        a, b, far = i[ok], j[ok], far[ok]
        if apart is None:
            first[b] = a
            near = far < least[b]
            least[b[near]], nearest[b[near]] = far[near], a[near]
        else:
            left.append(a)
            right.append(b)
        d += 1
    if apart is None:
        have = np.flatnonzero(first >= 0)
        left, right = [first[have], nearest[have]], [have, have]
        for a, b in hubs(fps, ends):
            ok = fits(a, b, np.bitwise_count((fps[a] ^ fps[b]).view(np.uint64)))
            left.append(a[ok])
            right.append(b[ok])
    none = [np.zeros(0, np.int64)]
    return np.concatenate(left or none), np.concatenate(right or none)


def _candidates(cells: DataFrame, similarity: float, radius: int) -> DataFrame:
    """Pairs (a, b) of nodes from cells (shingle, cell, node, n, fp, at[, root])."""
    names = [c for c in ("shingle", "cell", "node", "n", "fp", "at", "root") if c in cells.columns]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def pairs(x: list[np.ndarray]) -> pa.RecordBatch:
            a, b = met(np.stack(x[:2], axis=1), x[4], x[3], x[5], x[6] if len(x) > 6 else None, similarity, radius)
            a, b = x[2][a], x[2][b]
            both = np.stack([np.minimum(a, b), np.maximum(a, b)], axis=1)
            both = np.unique(both[both[:, 0] != both[:, 1]], axis=0)
            return pa.RecordBatch.from_arrays([pa.array(both[:, k].copy()) for k in (0, 1)], names=["a", "b"])

        held = None
        for batch in batches:
            if not batch.num_rows:
                continue
            now = [c.to_numpy() for c in batch.columns]
            held = now if held is None else [np.concatenate(x) for x in zip(held, now, strict=True)]
            new = np.flatnonzero((held[0] != held[0][-1]) | (held[1] != held[1][-1]))
            if len(new):
                yield pairs([x[: new[-1] + 1] for x in held])
                held = [x[new[-1] + 1 :] for x in held]
        if held is not None:
            yield pairs(held)

    return cells.select(*names).repartition("shingle", "cell").sortWithinPartitions("shingle", "cell", "node").mapInArrow(run, "a long, b long").distinct()


def _near_prints(nodes: DataFrame, radius: int) -> DataFrame:
    """Pairs (a, b) of nodes(node, fp) from the index of SimHashes: links that connect what fingerprints within the radius connect, and of equal fingerprints each node with the least."""
    prints = nodes.groupBy("fp").agg(F.min("node").alias("least"))
    same = nodes.join(prints, "fp").where("node <> least").select(F.col("least").alias("a"), F.col("node").alias("b"))
    ends = [prints.select(F.col("fp").alias(c), F.col("least").alias(f"{c}_node")) for c in ("a", "b")]
    linked = near_links(prints.select("fp"), radius).join(ends[0], "a").join(ends[1], "b").select(F.col("a_node").alias("a"), F.col("b_node").alias("b"))
    return same.union(linked).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))


def _same_row(left: DataFrame, right: DataFrame):
    """Rows are known by id and hash of the text; a null id is one like any other."""
    return left["id"].eqNullSafe(right["id"]) & (left["row"] == right["row"])


def _alike(pairs: DataFrame, nodes: DataFrame, texts: DataFrame, width: int, seed: int, similarity: float) -> DataFrame:
    """Those of the pairs (a, b) whose sets have the similarity; sets are made anew from the text of one row each."""
    pairs = written(pairs, "pairs")
    wanted = pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct()
    rows = nodes.join(wanted, "node", "left_semi").select("first.id", "first.row")

    def make(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, SLICE):
                sets = [shingle_set(x.as_py(), width, seed) for x in batch.column(0).slice(start, SLICE)]
                yield pa.RecordBatch.from_arrays([pa.array([set_key(x) for x in sets], pa.int64()), pa.array([x.tobytes() for x in sets], pa.binary())], names=["node", "data"])

    sets = written(texts.join(rows, _same_row(texts, rows), "left_semi").select("text").mapInArrow(make, "node long, data binary").dropDuplicates(["node"]), "sets")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                x, y = (np.frombuffer(v.as_buffer(), np.uint64) for v in (x, y))
                common = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(common >= similarity * (len(x) + len(y) - common) - EPS)
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    both = pairs.join(sets.select(F.col("node").alias("a"), F.col("data").alias("x")), "a").join(sets.select(F.col("node").alias("b"), F.col("data").alias("y")), "b")
    alike = written(both.select("a", "b", "x", "y").mapInArrow(compare, "a long, b long"), "alike")
    discard(pairs, sets)
    return alike


def near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, similarity: float = 0.8, radius: int = 24, seed: int = 42, cell: int = 4096, index_radius: int = 4) -> DataFrame:
    """One row per row of docs: (id, row, component, first): component is the smallest id among the rows reachable over pairs whose sets of word shingles have a Jaccard similarity of at least `similarity`; row is a hash of the text; first tells whether this is the row of least id (of those the one of least hash) of its component, equal rows alike.

    Letters of ASCII are folded, words part at white space. Texts without words are alike. A null id counts as larger than all others; component is null if all ids are. Repeated rows are repeated, an empty table gives an empty result, other columns are not read. radius: pairs whose SimHashes differ in more bits are passed over; at similarity 0.8 about ten bits differ, with a spread of three. index_radius: that of the SimHash links.
    """
    texts = docs.select(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("row"), F.col(text_col).cast("binary").alias("text"))
    rows = written(_indexed(texts, _ranks(texts, width, seed), width, seed, similarity), "sets")
    least = F.min(F.struct(F.col("id").isNull().alias("none"), "id", "row")).alias("first")
    nodes = written(rows.groupBy("node").agg(least, F.min("n").alias("n"), F.min("fp").alias("fp"), F.first("prefix").alias("prefix")), "nodes")
    entries = nodes.select("node", "n", "fp", F.posexplode("prefix").alias("at", "shingle"))
    sizes = entries.groupBy("shingle").agg(F.count("*").alias("m")).where("m > 1").select("shingle", F.ceil(F.col("m") / cell).cast("int").alias("slices"))
    cells = (
        entries.join(sizes, "shingle")
        .withColumn("own", F.expr("cast(pmod(xxhash64(node), slices) as int)"))
        .withColumn("other", F.explode(F.sequence(F.lit(0), F.col("slices") - 1)))
        .select("shingle", (F.least("own", "other") * F.col("slices") + F.greatest("own", "other")).cast("long").alias("cell"), "node", "n", "fp", "at")
    )
    cells = written(cells, "cells")
    wide = rows, nodes
    rows, nodes = written(rows.select("id", "row", "node"), "rows"), written(nodes.select("node", "fp", "first"), "nodes")
    discard(*wide)
    near = _alike(_candidates(cells, similarity, radius).union(_near_prints(nodes, index_radius)).distinct(), nodes, texts, width, seed, similarity)
    found = components(near)
    parted = cells.join(found.select("node", "root"), "node", "left").withColumn("root", F.coalesce("root", "node"))
    rest = _alike(_candidates(parted, similarity, radius), nodes, texts, width, seed, similarity)
    discard(cells, found)
    found = components(near.union(rest))
    rooted = written(nodes.select("node", "first").join(found, "node", "left").select("node", "first", F.coalesce("root", "node").alias("root")), "rooted")
    smallest = rooted.groupBy("root").agg(F.min("first").alias("least"))
    out = rows.join(rooted.join(smallest, "root").select("node", "least"), "node")
    copies = written(out.select("id", "row", F.col("least.id").alias("component"), (F.col("id").eqNullSafe(F.col("least.id")) & (F.col("row") == F.col("least.row"))).alias("first")), "copies")
    discard(near, rest, found, rooted, rows, nodes)
    return copies


def without_near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **settings) -> DataFrame:
    """The rows of docs without near copies: of each component of near_copies one row stays, that of least id. Rows with equal ids and different texts are different rows; of rows with equal id and text one stays, whatever their other columns.

    What goes is decided on narrow rows; the texts are met once with the rows that go, which Spark broadcasts while they are small.
    """
    found = near_copies(docs, id_col, text_col, **settings)
    gone = found.where("NOT first").select("id", "row").distinct()
    again = found.where("first").groupBy("id", "row").agg(F.count("*").alias("n")).where("n > 1").select("id", "row")
    row = "__row_of_near_copies"
    keyed = docs.withColumn(row, F.xxhash64(text_col))

    def meet(left: DataFrame, right: DataFrame, how: str) -> DataFrame:
        return left.join(right, left[id_col].eqNullSafe(right["id"]) & (left[row] == right["row"]), how)

    kept = meet(keyed, gone, "left_anti")
    if not again.isEmpty():
        again = written(again, "again")
        kept = meet(kept, again, "left_anti").unionByName(meet(kept, again, "left_semi").dropDuplicates([id_col, row]))
    return kept.select(*docs.columns)
