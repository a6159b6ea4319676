"""Exact top-k search by distributed selection over histograms.

Groups of query blocks meet groups of candidate blocks in tiles; in a tile the queries are held and the candidate blocks come one by one, each pair of blocks scoring all its pairs with one matrix product. So a candidate is sent once for each few thousand queries, a query once for each few ten thousand candidates, and there are as many tiles as the two numbers multiplied. First only counts leave a task: a histogram of 256 bins for each query, over the range in which its k-th best score must lie. The summed histograms show in which bin that is, the bin becomes the next range, and so on until it is one score. Where more candidates tie there than are wanted, the same is done over their ids. The last round then emits what reaches the threshold, about k rows a query, and those are ranked. Scores are computed again in each round rather than kept.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from livejoin.llm.common import blocks, squeeze, table, unsqueeze, written

BINS = 256
SCORE, TIE, DONE = 0, 1, 2
STATE = np.dtype([("low", "i8"), ("high", "i8"), ("width", "i8"), ("need", "i8"), ("phase", "i8"), ("score", "i8"), ("last", "i8")])
LEAST, MOST = np.iinfo(np.int64).min, np.iinfo(np.int64).max
EXACT = 2.0**53
#: Blocks of queries and of candidates in a tile; bytes of counts that a task holds before it sends them.
QUERY_BLOCKS, CANDIDATE_BLOCKS, HELD = 16, 4, 64 << 20


def _matrix(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    rows = unsqueeze(data)
    values = rows.column("values").combine_chunks()
    sizes = values.value_lengths().to_numpy(zero_copy_only=False)
    flat = values.flatten().to_numpy(zero_copy_only=False)
    if len(sizes) and (sizes == sizes[0]).all():
        return rows.column("id").to_numpy(), flat.reshape(len(sizes), -1)
    out = np.zeros((len(sizes), sizes.max() if len(sizes) else 0))  # shorter vectors count as padded with zeros
    at = 0
    for k, n in enumerate(sizes):
        out[k, :n] = flat[at : at + n]
        at += n
    return rows.column("id").to_numpy(), out


def inner_products(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Exact products of whole numbers: in doubles while no sum can leave their exact range, else in Python's integers, cut to 64 bits."""
    n = min(a.shape[1], b.shape[1])
    a, b = a[:, :n], b[:, :n]
    if not n or not len(a) or not len(b):
        return np.zeros((len(a), len(b)), np.int64)
    if np.abs(a).max() * np.abs(b).max() * n < EXACT:
        return (a @ b.T).astype(np.int64)
    whole = np.array([[int(x) for x in r] for r in a], object) @ np.array([[int(x) for x in r] for r in b], object).T
    return np.clip(whole, -(2**62), 2**62).astype(np.int64)


def _tally(scores: np.ndarray, query_ids: np.ndarray, ids: np.ndarray, state: np.ndarray) -> np.ndarray:
    """Counts in each query's bins."""
    out = np.zeros((len(state), BINS), np.int64)
    other = query_ids[:, None] != ids[None, :]
    for phase, value in ((SCORE, scores), (TIE, np.broadcast_to(ids, scores.shape))):
        rows = np.flatnonzero(state["phase"] == phase)
        if not len(rows):
            continue
        s, v = state[rows], value[rows]
        inside = other[rows] & (v >= s["low"][:, None]) & (v < s["high"][:, None])
        if phase == TIE:
            inside &= scores[rows] == s["score"][:, None]
        which, _ = np.nonzero(inside)
        bins = (v[inside] - s["low"][which]) // s["width"][which]
        out[rows] += np.bincount(which * BINS + bins, minlength=len(rows) * BINS).reshape(len(rows), BINS)
    return out


def _narrow(state: np.ndarray, counts: np.ndarray, first_id: int, last_id: int) -> np.ndarray:
    """The next range of each query."""
    state = state.copy()
    for s, h in zip(state, counts, strict=True):
        if s["phase"] == DONE:
            continue
        order = h[::-1] if s["phase"] == SCORE else h
        sums = np.cumsum(order)
        if sums[-1] < s["need"]:  # fewer candidates than wanted: all
            s["phase"], s["score"], s["last"] = DONE, LEAST, MOST
            continue
        at = int(np.searchsorted(sums, s["need"]))
        here = int(order[at])
        s["need"] -= int(sums[at]) - here
        one = s["width"] == 1
        s["low"] += (BINS - 1 - at if s["phase"] == SCORE else at) * s["width"]
        s["high"] = min(s["low"] + s["width"], s["high"])
        s["width"] = -(-int(s["width"]) // BINS)
        if one and s["phase"] == TIE:
            s["phase"], s["last"] = DONE, s["low"]
        elif one:
            s["score"] = s["low"]
            if here == s["need"]:
                s["phase"], s["last"] = DONE, MOST
            else:
                s["phase"], s["low"], s["high"] = TIE, first_id, last_id + 1
                s["width"] = max(1, -(-(last_id + 1 - first_id) // BINS))
    return state


def _packed(sums: dict[int, np.ndarray]) -> pa.RecordBatch:
    squeeze_ = zstandard.ZstdCompressor(level=1).compress
    return pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int64()), pa.array([squeeze_(x.tobytes()) for x in sums.values()], pa.binary())], names=["q", "counts"])


def _summed(column: pa.ChunkedArray) -> np.ndarray:
    total = None
    for x in column:
        counts = np.frombuffer(zstandard.ZstdDecompressor().decompress(x.as_py()), np.int64)
        total = counts.copy() if total is None else total + counts
    return total


def top_k(vectors: DataFrame, is_query: Column, k: int = 20, scale: float = 64.0, id_col: str = "vec_id", vector_col: str = "embedding", query_rows: int = 512, candidate_rows: int = 4096) -> DataFrame:
    """(query_id, rank, id, score): for each query row the k candidates of highest inner product of floor(scale * x), ties to the smaller id; all if fewer.

    Rows with a null id or vector, or a vector with null or non-finite components, take no part; shorter vectors count as padded with zeros. Scores beyond 2^62 in absolute value count as that. A query's own id is no candidate. Repeated rows are candidates, and queries, each for itself. An empty table gives an empty result; other columns are not read.
    """
    x = F.col(vector_col)
    odd = lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf"))
    sound = vectors.where(F.col(id_col).isNotNull() & x.isNotNull()).where(~F.exists(x, odd))
    rows = sound.select(F.col(id_col).cast("long").alias("id"), F.transform(x, lambda c: F.floor(c.cast("double") * scale).cast("double")).alias("values"), is_query.alias("query"))
    norm = F.sqrt(F.aggregate("values", F.lit(0.0), lambda t, c: t + c * c))
    extent = rows.agg(F.min("id"), F.max("id"), F.max(norm)).first()
    candidates = blocks(rows.select("id", "values"), squeeze, "candidates", block_rows=candidate_rows).select(F.col("block").alias("c"), F.col("data").alias("c_data"))
    queries = blocks(rows.where("query").select("id", "values"), squeeze, "queries", block_rows=query_rows)
    # Blocks of queries get numbers without gaps; there is one row for each few hundred queries.
    numbers = queries.select("block").withColumn("q", (F.row_number().over(Window.orderBy("block")) - 1).cast("long"))
    numbered = written(queries.join(numbers, "block").select("q", (F.col("q") / QUERY_BLOCKS).cast("long").alias("qg"), F.col("data").alias("q_data")), "query-blocks")
    count, n_blocks = numbered.count(), candidates.count()
    if not count:
        return rows.select(F.col("id").alias("query_id"), F.lit(0).alias("rank"), "id", F.col("id").alias("score")).limit(0)
    first_id, last_id, longest = int(extent[0]), int(extent[1]), float(extent[2])

    def begin(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for q, data in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                _, values = _matrix(data.as_py())
                reach = np.minimum(np.ceil(np.sqrt((values**2).sum(axis=1)) * longest * (1 + 1e-9)) + 1, 2.0**61).astype(np.int64)
                state = np.zeros(len(values), STATE)
                state["low"], state["high"], state["need"], state["last"] = -reach, reach + 1, k, MOST
                state["width"] = -(-(2 * reach + 1) // BINS)
                yield pa.RecordBatch.from_arrays([pa.array([q], pa.int64()), pa.array([state.tobytes()], pa.binary()), pa.array([True])], names=["q", "state", "open"])

    # Few blocks are dealt to as many tiles as there are cores, many to tiles of a few blocks each.
    q_groups = -(-count // QUERY_BLOCKS)
    c_groups = max(-(-n_blocks // CANDIDATE_BLOCKS), min(n_blocks, 2 * rows.sparkSession.sparkContext.defaultParallelism), 1)
    tasks = min(q_groups * c_groups, 1 << 16)

    def met(state: DataFrame) -> DataFrame:
        """Rows of the tiles of the queries in state: those of queries (kind 0) before those of candidates (kind 1)."""
        asked = numbered.join(state, "q")
        mine = asked.select("qg", F.explode(F.sequence(F.lit(0), F.lit(c_groups - 1))).alias("cg"), F.lit(0).alias("kind"), F.col("q").alias("at"), F.col("q_data").alias("data"), "state")
        spread = candidates.select(F.explode(F.sequence(F.lit(0).cast("long"), F.lit(q_groups - 1).cast("long"))).alias("qg"), F.pmod(F.xxhash64("c"), F.lit(c_groups)).cast("int").alias("cg"), F.lit(1).alias("kind"), F.col("c").alias("at"), F.col("c_data").alias("data"), F.lit(None).cast("binary").alias("state"))
        spread = spread.join(asked.select("qg").distinct(), "qg", "left_semi")
        return mine.unionByName(spread).repartition(tasks, "qg", "cg").sortWithinPartitions("qg", "cg", "kind")

    def pairs(batches: Iterator[pa.RecordBatch]):
        tile, held = None, []
        for batch in batches:
            where = list(zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True))
            for k, (qg, cg, kind, at) in enumerate(where):
                if (qg, cg) != tile:
                    tile, held = (qg, cg), []
                data = batch.column(4)[k].as_py()
                if not kind:
                    held.append((at, *_matrix(data), np.frombuffer(batch.column(5)[k].as_py(), STATE)))
                    continue
                ids, b = _matrix(data)
                for q, query_ids, a, state in held:
                    yield q, query_ids, ids, inner_products(a, b), state

    def tally(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for q, query_ids, ids, scores, state in pairs(batches):
            got = _tally(scores, query_ids, ids, state)
            sums[q] = sums[q] + got if q in sums else got
            if len(sums) * got.nbytes > HELD:
                yield _packed(sums)
                sums.clear()
        if sums:
            yield _packed(sums)

    def add(part: pa.Table) -> pa.Table:
        return pa.table({"q": part.column("q")[:1], "counts": pa.array([zstandard.ZstdCompressor(level=1).compress(_summed(part.column("counts")).tobytes())], pa.binary())})

    fan = int(tasks**0.5) + 1

    def added(counts: DataFrame) -> DataFrame:
        """Where many tasks send counts for one block of queries, they are summed in two steps."""
        if tasks <= 64:
            return counts
        return counts.groupBy("q", F.pmod(F.spark_partition_id(), F.lit(fan)).alias("part")).applyInArrow(lambda key, part: add(part), "q long, counts binary")

    def narrow(left: pa.Table, right: pa.Table) -> pa.Table:
        state = np.frombuffer(right.column("state")[0].as_py(), STATE)
        counts = _summed(left.column("counts"))
        state = _narrow(state, np.zeros((len(state), BINS), np.int64) if counts is None else counts.reshape(-1, BINS), first_id, last_id)
        return pa.table({"q": right.column("q"), "state": pa.array([state.tobytes()], pa.binary()), "open": pa.array([bool((state["phase"] != DONE).any())])})

    schema = "q long, state binary, open boolean"
    state = written(numbered.select("q", "q_data").mapInArrow(begin, schema), "state")
    while state.where("open").limit(1).count():
        counts = added(met(state.where("open").select("q", "state")).mapInArrow(tally, "q long, counts binary"))
        moved = counts.groupBy("q").cogroup(state.where("open").groupBy("q")).applyInArrow(narrow, schema)
        state = written(moved.union(state.where("NOT open")), "state")

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for q, query_ids, ids, scores, s in pairs(batches):
            take = (query_ids[:, None] != ids[None, :]) & ((scores > s["score"][:, None]) | ((scores == s["score"][:, None]) & (ids[None, :] <= s["last"][:, None])))
            i, j = np.nonzero(take)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(i), q)), pa.array(i.astype(np.int32)), pa.array(query_ids[i]), pa.array(ids[j]), pa.array(scores[i, j])], names=["q", "at", "query_id", "id", "score"])

    found = met(state.select("q", "state")).mapInArrow(emit, "q long, at int, query_id long, id long, score long")
    order = Window.partitionBy("q", "at").orderBy(F.col("score").desc(), "id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "id", "score")


def op9_exact_topk(spark, sf_dir: str) -> DataFrame:
    found = top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)
    return found.select("query_id", "rank", F.col("id").alias("vec_id"), "score")


ORACLE = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * cast(x AS double))) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, cast(list_dot_product(q.e, c.e) AS bigint) AS score FROM v q JOIN v c ON q.vec_id % 20 = 0 AND q.vec_id <> c.vec_id)
SELECT query_id, cast(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS int) AS rank, vec_id, score FROM s
QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) <= 20
"""
