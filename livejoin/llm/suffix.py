"""Removal of repeated passages by enhanced suffix arrays over the places where repeats can start.

A byte goes if it lies in a string of `length` bytes that also starts in a document with a smaller id. Sorting all suffixes of a corpus costs hundreds of bytes of shuffle for each byte of text, so the suffixes to sort are found first:

1. Anchors. In each window of `length` bytes the 20-byte string of least hash is an anchor; equal windows have equal anchors at equal places. About one byte in sixteen is an anchor. Each anchor has a context, the bytes of all windows that hold it.
2. Each block of documents sends the distinct (anchor, context) hashes with their least document id. Where a smaller document has the same context, all of the context goes. Where an anchor stands in several contexts of different documents, only the first document of each context is in question, and its block sends the context itself.
3. Contexts of an anchor meet in one task. There the suffixes that start a window are sorted, neighbours' common prefixes taken, and one scan with a stack yields the tree of common-prefix intervals. An interval is a maximal repeat if its occurrences are preceded by different bytes; otherwise the longer repeat one byte to the left has the same occurrences and reports them. Each maximal repeat comes with all occurrences, and all but those of its least document go.

An anchor with very many contexts (a line that a third of all documents share, each in other surroundings) isn't gathered in one task: its windows are dealt by their own hash, one row for each distinct window of a block.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from functools import lru_cache

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.llm.bpe import flat
from livejoin.llm.common import blocks, squeeze, table, unsqueeze, written

ANCHOR = 20
SEGMENT = 1 << 19
BITS40 = np.uint64((1 << 40) - 1)
NO_ID = np.int64(2**63 - 1)
_BYTE = np.random.default_rng(7).integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0x9E3779B97F4A7C15


@lru_cache(maxsize=1)
def _powers() -> tuple[np.ndarray, np.ndarray]:
    count = SEGMENT + 512
    up, down = np.ones(count, np.uint64), np.ones(count, np.uint64)
    up[1:], down[1:] = _BASE, pow(_BASE, -1, 1 << 64)
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return (x ^ (x >> np.uint64(29))) * np.uint64(0xD6E8FEB86659FD93)


def _slide(x: np.ndarray, width: int, pick) -> np.ndarray:
    """pick (minimum or maximum) over x[i : i + width] for each i."""
    at = 1
    while 2 * at <= width:
        x = pick(x[:-at], x[at:])
        at *= 2
    return pick(x[: len(x) - (width - at)], x[width - at :]) if width > at else x


def anchors(data: np.ndarray, bounds: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of all texts: position of each anchor, start and end of its context, hash (40 bits) of the anchor and of the context."""
    out, total, span = [], len(data), length - ANCHOR + 1
    up, down = _powers()
    for s in range(0, max(0, total - length + 1), SEGMENT):
        base, end = max(0, s - length + ANCHOR), min(total, s + SEGMENT + 2 * length)
        part = data[base:end]
        sums = np.zeros(len(part) + 1, np.uint64)
        np.cumsum(_BYTE[part] * down[: len(part)], out=sums[1:])
        grams = _mix((sums[ANCHOR:] - sums[:-ANCHOR]) * up[: len(part) - ANCHOR + 1])
        short = (grams >> np.uint64(32)).astype(np.uint32) | np.uint32(1)
        starts = np.arange(base, base + len(part) - length + 1)
        doc_end = bounds[np.searchsorted(bounds, starts, "right")] if len(bounds) > 2 else np.full(len(starts), bounds[-1])
        valid = (starts + length <= doc_end) & (starts >= s) & (starts < s + SEGMENT)
        least = np.where(valid, _slide(short, span, np.minimum), np.uint32(0))
        reach = _slide(np.concatenate([np.zeros(span - 1, np.uint32), least, np.zeros(span - 1, np.uint32)]), span, np.maximum)
        local = np.flatnonzero(reach[: len(short)] == short)
        at = local + base
        doc = np.searchsorted(bounds, at, "right") - 1
        low, high = np.maximum(at - length + ANCHOR, bounds[doc]), np.minimum(at + length, bounds[doc + 1])
        context = (sums[high - base] - sums[low - base]) * up[low - base]
        context = _mix(context + (at - low).astype(np.uint64) * np.uint64(0x9E3779B185EBCA87) + (high - at).astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F))
        out.append((at, low, high, grams[local] & BITS40, context & BITS40))
    if not out:
        return tuple(np.zeros(0, t) for t in (np.int64, np.int64, np.int64, np.uint64, np.uint64))
    joined = [np.concatenate([x[k] for x in out]) for k in range(5)]
    if len(out) > 1:
        _, first = np.unique(joined[0], return_index=True)
        joined = [x[first] for x in joined]
    return tuple(joined)


def _pack(*arrays: np.ndarray, five: int = 0) -> bytes:
    """Arrays of one length as bytes; the first `five` of them keep 40 bits, the others are compressed as differences."""
    raw = b"".join(np.ascontiguousarray(x.view(np.uint8).reshape(-1, 8)[:, :5]).tobytes() for x in arrays[:five])
    rest = b"".join(np.diff(x.astype(np.int64), prepend=0).tobytes() for x in arrays[five:])
    return len(arrays[0]).to_bytes(8, "little") + raw + zstandard.ZstdCompressor(level=1).compress(rest)


def _unpack(raw: bytes, five: int, others: int) -> list[np.ndarray]:
    n, out = int.from_bytes(raw[:8], "little"), []
    for k in range(five):
        wide = np.zeros((n, 8), np.uint8)
        wide[:, :5] = np.frombuffer(raw, np.uint8, 5 * n, 8 + 5 * n * k).reshape(n, 5)
        out.append(wide.view(np.uint64).reshape(-1))
    rest = np.frombuffer(zstandard.ZstdDecompressor().decompress(raw[8 + 5 * n * five :]) if n else b"", np.int64)
    return out + [np.cumsum(rest[k * n : (k + 1) * n]) for k in range(others)]


def _gather(rows: pa.Table, five: int, others: int) -> list[np.ndarray]:
    """All arrays of the packed rows joined, the row's number last."""
    parts = [_unpack(x.as_py(), five, others) for x in rows.column("payload")]
    sizes = [len(x[0]) for x in parts]
    joined = [np.concatenate([x[k] for x in parts]) if parts else np.zeros(0, np.uint64 if k < five else np.int64) for k in range(five + others)]
    return [*joined, np.repeat(np.arange(len(parts)), sizes)]


def _runs(*keys: np.ndarray) -> np.ndarray:
    """Starts of the runs of equal keys."""
    if not len(keys[0]):
        return np.zeros(0, np.int64)
    new = np.ones(len(keys[0]), bool)
    new[1:] = np.any([k[1:] != k[:-1] for k in keys], axis=0)
    return np.flatnonzero(new)


def _texts(data: bytes) -> tuple[np.ndarray, np.ndarray, pa.Table, np.ndarray]:
    """Of a block: all bytes, the offsets of its texts, its rows, and the ids to compare."""
    rows = unsqueeze(data)
    flat_data, bounds = flat(rows.column("text").combine_chunks())
    ids = rows.column("id").cast(pa.int64()).fill_null(int(NO_ID)).to_numpy()
    return flat_data, bounds, rows, ids


def _block_keys(data: np.ndarray, bounds: np.ndarray, ids: np.ndarray, length: int):
    at, low, high, gram, context = anchors(data, bounds, length)
    doc = ids[np.searchsorted(bounds, at, "right") - 1]
    order = np.lexsort((doc, context, gram))
    first = _runs(gram[order], context[order])
    return at, low, high, gram, context, doc, order, first


def interval_tree(common: np.ndarray, least: int) -> Iterator[tuple[int, int, int]]:
    """(prefix, first, last) of each interval of neighbours whose common prefix is at least `least`; common[i] is that of suffixes i and i + 1. One scan with a stack, children before parents."""
    stack: list[tuple[int, int]] = []
    for i, now in enumerate([*common.tolist(), 0]):
        start = i
        while stack and stack[-1][0] > now:
            prefix, start = stack.pop()
            yield prefix, start, i
        if now >= least and (not stack or stack[-1][0] < now):
            stack.append((now, start))


def repeats(contexts: np.ndarray, low: np.ndarray, high: np.ndarray, doc: np.ndarray, start: np.ndarray, stop: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal repeats among the suffixes of contexts (rows of bytes, valid from low to high) that start at columns start to stop - 1: (row, first column, end column) of each occurrence outside the least document of its repeat."""
    width = contexts.shape[1]
    count = np.maximum(stop - start, 0)
    row = np.repeat(np.arange(len(contexts)), count)
    col = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count) + np.repeat(start, count)
    if not len(row):
        return row, row, row
    up, down = _powers()
    window, at = np.empty(len(row), np.uint64), np.cumsum(np.append(0, count))
    for k in range(0, len(contexts), 1 << 13):  # a few contexts at a time: their running sums take far more room than they do
        end = min(len(contexts), k + (1 << 13))
        sums = np.zeros((end - k, width + 1), np.uint64)
        np.cumsum(_BYTE[contexts[k:end]] * down[:width], axis=1, out=sums[:, 1:])
        part = slice(at[k], at[end])
        r, c = row[part] - k, col[part]
        window[part] = _mix((sums[r, c + length] - sums[r, c]) * up[c])
    order = np.lexsort((doc[row], window))
    first = _runs(window[order])
    sizes = np.diff(first, append=len(order))
    ends = first + sizes - 1
    several = np.repeat(doc[row][order[first]] != doc[row][order[ends]], sizes)
    order = order[several]
    row, col, window = row[order], col[order], window[order]
    found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    bounds = _runs(window)
    piece = 1 << 15
    at = 0
    while at < len(row):  # whole runs of equal windows, as many as memory allows
        k = np.searchsorted(bounds, at + piece)
        end = int(bounds[k]) if k < len(bounds) else len(row)
        r, c, w = row[at:end], col[at:end], window[at:end]
        at = end
        size = (high[r] - c).astype(np.int64)
        columns = c[:, None] + np.arange(width)[None, :]
        suffix = np.where(columns < high[r][:, None], contexts[r[:, None], np.minimum(columns, width - 1)], 0).astype(np.uint8)
        words = np.zeros((len(r), -(-width // 8) * 8), np.uint8)
        words[:, :width] = suffix
        big = words.view(">u8")
        rank = np.lexsort([size, *(big[:, k] for k in range(big.shape[1] - 1, -1, -1)), w])
        r, c, size, suffix, w = r[rank], c[rank], size[rank], suffix[rank], w[rank]
        differ = suffix[1:] != suffix[:-1]
        common = np.where(differ.any(axis=1), differ.argmax(axis=1), width)
        common = np.where(w[1:] == w[:-1], np.minimum(common, np.minimum(size[1:], size[:-1])), 0)
        before = np.where(c > low[r], contexts[r, np.maximum(c - 1, 0)].astype(np.int64), -1)
        d = doc[r]
        for prefix, i, j in interval_tree(common, length):
            left = before[i : j + 1]
            if left[0] >= 0 and (left == left[0]).all():
                continue
            own = d[i : j + 1]
            late = np.flatnonzero(own > own.min()) + i
            if len(late):
                found.append((r[late], c[late], c[late] + prefix))
    if not found:
        return tuple(np.zeros(0, np.int64) for _ in range(3))
    return tuple(np.concatenate([x[k] for x in found]) for k in range(3))


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = 50, bucket_bytes: int = 24 << 20, hot: int = 4096, carry: Sequence[str] = (), as_text: bool = False) -> DataFrame:
    """(id, n_bytes, kept binary, spans array<struct<start,end>>): each text without the bytes of repeated strings, and the removed byte ranges, merged.

    Null texts are empty. A null id counts as larger than all others, and rows with equal ids as one document's. Repeated rows are repeated; an empty table gives an empty result; columns other than the two named and those of carry, which are handed through, are not read. as_text: kept is a string, without characters of which only a part is left. bucket_bytes: text whose anchors one task compares at a time. hot: contexts of one anchor from which on its windows are dealt singly.
    """
    if length < 2 * ANCHOR:
        raise ValueError(f"length must be at least {2 * ANCHOR}")
    side = length - ANCHOR
    width = length + side
    kind = docs.schema[id_col].dataType.simpleString()
    packed = blocks(docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("text"), *carry), squeeze, "blocks")
    total = packed.agg(F.sum("n_bytes")).first()[0] or 0
    buckets = max(1, -(-total // bucket_bytes))
    text_of = packed.select("block", "data")

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block, raw in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                data, bounds, _, ids = _texts(raw.as_py())
                _, _, _, gram, context, doc, order, first = _block_keys(data, bounds, ids, length)
                gram, context, doc = (x[order[first]] for x in (gram, context, doc))
                bucket = (gram * np.uint64(buckets)) >> np.uint64(40) if buckets < 1 << 24 else gram % np.uint64(buckets)
                by = np.lexsort((doc, bucket))
                cuts = np.append(_runs(bucket[by]), len(by))
                rows = [(int(bucket[by[i]]), _pack(gram[by[i:j]], context[by[i:j]], doc[by[i:j]], five=2)) for i, j in zip(cuts[:-1], cuts[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in rows], pa.int64()), pa.array([block] * len(rows), pa.int64()), pa.array([x[1] for x in rows], pa.binary())], names=["bucket", "block", "payload"])

    def compare(rows: pa.Table) -> pa.Table:
        gram, context, doc, source = _gather(rows, 2, 1)
        order = np.lexsort((doc, context, gram))
        gram, context, doc, source = gram[order], context[order], doc[order], source[order]
        grams, subs = _runs(gram), _runs(gram, context)
        sizes, sub_sizes = np.diff(grams, append=len(gram)), np.diff(subs, append=len(gram))
        shared = np.repeat(np.minimum.reduceat(doc, grams) != np.maximum.reduceat(doc, grams), sizes) if len(gram) else np.zeros(0, bool)
        least = np.repeat(doc[subs], sub_sizes)
        kinds = np.repeat(np.add.reduceat(np.isin(np.arange(len(gram)), subs).astype(np.int64), grams), sizes) if len(gram) else np.zeros(0, np.int64)
        way = np.where(doc > least, 0, np.where(kinds > hot, 2, 1))
        keep = np.flatnonzero(shared & ((doc > least) | (kinds > 1)))
        keep = keep[np.argsort(source[keep], kind="stable")]
        cuts = np.append(_runs(source[keep]), len(keep))
        ids = rows.column("block").to_numpy()
        out = [(ids[source[keep[i]]], _pack(gram[keep[i:j]], context[keep[i:j]], least[keep[i:j]], way[keep[i:j]], five=2)) for i, j in zip(cuts[:-1], cuts[1:], strict=True)]
        return pa.table({"block": pa.array([int(x[0]) for x in out], pa.int64()), "payload": pa.array([x[1] for x in out], pa.binary())})

    answers = packed.select("block", "data").mapInArrow(send, "bucket long, block long, payload binary").groupBy("bucket").applyInArrow(compare, "block long, payload binary")

    def resolve(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[tuple[int, int, bytes]] = []
        for block, raw in zip(left.column("block").to_pylist(), left.column("data"), strict=True):
            data, bounds, _, ids = _texts(raw.as_py())
            at, low, high, gram, context, doc, order, first = _block_keys(data, bounds, ids, length)
            if not len(at):
                continue
            a_gram, a_context, a_least, a_way, _ = _gather(right, 2, 2)
            least = np.empty(len(at), np.int64)
            least[order] = np.repeat(doc[order[first]], np.diff(first, append=len(at)))
            key = lambda g, c: (g << np.uint64(24)) ^ c * np.uint64(_BASE)
            asked = key(a_gram, a_context)
            by = np.argsort(asked)
            asked = asked[by]
            way = np.zeros(len(at), np.int64)
            if len(asked):
                mine = key(gram, context)
                place = np.minimum(np.searchsorted(asked, mine), len(asked) - 1)
                hit = asked[place] == mine
                least[hit] = np.minimum(least[hit], a_least[by[place[hit]]])
                way[hit] = a_way[by[place[hit]]]
            gone = doc > least
            out.append((-1, block, _pack(*_merge(low[gone], high[gone]))))
            for which in (1, 2):
                ask = np.flatnonzero((way == which) & (doc == least))
                if which == 2 and len(ask):  # single windows, each once for its least document and place
                    start, stop = np.maximum(low[ask] - at[ask] + side, 0), np.minimum(side, high[ask] - at[ask] + side - length) + 1
                    count = np.maximum(stop - start, 0)
                    ask = np.repeat(ask, count)
                    column = np.arange(len(ask)) - np.repeat(np.cumsum(count) - count, count) + np.repeat(start, count)
                    route = _window_hash(data, at[ask] - side + column, length)
                else:
                    column = np.full(len(ask), -1)
                    route = gram[ask]
                bucket = route % np.uint64(4 * buckets)
                by = np.argsort(bucket, kind="stable")
                cuts = np.append(_runs(bucket[by]), len(by))
                for i, j in zip(cuts[:-1], cuts[1:], strict=True):
                    mine = ask[by[i:j]]
                    columns = at[mine][:, None] - side + np.arange(width)[None, :]
                    valid = (columns >= low[mine][:, None]) & (columns < high[mine][:, None])
                    cells = np.where(valid, data[np.clip(columns, 0, len(data) - 1)], 0).astype(np.uint8)
                    head = _pack(at[mine], at[mine] - low[mine], high[mine] - at[mine], doc[mine], column[by[i:j]])
                    out.append((int(bucket[by[i]]), block, len(head).to_bytes(8, "little") + head + zstandard.ZstdCompressor(level=1).compress(cells.tobytes())))
        return pa.table({"bucket": pa.array([x[0] for x in out], pa.int64()), "block": pa.array([x[1] for x in out], pa.int64()), "payload": pa.array([x[2] for x in out], pa.binary())})

    resolved = written(text_of.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(resolve, "bucket long, block long, payload binary"), "contexts")

    def sort_suffixes(rows: pa.Table) -> pa.Table:
        parts, cells = [], []
        for x in rows.column("payload"):
            raw = x.as_py()
            n = int.from_bytes(raw[:8], "little")
            parts.append(_unpack(raw[8 : 8 + n], 0, 5))
            cells.append(np.frombuffer(zstandard.ZstdDecompressor().decompress(raw[8 + n :]), np.uint8).reshape(-1, width))
        at, left, right, doc, column = (np.concatenate([p[k] for p in parts]) for k in range(5))
        source, contexts = np.repeat(np.arange(len(parts)), [len(p[0]) for p in parts]), np.concatenate(cells)
        low, high = side - left, side + right
        start = np.where(column < 0, low, column)
        stop = np.where(column < 0, np.minimum(side, high - length) + 1, column + 1)
        # A suffix dealt singly can't be told to its left: that byte counts as unknown.
        row, first, end = repeats(contexts, np.where(column < 0, low, column), high, doc, start, stop, length)
        ids, out = rows.column("block").to_numpy(), []
        by = np.argsort(source[row], kind="stable")
        row, first, end = row[by], first[by], end[by]
        cuts = np.append(_runs(source[row]), len(row))
        for i, j in zip(cuts[:-1], cuts[1:], strict=True):
            base = at[row[i:j]] - side
            out.append((int(ids[source[row[i]]]), _pack(*_merge(base + first[i:j], base + end[i:j]))))
        return pa.table({"block": pa.array([x[0] for x in out], pa.int64()), "payload": pa.array([x[1] for x in out], pa.binary())})

    spans = resolved.where("bucket < 0").select("block", "payload").union(resolved.where("bucket >= 0").groupBy("bucket").applyInArrow(sort_suffixes, "block long, payload binary"))

    def apply(left: pa.Table, right: pa.Table) -> pa.Table:
        low, high, _ = _gather(right, 0, 2)
        whole = left.column("data")[0].as_py()
        data, bounds, rows, _ = _texts(whole)
        low, high = _split(*_merge(low, high), bounds)
        doc = np.searchsorted(bounds, low, "right") - 1
        at = np.searchsorted(doc, np.arange(len(bounds)))
        raw, texts, spans = data.tobytes(), [], []
        for k in range(rows.num_rows):
            begin, end = int(bounds[k]), int(bounds[k + 1])
            cut = list(zip(low[at[k] : at[k + 1]].tolist(), high[at[k] : at[k + 1]].tolist(), strict=True))
            kept, p = [], begin
            for i, j in cut:
                kept.append(raw[p:i])
                p = j
            kept = b"".join([*kept, raw[p:end]])
            texts.append(kept.decode("utf-8", "ignore") if as_text else kept)
            spans.append([{"start": i - begin, "end": j - begin} for i, j in cut])
        span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
        columns = {"id": rows.column("id"), "n_bytes": pa.array(np.diff(bounds)), "kept": pa.array(texts, pa.string() if as_text else pa.binary()), "spans": pa.array(spans, span)}
        return pa.table(columns | {c: rows.column(c) for c in carry})

    carried = "".join(f", `{c}` {docs.schema[c].dataType.simpleString()}" for c in carry)
    return text_of.groupBy("block").cogroup(spans.groupBy("block")).applyInArrow(apply, f"id {kind}, n_bytes long, kept {'string' if as_text else 'binary'}, spans array<struct<start:long,end:long>>{carried}")


def _window_hash(data: np.ndarray, at: np.ndarray, length: int) -> np.ndarray:
    up, _ = _powers()
    total = np.zeros(len(at), np.uint64)
    for k in range(length):
        total += _BYTE[data[at + k]] * up[k]
    return _mix(total)


def _merge(low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Overlapping and touching ranges joined, in order."""
    if not len(low):
        return low.astype(np.int64), high.astype(np.int64)
    order = np.argsort(low, kind="stable")
    low, reach = low[order], np.maximum.accumulate(high[order])
    new = np.append(True, low[1:] > reach[:-1])
    first = np.flatnonzero(new)
    return low[first], reach[np.append(first[1:], len(low)) - 1]


def _split(low: np.ndarray, high: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ranges cut where one text ends and the next begins."""
    inner = bounds[1:-1]
    a, b = np.searchsorted(inner, low, "right"), np.searchsorted(inner, high, "left")
    if not (b > a).any():
        return low, high
    lows, highs = [], []
    for i, j, p, q in zip(low.tolist(), high.tolist(), a.tolist(), b.tolist(), strict=True):
        edges = [i, *(int(x) for x in np.unique(inner[p:q])), j]
        lows += edges[:-1]
        highs += edges[1:]
    return np.array(lows, np.int64), np.array(highs, np.int64)


def op6_suffix_array_dedup(spark, sf_dir: str) -> DataFrame:
    found = remove_repeats(table(spark, sf_dir, "documents"))
    gone = F.aggregate("spans", F.lit(0).cast("long"), lambda total, x: total + x["end"] - x["start"])
    return found.select(F.col("id").alias("doc_id"), "n_bytes", gone.alias("n_removed"), F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))
