"""Byte-pair encoding and decoding with reuse of content-defined chunks.

A rolling hash over the last 32 bytes cuts each text where its top bits are zero, so equal passages are cut alike in all documents that share them. A chunk is encoded once and kept with its ids; the same chunk in another document takes them from there. Documents are first brought together by their least rolling hash (documents that share much text mostly share it), and Spark splits partitions that grow too large, so a group of copies of any size neither falls into one task nor is encoded anew for each copy.

Encodings of neighbouring chunks don't simply join, since a token or a pre-token may cross the cut. Each join is repaired: the text between the last point of agreement in the chunk before and the first one in the chunk after is encoded again. A point of agreement is a place where a printable ASCII byte is followed by a space and at which the chunk's own encoding has a token edge: the pre-tokenizer always starts a new piece there, whatever stands around, and pieces are encoded on their own. A chunk without such a point is taken into the repair whole, and the window grows to the next, at last to the ends of the text.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from livejoin import _tokenizer_assets
import tiktoken
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.llm.common import table

#: A cut needs this many zero bits: chunks of about 1 KiB.
CUT_BITS = 10
#: Bytes that the rolling hash sees.
WINDOW = 32
#: A chunk without a cut ends here, so that text of any length is taken in pieces.
LONGEST = 1 << 16
#: Bytes of chunks that a task keeps for reuse; the oldest go first. Bounds memory only: a chunk met again later is encoded again.
KEPT_BYTES = 24 << 20
SEGMENT = 1 << 20
GEAR = np.random.default_rng(20240229).integers(0, 1 << 32, 256, dtype=np.uint64).astype(np.uint32)


@lru_cache(maxsize=2)
def encoding(path: str, special: tuple[tuple[str, int], ...]) -> tiktoken.Encoding:
    with open(path, "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    return tiktoken.Encoding("byte_bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=dict(special))


@lru_cache(maxsize=2)
def token_lengths(encoder: tiktoken.Encoding) -> np.ndarray:
    return np.array([len(encoder.decode_single_token_bytes(k)) for k in range(encoder.n_vocab)], np.int64)


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a binary column and the offsets of its rows in them; null rows are empty."""
    column = column.fill_null(b"").cast(pa.large_binary())
    _, offsets, data = column.buffers()
    bounds = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    return (np.frombuffer(data, np.uint8) if data else np.zeros(0, np.uint8))[bounds[0] : bounds[-1]], bounds - bounds[0]


def rolling(data: np.ndarray) -> np.ndarray:
    """At each byte the hash of it and the 31 before it."""
    found = GEAR[data]
    for k in (1, 2, 4, 8, 16):
        if len(found) > k:
            found[k:] += found[:-k] << np.uint32(k)
    return found


def pieces(batch: pa.RecordBatch, column: int, most: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """The batch in slices of about so many bytes of a binary column, of one row at least."""
    sizes = np.cumsum(np.diff(flat_bounds(batch.column(column))))
    start = 0
    while start < batch.num_rows:
        end = max(start + 1, int(np.searchsorted(sizes, (sizes[start - 1] if start else 0) + most, "right")))
        yield batch.slice(start, end - start)
        start = end


def flat_bounds(column: pa.Array) -> np.ndarray:
    return flat(column)[1]


def chunk_cuts(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ends of all chunks (each text's end included, empty texts have none), and each text's least hash. Taken in segments, so memory doesn't grow with a text."""
    starts, nothing = bounds[:-1], np.uint32(0xFFFFFFFF)
    least, found = np.full(len(starts), nothing), []
    full = np.flatnonzero(np.diff(bounds) > 0)
    for s in range(0, len(data), SEGMENT):
        base, e = max(0, s - WINDOW + 1), min(len(data), s + SEGMENT)
        hashes = rolling(data[base:e])[s - base :]
        whole = np.ones(e - s, bool)
        near = starts[np.searchsorted(starts, s - WINDOW + 1) : np.searchsorted(starts, e)]
        for k in range(WINDOW - 1):
            at = near + k - s
            whole[at[(at >= 0) & (at < e - s)]] = False
        seen = np.where(whole, hashes, nothing)
        here = full[np.searchsorted(bounds[1:][full], s, "right") : np.searchsorted(starts[full], e)]
        np.minimum.at(least, here, np.minimum.reduceat(seen, np.maximum(starts[here] - s, 0)))
        last = np.flatnonzero(whole & (hashes >> np.uint32(32 - CUT_BITS) == 0)) + s + 1
        last = last[last < len(data)]
        found.append(last[data[last] & 0xC0 != 0x80])
    ends = np.union1d(np.concatenate([*found, np.zeros(0, np.int64)]).astype(np.int64), bounds[1:][full])
    more = []
    for k in np.flatnonzero(np.diff(ends, prepend=0) > LONGEST):
        at, end = int(ends[k - 1]) if k else 0, int(ends[k])
        while end - at > LONGEST:
            at += LONGEST
            while at < end and data[at] & 0xC0 == 0x80:
                at += 1
            if at < end:
                more.append(at)
    return np.union1d(ends, np.array(more, np.int64)), least


class ChunkStore:
    """Chunks encoded so far in this task."""

    def __init__(self, encoder: tiktoken.Encoding):
        self.encoder, self.lengths, self.known, self.size = encoder, token_lengths(encoder), {}, 0
        self.special = [x.encode() for x in encoder.special_tokens_set]

    def encode(self, raw: bytes) -> np.ndarray:
        text = raw.decode("utf-8", "replace")
        if any(x in raw for x in self.special):
            return np.array(self.encoder.encode(text, allowed_special="all"), np.int32)
        return np.array(self.encoder.encode_ordinary(text), np.int32)

    def chunk(self, raw: bytes) -> tuple[np.ndarray, tuple[int, int, int, int] | None]:
        """Ids of a chunk, and the byte and token offsets of its first and last point of agreement."""
        if (got := self.known.get(raw)) is None:
            ids = self.encode(raw)
            edges = np.cumsum(self.lengths[ids])
            data = np.frombuffer(raw, np.uint8)
            spots = np.flatnonzero((data[1:] == 0x20) & (data[:-1] > 0x20) & (data[:-1] < 0x7F)) + 1
            agree = spots[np.isin(spots, edges)]
            place = None
            if len(agree):
                first, last = int(agree[0]), int(agree[-1])
                place = first, int(np.searchsorted(edges, first)) + 1, last, int(np.searchsorted(edges, last)) + 1
            got = self.known[raw] = ids, place
            self.size += len(raw)
            while self.size > KEPT_BYTES:
                oldest = next(iter(self.known))
                del self.known[oldest]
                self.size -= len(oldest)
        return got

    def document(self, chunks: list[bytes]) -> np.ndarray:
        if len(chunks) == 1:
            return self.chunk(chunks[0])[0]
        out: list[np.ndarray] = []
        pending: list[bytes] = []
        for k, raw in enumerate(chunks):
            ids, place = self.chunk(raw)
            if place and k:
                out += [self.encode(b"".join([*pending, raw[: place[0]]])), ids[place[1] : place[3]]]
                pending = [raw[place[2] :]]
            elif place:
                out.append(ids[: place[3]])
                pending = [raw[place[2] :]]
            else:
                pending.append(raw)
        return np.concatenate([*out, self.encode(b"".join(pending))])


def encode_decode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", ranks_path: str | None = None, special: tuple[tuple[str, int], ...] = (("<|endoftext|>", 50256),)) -> DataFrame:
    """(id, ids array<int>, decoded string): the ids of each whole text and the text decoded from them.

    A null text is taken as empty and has no ids. Repeated rows are repeated, null ids kept, an empty table gives an empty result; other columns are not read. ranks_path: a vocabulary file that every executor has.
    """
    path = ranks_path or _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("text"))

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in pieces(whole, 1):
                _, least = chunk_cuts(*flat(batch.column(1)))
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(least.astype(np.int64))], names=["id", "text", "least"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = encoding(path, special)
        store = ChunkStore(encoder)
        for whole in batches:
            for batch in pieces(whole, 1):
                data, bounds = flat(batch.column(1))
                ends, _ = chunk_cuts(data, bounds)
                raw, at, start = data.tobytes(), 0, 0
                values, sizes, texts = [np.zeros(0, np.int32)], [0], []
                for end in bounds[1:].tolist():
                    chunks = []
                    while at < len(ends) and ends[at] <= end:
                        chunks.append(raw[start : int(ends[at])])
                        start, at = int(ends[at]), at + 1
                    ids = store.document(chunks) if chunks else values[0]
                    values.append(ids)
                    sizes.append(sizes[-1] + len(ids))
                    texts.append(encoder.decode_bytes(ids.tolist()).decode("utf-8", "replace"))
                ids = pa.ListArray.from_arrays(pa.array(sizes, pa.int32()), pa.array(np.concatenate(values)))
                yield pa.RecordBatch.from_arrays([batch.column(0), ids, pa.array(texts, pa.string())], names=["id", "ids", "decoded"])

    met = rows.mapInArrow(meet, f"id {kind}, text binary, least long").hint("rebalance", F.col("least"))
    return met.select("id", "text").mapInArrow(run, f"id {kind}, ids array<int>, decoded string")


def op2_bpe_chunk_reuse(spark, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))


def digests(docs: DataFrame) -> DataFrame:
    found = encode_decode(docs)
    return found.select(
        F.col("id").alias("doc_id"),
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.array_join(F.col("ids").cast("array<string>"), ","), 256).alias("ids_sha256"),
        F.sha2(F.col("decoded"), 256).alias("decoded_sha256"),
    )
