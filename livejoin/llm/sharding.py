"""Minimax contiguous partition of ordered atomic groups into shards.

Rows with equal texts form a group that stays whole; groups are ordered by their first id. The smallest capacity at which a greedy walk needs no more than the given number of shards is found by binary search. Many partitions have that capacity; the greedy one leaves what is missing to single shards, so the cuts are moved, without a shard going beyond the capacity, as near as can be to equal parts.

The walk goes over sums of key ranges, not over the groups: the driver holds at most a few thousand ranges with their count, sum and largest group. Two bounds follow from them: a walk that may cut a range anywhere needs no more shards than the true one, a walk that cuts only between ranges no fewer. Only ranges in which a cut can fall for some capacity between both bounds are split again, in one aggregation over the groups, until those ranges are single groups and the bounds meet.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from dataclasses import dataclass
from itertools import accumulate

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from livejoin.llm.common import table, written

#: Parts into which ranges are split at a time; the driver holds at most a small multiple of it.
FAN = 4096
#: Rows that one task numbers at a time.
SLOT_ROWS = 200_000


@dataclass(frozen=True)
class Range:
    """Groups whose keys lie from low to high: their number, the sum and the largest of their sizes, and the sum of their sizes cut off at the level of an equal part."""

    low: int
    high: int
    count: int
    total: int
    largest: int
    level: int


def walk(ranges: list[Range], capacity: int, divisible: bool) -> list[int] | None:
    """Positions, as sums of sizes, at which shards end if each takes what fits; None if a group exceeds the capacity. divisible: ranges may be cut anywhere, else only between them."""
    ends, used, at = [], 0, 0
    for r in ranges:
        if r.largest > capacity or (not divisible and r.total > capacity):
            return None
        left = r.total
        while used + left > capacity:
            if divisible:
                left -= capacity - used
                at += capacity - used
            ends.append(at)
            used = 0
            if not divisible:
                break
        used += left
        at += left
    return ends


def least_capacity(ranges: list[Range], shards: int, divisible: bool) -> int:
    """The binary search, over whole capacities."""
    fits = lambda c: (e := walk(ranges, c, divisible)) is not None and len(e) < shards
    low, high = 0, sum(r.total for r in ranges)
    while low < high:
        middle = (low + high) // 2
        low, high = (low, middle) if fits(middle) else (middle + 1, high)
    return low


def undecided(ranges: list[Range], low: int, high: int, shards: int) -> list[Range]:
    """Ranges of several groups in which a cut of the true walk may fall, for a capacity from low to high.

    A shard that starts at s ends at the last group boundary up to s + capacity. Seen from the ranges, that is not before the start of the range that s + capacity falls in, nor further before it than the range's largest group; it is s + capacity at most, and the range's start exactly if that is a single group.
    """
    ends, total = list(accumulate(r.total for r in ranges)), sum(r.total for r in ranges)
    found, first, last = set(), 0, 0
    for _ in range(shards - 1):
        first, last = first + low, last + high
        if first >= total:
            break
        i = bisect_right(ends, first)
        first = max(ends[i] - ranges[i].total, first - ranges[i].largest + 1)
        if last >= total:
            last = total
        elif ranges[j := bisect_right(ends, last)].count == 1:
            last = ends[j] - ranges[j].total
        found.update(k for k in range(bisect_left(ends, first), min(len(ranges), bisect_left(ends, last) + 1)) if ranges[k].count > 1)
    return [ranges[k] for k in sorted(found)]


def equal_part(groups: DataFrame, shards: int, total: int) -> int:
    """What each shard would have if groups larger than that had one of their own and all else were shared out evenly."""
    part, above = -(-total // shards), -1
    while True:
        n, size = groups.where(F.col("size") > part).agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
        if n == above or n >= shards:
            return max(1, part)
        part, above = -(-(total - int(size)) // (shards - n)), n


class _Cuts:
    """Places between ranges, by sums of sizes; notes the ranges of several groups that hide a place that is asked for."""

    def __init__(self, ranges: list[Range]):
        self.ranges, self.hidden = ranges, set()
        self.at = [0, *accumulate(r.total for r in ranges)]
        self.level = [0, *accumulate(r.level for r in ranges)]

    def _inside(self, ends: list[int], x: int) -> int:
        """The last place up to x."""
        i = bisect_right(ends, x) - 1
        if i < len(self.ranges) and ends[i] < x and self.ranges[i].count > 1:
            self.hidden.add(i)
        return i

    def up_to(self, x: int) -> int:
        return self._inside(self.at, x)

    def from_(self, x: int) -> int:
        if x <= 0:
            return 0
        i = self._inside(self.at, x)
        return i if self.at[i] == x else i + 1

    def nearest(self, x: int) -> int:
        i = self._inside(self.level, x)
        return i + 1 if i < len(self.ranges) and self.level[i + 1] - x < x - self.level[i] else i


def _wanted_ends(cuts: _Cuts, shards: int, part: int) -> list[int]:
    """Where the first, second, ... shard would end best, as sums of levels: each group above an equal part has a shard, and the stretches between those share the other shards by their sizes."""
    giants = [k for k, r in enumerate(cuts.ranges) if r.count == 1 and r.total > part]
    cuts.hidden.update(k for k, r in enumerate(cuts.ranges) if r.count > 1 and r.largest > part)
    starts, stops = [0, *(k + 1 for k in giants)], [*giants, len(cuts.ranges)]
    sizes = [cuts.level[j] - cuts.level[i] for i, j in zip(starts, stops, strict=True)]
    left, total = max(0, shards - len(giants)), max(1, sum(sizes))
    shares = [left * s // total for s in sizes]
    for k in sorted(range(len(sizes)), key=lambda k: (left * sizes[k] // total * total - left * sizes[k], k))[: left - sum(shares)]:
        shares[k] += 1
    ends = []
    for k, (i, n) in enumerate(zip(starts, shares, strict=True)):
        ends += [cuts.level[i] + sizes[k] * m // n for m in range(1, n + 1)]
        ends += [cuts.level[giants[k] + 1]] if k < len(giants) else []
    return ends


def even_cuts(ranges: list[Range], shards: int, capacity: int, part: int) -> tuple[list[int], set[int]]:
    """Ranges at which the second and later shards start, and the ranges that must be split to be sure of them. A cut lies where shards before it can have come that far, where those after it can take the rest, and there as near as can be to where its shard would end best."""
    cuts = _Cuts(ranges)
    ends = _wanted_ends(cuts, shards, part)
    first, last = [0], [len(ranges)]
    for _ in range(shards - 1):
        first.append(cuts.up_to(cuts.at[first[-1]] + capacity))
        last.append(cuts.from_(cuts.at[last[-1]] - capacity))
    found = [0]
    for k in range(1, shards):
        low, high = max(last[shards - k], found[-1]), min(first[k], cuts.up_to(cuts.at[found[-1]] + capacity))
        found.append(min(max(cuts.nearest(ends[k - 1]), low), high))
    return found[1:], cuts.hidden


def cut_keys(groups: DataFrame, shards: int, fan: int = FAN) -> tuple[list[int], int]:
    """First keys of the second and later shards, and the capacity. groups: (key long, size long), keys unique. Shards that start at the same key are empty but for the last of them; those after the last key aren't listed."""
    total = groups.agg(F.sum("size")).first()[0]
    if total is None:
        return [], 0
    part = equal_part(groups, shards, int(total))
    groups = groups.select("key", "size", F.least("size", F.lit(part)).alias("level"))
    ranges = [Range(*map(int, groups.agg(F.min("key"), F.max("key"), F.count("*"), F.sum("size"), F.max("size"), F.sum("level")).first()))]
    while True:
        low, high = least_capacity(ranges, shards, True), least_capacity(ranges, shards, False)
        open_ranges = undecided(ranges, low, high, shards)
        if not open_ranges:
            break
        ranges = _split(groups, ranges, open_ranges, fan)
    while True:
        cuts, hidden = even_cuts(ranges, shards, high, part)
        if not hidden:
            return [ranges[i].low for i in cuts if i < len(ranges)], high
        ranges = _split(groups, ranges, [ranges[i] for i in sorted(hidden)], fan)


def _split(groups: DataFrame, ranges: list[Range], chosen: list[Range], fan: int) -> list[Range]:
    """The chosen ranges split by key into parts, in one aggregation."""
    parts = max(2, fan // len(chosen))
    spark = groups.sparkSession
    bounds = spark.createDataFrame([(r.low, r.high, max(1, -(-(r.high - r.low + 1) // parts))) for r in chosen], "low long, high long, step long")
    key = F.col("key")
    found = (
        groups.join(F.broadcast(bounds), key.between(F.col("low"), F.col("high")))
        .groupBy("low", F.expr("(cast(key as decimal(20,0)) - low) div step").alias("part"))
        .agg(F.min("key").alias("first"), F.max("key").alias("last"), F.count("*").alias("count"), F.sum("size").alias("total"), F.max("size").alias("largest"), F.sum("level").alias("level"))
        .select("first", "last", "count", "total", "largest", "level")
        .collect()  # at most `fan` rows and one for each chosen range
    )
    chosen_lows = {r.low for r in chosen}
    return sorted([r for r in ranges if r.low not in chosen_lows] + [Range(*map(int, x)) for x in found], key=lambda r: r.low)


def contiguous_shards(docs: DataFrame, shards: int = 24, id_col: str = "doc_id", text_col: str = "text", overhead: int = 8) -> DataFrame:
    """One row per row of docs: (id, size, text_crc32, shard, slot), size being the UTF-8 bytes of the text and the overhead.

    A null text has no bytes and checksum 0; null texts form one group, apart from empty ones. Rows with a null id come in the order as id -2^63. Shards that nothing reaches stay empty, as do all for an empty table. Slots number the rows of a shard from 0 without gaps. Repeated rows are repeated; other columns are not read.
    """
    text = F.col(text_col)
    rows = docs.select(
        F.col(id_col).alias("id"),
        F.coalesce(F.col(id_col).cast("long"), F.lit(-(2**63))).alias("at"),
        F.coalesce(F.unhex(F.sha2(text, 256)), F.lit(b"null")).alias("digest"),
        (F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + overhead).alias("size"),
        F.coalesce(F.crc32(text), F.lit(0)).cast("long").alias("text_crc32"),
    )
    rows = written(rows, "shard-rows")
    by_text = written(rows.groupBy("digest").agg(F.min("at").alias("key"), F.sum("size").alias("size")), "shard-groups")
    # Rows of one id may have different texts; their groups share a key and stay together.
    keys, _ = cut_keys(written(by_text.groupBy("key").agg(F.sum("size").alias("size")), "shard-keys"), shards)
    shard = F.lit(0)
    for k, first in enumerate(keys):
        shard = F.when(F.col("key") >= first, k + 1).otherwise(shard)
    placed = rows.join(by_text.select("digest", shard.cast("int").alias("shard")), "digest").drop("digest", "at")
    # A shard holds a fixed part of all rows: it is numbered in pieces, each starting after those before it.
    pieces = max(1, -(-rows.count() // SLOT_ROWS))
    placed = written(placed.withColumn("piece", F.pmod(F.xxhash64("id", "text_crc32"), F.lit(pieces))), "shard-placed")
    order = Window.partitionBy("shard").orderBy("piece")
    starts = placed.groupBy("shard", "piece").agg(F.count("*").alias("n")).withColumn("start", F.sum("n").over(order) - F.col("n")).drop("n")
    number = F.row_number().over(Window.partitionBy("shard", "piece").orderBy(F.col("id").asc_nulls_first(), "text_crc32"))
    return placed.withColumn("number", number).join(F.broadcast(starts) if pieces * shards < 1 << 20 else starts, ["shard", "piece"]).select("id", "size", "text_crc32", "shard", (F.col("start") + F.col("number") - 1).cast("long").alias("slot"))


def op4_minimax_sharding(spark, sf_dir: str) -> DataFrame:
    found = contiguous_shards(table(spark, sf_dir, "documents"))
    return found.select(F.col("id").alias("doc_id"), "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
