"""Grouped sums kept up to date by the changes of a conjunctive query, sub-queries as atoms, and aggregates over aggregates.

Sums of one atom's values are taken in its leaf, before any join (the atom's `__s_*` columns); a sum named in several atoms is the sum of their products. A group lives as long as its count isn't 0, whatever its sums.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.enumerate import enumerate_delta, enumerate_result, group_from_crown
from livejoin.maintain import apply_update
from livejoin.query import AggregateQuery
from livejoin.state import TreeState, View
from livejoin.zset import M, consolidate, measures, negate, zadd, zproject

UNSUPPORTED = ("min", "max")


def check_aggregate(name: str, mode: str = "strict") -> None:
    """Smallest and largest values can't be kept from changes alone, since a deletion may bring back any value; mode 'refresh' computes touched groups anew."""
    if name.lower() in UNSUPPORTED and mode != "refresh":
        raise ValueError(f"{name} isn't maintained; use mode='refresh'")


def read_array(array: DataFrame, query: AggregateQuery) -> DataFrame:
    """Groups with their aggregates; averages and multiples are computed here."""
    out = array.where(F.col(M) != 0)
    if query.having:
        out = out.where(query.having)
    return out.select(*query.group, *[F.expr(e).alias(a) for a, e in query.aggs.items()])


class AggregateView:
    """The aggregate array of a query over a state: segments that add up, dealt by the group, so a step appends its change. post_filter: a condition across atoms that is taken on the result's rows, since it is no equality."""

    def __init__(self, query: AggregateQuery, state: TreeState, post_filter: str | None = None):
        self.query, self.state, self.post_filter = query, state, post_filter
        rows = enumerate_result(state) if post_filter else group_from_crown(state, query.group)
        self.view = View(state.store, "array", query.group, [state.store.keep(self._grouped(rows), "array", query.group)])
        self.last: DataFrame | None = None

    @property
    def array(self) -> DataFrame:
        return self.view.whole()

    def _grouped(self, rows: DataFrame) -> DataFrame:
        return zproject(rows.where(self.post_filter) if self.post_filter else rows, self.query.group)

    def apply_step(self, update: dict[str, DataFrame], validate: bool = False) -> DataFrame:
        """One atom, one sign: the change of the array, which is also added to it."""
        self.state, delta = apply_update(self.state, update, validate=validate)
        self.last = self.state.store.keep(self._grouped(enumerate_delta(delta)), "array.delta", self.query.group)
        self.view.add(self.last)
        return self.last

    def result(self) -> DataFrame:
        return read_array(self.array, self.query)


def rollup_view(array: DataFrame, group: Sequence[str]) -> DataFrame:
    """All prefixes of the group from the finest level's sums, which add up."""
    out = None
    for k in range(len(group), -1, -1):
        level = zproject(array, group[:k]).select(*[F.col(g) if j < k else F.lit(None).cast(array.schema[g].dataType).alias(g) for j, g in enumerate(group)], *measures(array))
        out = level if out is None else out.unionByName(level)
    return out


def refresh_groups(rows: DataFrame, array: DataFrame, touched: DataFrame, group: Sequence[str], aggs: dict[str, str]) -> DataFrame:
    """Aggregates that can't be kept from changes: those of touched groups are computed anew, the others stay."""
    keys = touched.select(*group).distinct()
    fresh = rows.join(keys, list(group), "left_semi").groupBy(*group).agg(*[F.expr(e).alias(a) for a, e in aggs.items()])
    return array.join(keys, list(group), "left_anti").unionByName(fresh)


def _touched(view: View, change: DataFrame, key: Sequence[str]) -> DataFrame:
    """Values of the groups that a change touches, from their buckets. Groups are unique in a change."""
    return consolidate(reduce(DataFrame.unionByName, view.near(change, key, key)))


def membership_change(view: View, change: DataFrame, key: Sequence[str], condition: str, negated: bool = False) -> DataFrame:
    """Signed set of keys that come to meet, or cease to meet, a condition on their sums, as a sub-query atom needs it: view is the array before the change. Only touched groups are read. negated: for NOT IN over keys that are groups."""
    test = F.expr(condition) & (F.col(M) != 0)
    test = ~test if negated else test
    members = lambda z: z.where(test).select(*key, F.lit(1).cast("long").alias(M))
    old = _touched(view, change, key)
    return consolidate(members(zadd(old, change)).unionByName(negate(members(old))))


def members(array: DataFrame, key: Sequence[str], condition: str) -> DataFrame:
    """Keys that meet a condition on their sums, as a set."""
    return array.where(F.expr(condition) & (F.col(M) != 0)).select(*key, F.lit(1).cast("long").alias(M))


def exchanged(view: View, change: DataFrame, key: Sequence[str], values: dict[str, str]) -> DataFrame:
    """For an aggregate over aggregates: each touched group's old values taken out and its new ones added, as rows of the outer query. view: the array before the change."""
    old = _touched(view, change, key)
    row = lambda z, sign: z.where(F.col(M) != 0).select(*[F.expr(e).alias(v) for v, e in values.items()], F.lit(sign).cast("long").alias(M))
    return consolidate(row(zadd(old, change), 1).unionByName(row(old, -1)))


def with_dependents(array: DataFrame, keys: Sequence[tuple[DataFrame, str]], group: Sequence[str]) -> DataFrame:
    """Group variables that a key determines, attached when the array is read: keys are (dimension, its key), each dimension having one row for each value of its key. The array is kept by the keys alone, so the tree needs neither the dimensions nor a wider output; sums are taken again over the group. Values of a key that a dimension lacks go, as in a join."""
    out = array.where(F.col(M) != 0)
    for dimension, key in keys:
        out = out.join(dimension, key)
    return zproject(out, group)
