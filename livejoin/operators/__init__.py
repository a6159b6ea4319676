"""Operators that users of maintained queries need around them, each as one DataFrame expression."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from livejoin.static import spread_join


def equi_join(left: DataFrame, right: DataFrame, on: Sequence[str], strategy: str | None = None, how: str = "inner") -> DataFrame:
    """strategy: broadcast, shuffle_hash or merge; else Spark picks."""
    return left.join(right.hint(strategy) if strategy else right, list(on), how)


def nullsafe_join(left: DataFrame, right: DataFrame, on: Sequence[str]) -> DataFrame:
    renamed = right.withColumnsRenamed({c: f"__r_{c}" for c in on})
    test = F.lit(True)
    for c in on:
        test = test & left[c].eqNullSafe(renamed[f"__r_{c}"])
    return left.join(renamed, test).drop(*[f"__r_{c}" for c in on])


def interval_join(left: DataFrame, right: DataFrame, at: str, low: str, high: str, width: int) -> DataFrame:
    """Rows of left whose number `at` lies in [low, high) of a row of right. Numbers are binned, so the join is one of equal bins; an interval is entered in each bin it touches. Bins that make many pairs are shared by several tasks."""
    bins = right.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))))
    return spread_join(left.withColumn("__bin", F.floor(F.col(at) / width)), bins, ["__bin"], set()).where(F.col(at).between(F.col(low), F.col(high) - 1)).drop("__bin")


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, values: Sequence[str]) -> DataFrame:
    """Each row of left with the values of the latest row of right of the same key up to its time, by one sort of both. Keys with most of the rows should be cut in time first, as the revisit operator does."""
    both = left.withColumn("__side", F.lit(1)).unionByName(right.select(by, at, F.struct(*values).alias("__right")).withColumn("__side", F.lit(0)), allowMissingColumns=True)
    order = Window.partitionBy(by).orderBy(at, "__side").rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("__right", F.last("__right", ignorenulls=True).over(order)).where("__side = 1")
    return found.select(*left.columns, *[F.col(f"__right.{v}").alias(v) for v in values])


def top_k(df: DataFrame, order: Sequence[Column], k: int, by: Sequence[str] = ()) -> DataFrame:
    """The first k rows, of each group if by is given."""
    if not by:
        return df.orderBy(*order).limit(k)
    return df.withColumn("__n", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("__n") <= k).drop("__n")


def pivot_counts(df: DataFrame, key: str, column: str, values: Sequence[str]) -> DataFrame:
    """The values are given, so no pass over the data is needed to find them."""
    return df.groupBy(key).pivot(column, list(values)).count().na.fill(0)


def set_op(left: DataFrame, right: DataFrame, op: str, keep_all: bool = False) -> DataFrame:
    return {
        ("union", True): left.unionByName, ("union", False): lambda r: left.unionByName(r).distinct(), ("intersect", True): left.intersectAll, ("intersect", False): left.intersect, ("except", True): left.exceptAll, ("except", False): left.subtract,
    }[op, keep_all](right)
