"""All registered queries with their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from livejoin import experiments
from livejoin import workloads as W
from livejoin.enumerate import enumerate_result
from livejoin.operators import registered


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The state of the q-hierarchical join, read after updates."""
    return W.result_rows(enumerate_result(experiments.maintained(spark, sf_dir, W.JOINS["fj4"])))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return experiments.Q | registered.Q


def oracle_sql() -> dict[str, str]:
    return experiments.SQL | registered.SQL
