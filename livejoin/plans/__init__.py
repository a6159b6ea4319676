"""What a plan does, read from Spark's own description of it: for tests and for `explain`."""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def operators(df: DataFrame) -> Counter:
    """How often each physical operator occurs."""
    return Counter(re.findall(r"^[\s:+\-*()\d]*([A-Z][A-Za-z]+)", physical(df), re.M))


def shuffles(df: DataFrame) -> int:
    return sum(n for name, n in operators(df).items() if name == "Exchange")


def pushed(df: DataFrame) -> list[str]:
    """Filters that reach the scans."""
    return [x for part in re.findall(r"PushedFilters: \[(.*?)\]", physical(df)) for x in part.split(", ") if x]


def buckets_read(df: DataFrame) -> set[str]:
    """Bucket folders of stored segments that a plan reads."""
    return {f.rsplit("/", 1)[0] for f in df.inputFiles() if "__bucket=" in f}
