"""SQL expressions over rows and over the measures of a multiset, the same in Spark and in plain SQL."""

from __future__ import annotations

#: The multiplicity, as aggregates name it: the number of joined rows of a group.
N = "__m"


def cents(column: str) -> str:
    """An amount with at most two decimals as a whole number, so that sums don't depend on their order."""
    return f"CAST(round({column} * 100) AS BIGINT)"


def net(price: str, discount: str) -> str:
    """Price after discount in ten-thousandths, both given in hundredths."""
    return f"{price} * (100 - {discount})"


def gross(revenue: str, tax: str) -> str:
    """With tax, in millionths."""
    return f"{revenue} * (100 + {tax})"


def average(name: str, scale: int = 1) -> str:
    """Mean of a sum that is carried along, kept as sum and number."""
    return f"CAST(__s_{name} AS DOUBLE) / {N} / {scale}"


def total(name: str, scale: int = 1) -> str:
    return f"CAST(__s_{name} AS DOUBLE) / {scale}"


def whole(column: str) -> str:
    return f"CAST({column} AS BIGINT)"
