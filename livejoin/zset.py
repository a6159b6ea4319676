"""Signed multisets as DataFrames: variables, and measures that add up.

The first measure, `__m`, is the multiplicity (a long, negative in changes). Further measures `__s_*` are sums carried along. Measures multiply in a join and add in a projection; all operators here treat them alike.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

M = "__m"
#: Rows whose sums a task holds where it is known that there are many.
SUMMED = 250_000


def is_measure(name: str) -> bool:
    return name == M or name.startswith("__s_")


def measures(z: DataFrame) -> list[str]:
    return [c for c in z.columns if is_measure(c)]


def variables(z: DataFrame) -> list[str]:
    return [c for c in z.columns if not is_measure(c)]


def to_zset(df: DataFrame, vars: Sequence[str], mult: str | None = None) -> DataFrame:
    """Rows as a multiset over vars; mult names a column of multiplicities, else each row counts once."""
    weight = F.col(mult).cast("long") if mult else F.lit(1).cast("long")
    return consolidate(df.select(*vars, weight.alias(M)))


def _sums(z: DataFrame) -> list[Column]:
    return [F.sum(c).alias(c) for c in measures(z)]


def _nonzero(z: DataFrame) -> Column:
    """Rows with multiplicity 0 go, unless a sum differs: a change may exchange rows of equal number."""
    return reduce(lambda a, b: a | b, [F.col(c) != 0 for c in measures(z)])


def nonzero(z: DataFrame) -> DataFrame:
    return z.where(_nonzero(z))


def consolidate(z: DataFrame, rows: int = 0) -> DataFrame:
    """One row for each tuple, none of them zero. rows: how many there are at most, where that may be many of which few fall together, such as changes of a result: they are dealt to as many tasks as that takes before any is summed. Spark by itself sums where rows are made, and goes by the bytes of what was joined."""
    vars = variables(z)
    if vars and rows > SUMMED:
        tasks = max(-(-rows // SUMMED), int(z.sparkSession.conf.get("spark.sql.shuffle.partitions")))
        z = z.repartition(tasks, *vars)
    out = z.groupBy(*vars).agg(*_sums(z)) if vars else z.agg(*_sums(z))
    return out.where(_nonzero(z))


def zadd(r: DataFrame, s: DataFrame) -> DataFrame:
    return consolidate(r.unionByName(s))


def negate(z: DataFrame) -> DataFrame:
    return z.select(*variables(z), *[(-F.col(c)).alias(c) for c in measures(z)])


def zsub(r: DataFrame, s: DataFrame) -> DataFrame:
    """Multiplicities subtracted, not a set difference; may go negative."""
    return zadd(r, negate(s))


def key_condition(left: DataFrame, right: DataFrame, on: Iterable[str], nullsafe: Iterable[str] = ()) -> Column | None:
    """Equality on the variables, null-safe on those listed. None for no variables."""
    safe = set(nullsafe)
    tests = [left[v].eqNullSafe(right[v]) if v in safe else left[v] == right[v] for v in on]
    return reduce(lambda a, b: a & b, tests) if tests else None


def zjoin(r: DataFrame, t: DataFrame, on: Sequence[str] | None = None, nullsafe: Iterable[str] = (), hint: str | None = None) -> DataFrame:
    """Natural join; measures multiply. A measure that only one side has is multiplied by the other's multiplicity."""
    on = [v for v in variables(r) if v in variables(t)] if on is None else list(on)
    right = t.select(*[F.col(v).alias(f"__r_{v}") if v in on else F.col(v) for v in variables(t)], *[F.col(c).alias(f"__t{c}") for c in measures(t)])
    if hint:
        right = right.hint(hint)
    safe = set(nullsafe)
    tests = [F.col(v).eqNullSafe(F.col(f"__r_{v}")) if v in safe else F.col(v) == F.col(f"__r_{v}") for v in on]
    both = r.join(right, reduce(lambda a, b: a & b, tests), "inner") if tests else r.crossJoin(right)
    mine, other = measures(r), measures(t)
    left = lambda c: F.col(c) if c in mine else F.col(M)
    opposite = lambda c: F.col(f"__t{c}") if c in other else F.col(f"__t{M}")
    return both.select(*variables(r), *[v for v in variables(t) if v not in on], *[(left(c) * opposite(c)).alias(c) for c in dict.fromkeys([*mine, *other])])


def zproject(r: DataFrame, vars: Sequence[str], rows: int = 0) -> DataFrame:
    """Measures add up over what is projected away. rows: as for consolidate."""
    return consolidate(r.select(*vars, *measures(r)), rows)


def zreorder(r: DataFrame, vars: Sequence[str]) -> DataFrame:
    """A projection for a multiset that has one row for each of its tuples, as a join of such multisets has: where no variable goes, rows can't fall together and nothing is shuffled."""
    return nonzero(r.select(*vars, *measures(r))) if set(vars) == set(variables(r)) else zproject(r, vars)


def zsemijoin(r: DataFrame, s: DataFrame, on: Sequence[str] | None = None, nullsafe: Iterable[str] = ()) -> DataFrame:
    """Tuples of r with a partner in s, with their own multiplicity."""
    return _half_join(r, s, on, nullsafe, "left_semi")


def zantijoin(r: DataFrame, s: DataFrame, on: Sequence[str] | None = None, nullsafe: Iterable[str] = ()) -> DataFrame:
    """Tuples of r without a partner in s."""
    return _half_join(r, s, on, nullsafe, "left_anti")


def _half_join(r: DataFrame, s: DataFrame, on: Sequence[str] | None, nullsafe: Iterable[str], how: str) -> DataFrame:
    on = [v for v in variables(r) if v in variables(s)] if on is None else list(on)
    keys = s.select(*[F.col(v).alias(f"__r_{v}") for v in on])
    if not on:
        keys = s.select(F.lit(1).alias("__r")).limit(1)
        return r.join(keys, F.lit(True), how)
    safe = set(nullsafe)
    tests = [F.col(v).eqNullSafe(F.col(f"__r_{v}")) if v in safe else F.col(v) == F.col(f"__r_{v}") for v in on]
    return r.join(keys, reduce(lambda a, b: a & b, tests), how)


def zselect(r: DataFrame, condition: str | Column) -> DataFrame:
    return r.where(condition)


def support_size(z: DataFrame) -> int:
    return z.count()


def is_positive(z: DataFrame) -> bool:
    return z.where(F.col(M) <= 0).limit(1).count() == 0


def is_empty(z: DataFrame) -> bool:
    return z.limit(1).count() == 0


def zindex_get(z: DataFrame, keys: DataFrame, on: Sequence[str]) -> DataFrame:
    """The part of z whose values of `on` are among the keys."""
    return zsemijoin(z, keys.select(*on).distinct(), on)


def zget(z: DataFrame, tuples: DataFrame) -> DataFrame:
    """Multiplicity of each given tuple, 0 where absent. Nulls match nulls."""
    vars = variables(z)
    right = z.select(*[F.col(v).alias(f"__r_{v}") for v in vars], F.col(M).alias("__found"))
    test = reduce(lambda a, b: a & b, [F.col(v).eqNullSafe(F.col(f"__r_{v}")) for v in vars])
    return tuples.join(right, test, "left").select(*tuples.columns, F.coalesce("__found", F.lit(0)).alias(M))


def zdelta(before: DataFrame, after: DataFrame) -> DataFrame:
    return zsub(after, before)


def to_set(z: DataFrame) -> DataFrame:
    return z.where(F.col(M) != 0).select(*variables(z), F.lit(1).cast("long").alias(M)).distinct()


def expand(z: DataFrame) -> DataFrame:
    """Each tuple as often as it counts; tuples that don't count positively give no row."""
    return z.where(F.col(M) > 0).select(*variables(z), F.explode(F.sequence(F.lit(1).cast("long"), F.col(M))).alias("__copy")).drop("__copy")
