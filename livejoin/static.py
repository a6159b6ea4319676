"""Methods that evaluate once: the three-stage join, its first stage with output from the reduced tree, and plain joins."""

from __future__ import annotations

from collections.abc import Mapping
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.jointree import JoinTree, Node
from livejoin.query import ConjunctiveQuery
from livejoin.store import FileStore, bucket_of
from livejoin.zset import M, measures, variables, zjoin, zproject, zreorder, zsemijoin

#: Rows that are broadcast at once: about 100 bytes each on the driver.
BROADCAST_ROWS = 1_000_000
#: Pairs of one key from which on several tasks share them.
PAIRS = 500_000
#: Rows of a key that a merge join holds while the other side's go by: few enough for its buffer in memory, and for stored columns to repeat within what a page packs. Rows dealt are no more than pairs over this, besides once each.
HELD = 1_000


def _filled(tree: JoinTree, db: Mapping[str, DataFrame]) -> dict[Node, DataFrame]:
    """A table for each node: an atom's own, or a guard's projected on the node's variables, as a set."""
    from livejoin.zset import to_set

    out: dict[Node, DataFrame] = {}
    for n in tree.nodes:
        out[n] = db[n.atom.name] if n.atom else to_set(zproject(out[n.guards[0]], n.vars))
    return out


def bottom_up(tree: JoinTree, tables: dict[Node, DataFrame], private: set[str]) -> dict[Node, DataFrame]:
    """Each node keeps the tuples that have partners in all children."""
    out = dict(tables)
    for n in tree.nodes:
        for c in n.children:
            out[n] = zsemijoin(out[n], out[c].select(*c.pvar), c.pvar, private)
    return out


def three_stage_join(query: ConjunctiveQuery, tree: JoinTree, db: Mapping[str, DataFrame]) -> DataFrame:
    """Semijoins upwards, semijoins downwards, joins upwards: after the first two stages no tuple is without partners, so no join grows beyond what the output needs."""
    private = query.private()
    tables = bottom_up(tree, _filled(tree, db), private)
    for n in reversed(tree.nodes):
        for c in n.children:
            tables[c] = zsemijoin(tables[c], tables[n].select(*c.pvar), c.pvar, private)
    for n in tree.nodes:
        for c in n.children:
            tables[n] = zjoin(tables[n], tables[c], c.pvar, private)
    return zproject(tables[tree.root], query.out)


def static_reduce(query: ConjunctiveQuery, tree: JoinTree, db: Mapping[str, DataFrame], store) -> dict[Node, DataFrame]:
    """The first stage only, kept: the root has no tuple without partners."""
    reduced: dict[Node, DataFrame] = {}
    tables = _filled(tree, db)
    for n in tree.nodes:
        table = tables[n]
        for c in n.children:
            table = zsemijoin(table, reduced[c].select(*c.pvar), c.pvar, query.private())
        reduced[n] = store.keep(table, f"{tree.ids[n]}.reduced")
    return reduced


def enumerate_reduced(query: ConjunctiveQuery, tree: JoinTree, reduced: Mapping[Node, DataFrame]) -> DataFrame:
    """Output top-down: each probe hits."""

    def grow(rows: DataFrame, node: Node) -> DataFrame:
        for c in node.children:
            rows = grow(zjoin(rows, reduced[c], c.pvar, query.private()), c)
        return rows

    return zproject(grow(reduced[tree.root], tree.root), query.out)


def _broadcast_join(rows: DataFrame, right: DataFrame, on: list[str], private: set[str], rows_at_once: int) -> DataFrame:
    """A broadcast join of any size: a right side of more rows than the driver should hold goes in slices of its keys, one after the other, each met with the left rows of those keys."""
    store = FileStore(rows.sparkSession)
    right = store.keep(right, "broadcast")
    slices = -(-right.count() // rows_at_once)
    if slices < 2:
        return zjoin(rows, right, on, private, "broadcast")
    rows, parts = store.keep(rows, "probe"), []
    for k in range(slices):
        left, part = (z.where(bucket_of(z.schema, on, slices) == k) for z in (rows, right))
        parts.append(store.keep(zjoin(left, part, on, private, "broadcast"), "joined"))
    return reduce(DataFrame.unionByName, parts)


def spread_join(r: DataFrame, t: DataFrame, on: list[str], private: set[str], sizes: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """A natural join whose keys may have many rows on both sides. Rows of each key are counted first; where they make more than PAIRS, several tasks share them: rows of the side with more are dealt to these, those of the other go to all, in slices of HELD. Spark's own remedies go by bytes, which are few before the join. sizes: multisets over at least the key that say how many rows of r and t each has (or more), where that is known without r and t."""
    if not on or set(variables(r)) <= set(on) or set(variables(t)) <= set(on):
        return zjoin(r, t, on, private)
    counted = [z.groupBy(*on).agg((F.sum(M) if sizes else F.count("*")).alias(f"__s_{n}")) for z, n in zip(sizes or (r, t), "rt", strict=True)]
    test = reduce(lambda a, b: a & b, [F.col(v).eqNullSafe(F.col(f"__r_{v}")) if v in private else F.col(v) == F.col(f"__r_{v}") for v in on])
    renamed = lambda z: z.withColumnsRenamed({v: f"__r_{v}" for v in on})
    pairs, n = F.col("__s_r") * F.col("__s_t"), int(r.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    heavy = FileStore(r.sparkSession).keep(counted[0].join(renamed(counted[1]), test).select(*on, "__s_r", "__s_t", pairs.alias("__pairs")).where(F.col("__pairs") > PAIRS), "heavy")
    n_r, n_t, total = heavy.agg(F.sum("__s_r"), F.sum("__s_t"), F.sum(F.col("__pairs").cast("double"))).first()
    if n_r is None:
        return zjoin(r, t, on, private)
    # Slices of the side with few rows, and tasks that share a slice.
    held = F.ceil(F.col("__s_t" if n_r >= n_t else "__s_r") / HELD)
    heavy = heavy.select(*on, held.alias("__slices"), F.ceil(F.col("__pairs") / held / max(PAIRS, total / (4 * n))).alias("__tasks"))

    def dealt(z: DataFrame, many: bool) -> DataFrame:
        slices, tasks = (F.coalesce(c, F.lit(1)) for c in ("__slices", "__tasks"))
        own = F.pmod(F.xxhash64(*variables(z)), tasks if many else slices)
        each = F.explode(F.sequence(F.lit(0).cast("long"), (slices if many else tasks) - 1))
        rows = z.join(F.broadcast(renamed(heavy)), test, "left").select(*variables(z), *measures(z), tasks.alias("__of"), own.alias("__own"), each.alias("__each"))
        task = F.col("__each") * F.col("__of") + F.col("__own") if many else F.col("__own") * F.col("__of") + F.col("__each")
        return rows.select(*variables(z), task.alias("__task"), *measures(z)).repartition(n, *on, "__task")

    # A merge join holds the right rows of a key. With the few there, each of the many comes out in one run, which takes little room where it is stored by columns.
    few, many = (t, r) if n_r >= n_t else (r, t)
    rows = zjoin(dealt(many, True), dealt(few, False), [*on, "__task"], private)
    return rows.select(*variables(r), *[v for v in variables(t) if v not in on], *measures(rows))


def plain_join(query: ConjunctiveQuery, db: Mapping[str, DataFrame], hint: str | None = None, spread: bool = False) -> DataFrame:
    """Joins of tables with one row for each tuple, in the order of the atoms, those that share a variable with what is there first. hint: 'broadcast' (in slices of BROADCAST_ROWS), 'shuffle_hash' or 'merge'; else Spark picks. spread: for results that are to be stored; keys are counted first."""
    left = list(query.atoms)
    first = left.pop(0)
    rows, have = db[first.name], set(first.vars)
    while left:
        nxt = next((a for a in left if have & set(a.vars)), left[0])
        left.remove(nxt)
        on = [v for v in nxt.vars if v in have]
        if hint == "broadcast" and on:
            rows = _broadcast_join(rows, db[nxt.name], on, query.private(), BROADCAST_ROWS)
        elif spread:
            rows = spread_join(rows, db[nxt.name], on, query.private())
        else:
            rows = zjoin(rows, db[nxt.name], on, query.private(), hint if on else None)
        have |= set(nxt.vars)
    return zreorder(rows, query.out)
