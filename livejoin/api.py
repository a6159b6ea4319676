"""One object for a live query: load, apply, read, look up, count, explain."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame, SparkSession

from livejoin import hypergraph as H
from livejoin.enumerate import enumerate_delta_batch, enumerate_result, is_nonempty, lookup, result_count
from livejoin.jointree import JoinTree
from livejoin.maintain import apply_update
from livejoin.query import ConjunctiveQuery
from livejoin.state import TreeState, build_state, load_atom
from livejoin.zset import variables, zproject


class LiveQuery:
    """Keeps a conjunctive query answerable. Without a tree, the cheapest fitting one is taken for queries that have one, else one of the free-connex cover, whose result is projected when read. Cyclic queries raise ValueError."""

    def __init__(self, query: ConjunctiveQuery, tree: JoinTree | None = None, stats: H.Statistics | None = None, store=None):
        self.asked = query
        self.query = query if H.is_free_connex(query) else H.free_connex_cover(query)
        even = H.Statistics({a.name: 1e6 for a in query.atoms}, {(a.name, v): 1e4 for a in query.atoms for v in a.vars}, {a.name: 1.0 for a in query.atoms})
        self.tree = tree or H.best_tree(self.query, stats or even)
        self.store, self.state = store, None

    def load(self, spark: SparkSession, tables: Mapping[str, DataFrame]) -> LiveQuery:
        return self.load_leaves({a.name: load_atom(spark, a, tables, self.query) for a in self.query.atoms})

    def load_leaves(self, leaves: Mapping[str, DataFrame]) -> LiveQuery:
        self.state = build_state(self.query, self.tree, leaves, self.store)
        return self

    def open(self) -> LiveQuery:
        """Goes on from the latest version of the store."""
        self.state = TreeState.open(self.query, self.tree, self.store)
        return self

    def apply(self, update: Mapping[str, DataFrame], batch_id: str | tuple[str, int] | None = None, validate: bool = True) -> LiveQuery:
        self.state, _ = apply_update(self.state, update, batch_id, validate)
        return self

    def changes(self, update: Mapping[str, DataFrame]) -> DataFrame:
        """Applies an update and returns the change of the result."""
        self.state, change = enumerate_delta_batch(self.state, update)
        return self._asked(change)

    def top(self, order: Sequence[Column], k: int) -> DataFrame:
        """The first k rows of the result in an order, sorted when read."""
        return self.result().orderBy(*order).limit(k)

    def _asked(self, rows: DataFrame) -> DataFrame:
        return rows if set(self.asked.out) == set(self.query.out) else zproject(rows, self.asked.out)

    def result(self, limit: int | None = None) -> DataFrame:
        return self._asked(enumerate_result(self.state, limit if set(self.asked.out) == set(self.query.out) else None)) if limit is None or set(self.asked.out) == set(self.query.out) else self._asked(enumerate_result(self.state)).limit(limit)

    def lookup(self, tuples: DataFrame) -> DataFrame:
        if set(variables(tuples)) != set(self.query.out):
            raise ValueError("look-ups need all output variables of the maintained query")
        return lookup(self.state, tuples)

    def count(self) -> DataFrame:
        return result_count(self.state)

    def nonempty(self) -> bool:
        return is_nonempty(self.state)

    def publish_view(self, name: str, columns: Sequence[str] | None = None) -> None:
        rows = self.result()
        (rows.select(*columns) if columns else rows).createOrReplaceTempView(name)

    def explain(self) -> str:
        c = H.classify(self.asked)
        return f"tree {self.tree}; simple: {self.tree.is_simple}; {c.guarantee}; output of the tree: {', '.join(self.query.out)}"
