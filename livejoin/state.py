"""The stored state of a join tree.

Each node has up to three multisets, none larger than a projection of one atom:
live - tuples over its variables that have partners in all of its subtree, with their number of derivations there;
up - live summed onto the variables shared with the parent;
guard - the product of the guard children alone (inner nodes with a fan-out child; else it equals live).

Stored are: live of the atoms and of the nodes that results are read from, dealt by the variables shared with the parent; up of all nodes, dealt by its variables; guard once for each set of variables that fan-out children share with the node, dealt by them. These dealings are the indexes: an update reads the buckets of the keys it touches. Live of any other node isn't needed for updates or results; it is computed from the children when asked for.

A multiset is stored as segments that add up, so an update appends and never rewrites. Segments of like size are folded together when they become many, so each row is rewritten a number of times that grows with the logarithm of the updates.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from functools import reduce

from pyspark.sql import DataFrame, SparkSession

from livejoin.jointree import JoinTree, Node
from livejoin.query import Atom, ConjunctiveQuery
from livejoin.store import FOLD, MemoryStore
from livejoin.zset import M, consolidate, measures, zjoin, zproject

LIVE, UP, GUARD = "live", "up", "guard"


def load_atom(spark: SparkSession, atom: Atom, tables: Mapping[str, DataFrame], query: ConjunctiveQuery, where: str | None = None) -> DataFrame:
    """Multiset of an atom: its SQL, with selections and unused columns pushed to the scan, without rows whose joining variables are null, with sums taken before anything is joined. where: a condition on the columns of its SQL, such as __key."""
    rows = spark.sql(atom.sql, **{t: tables[t] for t in atom.tables})
    if where:
        rows = rows.where(where)
    joining = [v for v in atom.vars if v not in query.private()]
    return leaf_zset(rows, atom).dropna(subset=joining) if joining else leaf_zset(rows, atom)


def leaf_zset(rows: DataFrame, atom: Atom) -> DataFrame:
    """Rows (variables, sums, optionally __m) as a multiset; a row's sums count as often as the row."""
    mult = M if M in rows.columns else f"1L AS {M}"
    given = rows.selectExpr(*atom.vars, mult, *[f"cast({s} AS bigint) * {M if M in rows.columns else '1L'} AS {s}" for s in atom.sums])
    return zproject(given, atom.vars)


class View:
    """A stored multiset: segments that add up, dealt by a key."""

    def __init__(self, store, label: str, key: Sequence[str], parts: Sequence[DataFrame]):
        self.store, self.label, self.key, self.parts = store, label, tuple(key), list(parts)

    def whole(self) -> DataFrame:
        return self.parts[0] if len(self.parts) == 1 else consolidate(reduce(DataFrame.unionByName, self.parts))

    def near(self, keys: DataFrame, on: Sequence[str], nullsafe=()) -> list[DataFrame]:
        """Of each segment the tuples whose values of `on` are among the keys."""
        return [self.store.near(p, keys, on, nullsafe) for p in self.parts]

    def add(self, part: DataFrame) -> None:
        """Appends a segment that was kept before."""
        self.parts.append(part)
        tier = self.store.tier(part)
        while len(same := [p for p in self.parts if self.store.tier(p) == tier]) > FOLD:
            whole = consolidate(reduce(DataFrame.unionByName, same))
            self.parts = [p for p in self.parts if all(p is not s for s in same)] + [self.store.folded(same, whole, self.label, self.key)]
            tier = self.store.tier(self.parts[-1])

    def copy(self) -> View:
        return View(self.store, self.label, self.key, self.parts)

    @property
    def measures(self) -> list[str]:
        return measures(self.parts[0])


class TreeState:
    def __init__(self, query: ConjunctiveQuery, tree: JoinTree, store=None):
        self.query, self.tree, self.store = query, tree, store or MemoryStore()
        self.views: dict[tuple[Node, str], View] = {}
        self.version = 0
        self.private = query.private()
        self.crown = set(tree.crown(query.out) or [])

    @classmethod
    def open(cls, query: ConjunctiveQuery, tree: JoinTree, store, version: int | None = None) -> TreeState:
        """The state that a FileStore holds, as of its latest version or the one given."""
        state = cls(query, tree, store)
        state.version = store.manifest(version)["version"]
        for node in tree.nodes:
            for kind, key in state.layout(node):
                name = state.label(node, kind)
                state.views[node, kind] = state.shared(node, kind) or View(store, name, key, store.segments(name, version))
        return state

    def layout(self, node: Node) -> list[tuple[str, tuple[str, ...]]]:
        """What is stored of a node: (kind, key by which it is dealt)."""
        kinds = [(LIVE, node.pvar)] if self.keeps_live(node) else []
        return [*kinds, (UP, node.pvar), *self.guard_kinds(node)]

    def keeps_live(self, node: Node) -> bool:
        return bool(node.atom) or node in self.crown or node is self.tree.root or self.same_up(node)

    def same_up(self, node: Node) -> bool:
        """Whether live and up are one table."""
        return set(node.pvar) == set(node.vars)

    def only_child(self, node: Node) -> Node | None:
        """The child of a node that has no other: its up is the node's live."""
        return node.children[0] if len(node.children) == 1 else None

    def shared(self, node: Node, kind: str) -> View | None:
        """The view of another name that this one is."""
        if kind == LIVE and (child := self.only_child(node)):
            return self.views[child, UP]
        return self.views[node, LIVE] if kind == UP and self.same_up(node) else None

    def distinct_views(self) -> dict[str, View]:
        """Views that are stored, each under one of its names."""
        return {v.label: v for v in {id(v): v for v in self.views.values()}.values()}

    def has_guard(self, node: Node) -> bool:
        """Whether the guard view differs from live and is stored."""
        return bool(node.children and node.fanout)

    def guard_kinds(self, node: Node) -> list[tuple[str, tuple[str, ...]]]:
        keys = dict.fromkeys(tuple(sorted(c.pvar)) for c in node.fanout)
        return [(f"{GUARD} by {','.join(k)}", k) for k in keys]

    def view(self, node: Node, kind: str) -> DataFrame:
        if kind == GUARD and not self.has_guard(node):
            kind = LIVE
        if kind == GUARD:
            kind = self.guard_kinds(node)[0][0]
        if (node, kind) not in self.views and kind == LIVE:
            return node_product(self, node, self.up)
        return self.views[node, kind].whole()

    def live(self, node: Node) -> DataFrame:
        return self.view(node, LIVE)

    def up(self, node: Node) -> DataFrame:
        return self.view(node, UP)

    def guard(self, node: Node) -> DataFrame:
        return self.view(node, GUARD)

    def label(self, node: Node, kind: str) -> str:
        return f"{self.tree.ids[node]}.{kind}"

    def add(self, node: Node, kind: str, delta: DataFrame) -> None:
        """Appends a segment that was kept before; a view of several names is given it under its own only."""
        if self.shared(node, kind) is None:
            self.views[node, kind].add(delta)

    def publish(self, batch_id=None) -> None:
        self.version += 1
        self.store.commit(self.version, batch_id, {self.label(n, k): v.parts for (n, k), v in self.views.items()})

    def copy(self) -> TreeState:
        """The state as it is now; later updates of either don't show in the other. No rows are copied."""
        other = TreeState(self.query, self.tree, self.store)
        held = {id(v): v.copy() for v in self.views.values()}
        other.views = {k: held[id(v)] for k, v in self.views.items()}
        other.version = self.version
        return other

    @property
    def n_views(self) -> int:
        """Multisets stored; one of several names, or dealt in several ways, counts once."""
        return len({label.split(" by ")[0] for label in self.distinct_views()})

    @property
    def n_indexes(self) -> int:
        """Dealings of stored multisets by a key."""
        return sum(bool(v.key) for v in self.distinct_views().values())

    def sizes(self) -> dict[str, int]:
        return {label: v.whole().count() for label, v in self.distinct_views().items()}

    def n_bytes(self) -> int:
        """Bytes of all segments of a state in files."""
        return sum(p._segment.size for v in self.distinct_views().values() for p in v.parts)


def node_product(state: TreeState, node: Node, up, only_guards: bool = False) -> DataFrame:
    """Product of the children's up views (up: child -> multiset), guards first."""
    guards = node.guards
    out = up(guards[0])
    for c in guards[1:]:
        out = zjoin(out, up(c), node.vars, state.private)
    for c in [] if only_guards else node.fanout:
        out = zjoin(out, up(c), c.pvar, state.private)
    return out.select(*node.vars, *[c for c in out.columns if c not in node.vars])


def build_state(query: ConjunctiveQuery, tree: JoinTree, leaves: Mapping[str, DataFrame], store=None) -> TreeState:
    """The state of a database, bottom-up. leaves: multiset of each atom. Tables that don't depend on each other are written side by side."""
    state = TreeState(query, tree, store)
    kept = state.store.keep_all([(leaves[n.atom.name], state.label(n, LIVE), n.pvar) for n in tree.leaves])
    live = dict(zip(tree.leaves, kept, strict=True))
    above = [n for n in tree.leaves if not state.same_up(n)]
    ups = dict(zip(above, state.store.keep_all([(zproject(live[n], n.pvar), state.label(n, UP), n.pvar) for n in above]), strict=True))
    for n in tree.leaves:
        state.views[n, LIVE] = View(state.store, state.label(n, LIVE), n.pvar, [live[n]])
        state.views[n, UP] = View(state.store, state.label(n, UP), n.pvar, [ups[n]]) if n in ups else state.views[n, LIVE]
    for node in tree.inner:
        if state.has_guard(node):
            product = node_product(state, node, state.up, True)
            for (kind, key), z in zip(state.guard_kinds(node), state.store.keep_all([(product, state.label(node, k), key) for k, key in state.guard_kinds(node)]), strict=True):
                state.views[node, kind] = View(state.store, state.label(node, kind), key, [z])
            rows = state.guard(node)
            for c in node.fanout:
                rows = zjoin(rows, state.up(c), c.pvar, state.private)
            rows = rows.select(*node.vars, *measures(rows))
        else:
            rows = node_product(state, node, state.up)
        if state.keeps_live(node):
            view = state.shared(node, LIVE) or View(state.store, state.label(node, LIVE), node.pvar, [state.store.keep(rows, state.label(node, LIVE), node.pvar)])
            state.views[node, LIVE], rows = view, view.whole()
        state.views[node, UP] = state.shared(node, UP) or View(state.store, state.label(node, UP), node.pvar, [state.store.keep(zproject(rows, node.pvar), state.label(node, UP), node.pvar)])
    state.publish()
    return state
