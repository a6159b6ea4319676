"""Updates: signed changes of the atoms go bottom-up through the tree; only keys they touch are read."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.jointree import Node
from livejoin.state import LIVE, UP, TreeState, leaf_zset
from livejoin.store import known_empty
from livejoin.zset import M, consolidate, measures, negate, nonzero, zadd, zjoin, zproject


class NegativeMultiplicity(ValueError):
    """An update would take out more than there is."""


@dataclass
class DeltaState:
    """One update: the state before it and what it changed, by node."""

    before: TreeState
    live: dict[Node, DataFrame] = field(default_factory=dict)
    up: dict[Node, DataFrame] = field(default_factory=dict)
    guard: dict[Node, DataFrame] = field(default_factory=dict)
    touched: dict[Node, DataFrame] = field(default_factory=dict)

    def touched_counts(self) -> dict[str, int]:
        return {self.before.tree.ids[n]: df.count() for n, df in self.touched.items()}


def delta_atom(state: TreeState, node: Node, rows: DataFrame) -> DataFrame:
    """Changes of one atom, consolidated, without rows that can't join."""
    joining = [v for v in node.atom.vars if v not in state.private]
    z = leaf_zset(rows, node.atom) if not set(measures(rows)) >= {M, *node.atom.sums} else zproject(rows, node.atom.vars)
    return z.dropna(subset=joining) if joining else z


def validate_update(state: TreeState, node: Node, delta: DataFrame) -> None:
    """Raises NegativeMultiplicity if a tuple of the atom would count less than 0. Reads the buckets of the deleted keys only."""
    taken = delta.where(F.col(M) < 0).select(*node.vars, M)
    if taken.isEmpty():
        return
    keys = taken.select(*node.pvar).distinct() if node.pvar else taken.select(F.lit(1).alias("__any")).limit(1)
    old = reduce(DataFrame.unionByName, [p.select(*node.vars, M) for p in state.views[node, LIVE].near(keys, node.pvar, state.private)])
    bad = consolidate(old.unionByName(taken)).where(F.col(M) < 0).limit(1).collect()
    if bad:
        raise NegativeMultiplicity(f"{node.atom.name}: {bad[0].asDict()}")


def touched_keys(state: TreeState, node: Node, deltas: Mapping[Node, DataFrame]) -> DataFrame:
    """Tuples over the node's variables whose product may change: keys of changed guards, and old or new guard tuples that a changed fan-out child reaches, read from the guard's buckets for that child."""
    found = [deltas[c].select(*node.vars) for c in node.guards if c in deltas]
    if len(found) == 1 and not any(c in deltas for c in node.fanout):
        guard = next(c for c in node.guards if c in deltas)
        found[0]._segment = getattr(deltas[guard], "_segment", None)
        return found[0]
    kinds = {key: kind for kind, key in state.guard_kinds(node)}
    for c in node.fanout:
        if c in deltas:
            reach = state.views[node, kinds[tuple(sorted(c.pvar))]].near(deltas[c], c.pvar, state.private)
            found += [r.select(*node.vars) for r in reach]
    return state.store.keep(reduce(DataFrame.unionByName, found).distinct(), f"{state.tree.ids[node]}.touched", node.vars)


def delta_inner(state: TreeState, node: Node, deltas: Mapping[Node, DataFrame], mode: str = "touched") -> tuple[DataFrame, DataFrame, DataFrame | None]:
    """(touched keys, change of live, change of guard or None if no guard child changed).

    mode 'touched': old and new products at the touched keys, side by side in one chain of joins, subtracted. mode 'telescope': one term for each changed child, with new views before it and old ones after.
    """
    touched = touched_keys(state, node, deltas)
    guards_change = state.has_guard(node) and any(c in deltas for c in node.guards)
    if mode == "telescope":
        new = lambda c: zadd(state.up(c), deltas[c]) if c in deltas else state.up(c)
        return touched, _telescope(state, node, deltas, new, False), _telescope(state, node, deltas, new, True) if guards_change else None
    names = list(dict.fromkeys(m for c in node.children for m in state.views[c, UP].measures))
    rows = None
    for c in [*node.guards, *node.fanout]:
        view = _old_and_new(state, c, touched, deltas.get(c), names)
        keys = view.select(*[F.col(v).alias(f"__r_{v}") for v in c.pvar], *[F.col(f"{w}{m}").alias(f"__r{w}{m}") for m in names for w in ("old", "new")])
        if rows is None:
            rows = view.select(*node.vars, *[F.col(f"{w}{m}") for m in names for w in ("old", "new")], *[F.col(f"{w}{m}").alias(f"g{w}{m}") for m in names for w in ("old", "new")])
            continue
        test = None
        for v in c.pvar:
            t = F.col(v).eqNullSafe(F.col(f"__r_{v}")) if v in state.private else F.col(v) == F.col(f"__r_{v}")
            test = t if test is None else test & t
        guard = c in node.guards
        rows = rows.join(keys, test if test is not None else F.lit(True), "inner" if guard else "left")
        found = lambda w, m: F.coalesce(F.col(f"__r{w}{m}"), F.lit(0))
        rows = rows.select(*node.vars, *[(F.col(f"{w}{m}") * found(w, m)).alias(f"{w}{m}") for m in names for w in ("old", "new")], *[(F.col(f"g{w}{m}") * found(w, m) if guard else F.col(f"g{w}{m}")).alias(f"g{w}{m}") for m in names for w in ("old", "new")])
    if guards_change:
        rows = state.store.keep(rows, f"{state.tree.ids[node]}.products")
    change = lambda p, sums: nonzero(rows.select(*node.vars, *[(F.col(f"{p}new{m}") - F.col(f"{p}old{m}")).alias(m) for m in sums]))
    return touched, change("", names), change("g", state.views[node, state.guard_kinds(node)[0][0]].measures) if guards_change else None


def _old_and_new(state: TreeState, child: Node, touched: DataFrame, delta: DataFrame | None, names: list[str]) -> DataFrame:
    """A child's values at touched keys before and after, in one pass over its segments: only the touched keys' buckets of a segment are read, and the small side is what is broadcast or shuffled against it."""
    have = state.views[child, UP].measures
    value = lambda m: F.col(m) if m in have else F.col(M)
    both = lambda z, old: z.select(*child.pvar, *[(value(m) if w == "new" or old else F.lit(0).cast("long")).alias(f"{w}{m}") for m in names for w in ("old", "new")])
    keys = touched.select(*child.pvar).distinct() if set(child.pvar) != set(touched.columns) else touched
    parts = [both(z, True) for z in state.views[child, UP].near(keys, child.pvar, state.private)]
    if delta is not None:
        parts.append(both(delta, False))
    if len(parts) == 1:
        return parts[0]
    rows = reduce(DataFrame.unionByName, parts)
    sums = [F.sum(f"{w}{m}").alias(f"{w}{m}") for m in names for w in ("old", "new")]
    return rows.groupBy(*child.pvar).agg(*sums) if child.pvar else rows.agg(*sums)


def _telescope(state: TreeState, node: Node, deltas: Mapping[Node, DataFrame], new, only_guards: bool) -> DataFrame:
    children = node.guards + ([] if only_guards else node.fanout)
    total = None
    for c in [x for x in children if x in deltas]:
        at = children.index(c)
        # The changed factor comes first, so all others are read at its keys only.
        term = deltas[c]
        for k, other in sorted(enumerate(children), key=lambda x: x[1] not in node.guards):
            if other is not c:
                view = new(other) if k < at else state.up(other)
                on = [v for v in view.columns if v in term.columns and v not in measures(view)]
                term = zjoin(term, view, on, state.private)
        term = zproject(term, node.vars)
        total = term if total is None else zadd(total, term)
    return total


def apply_update(state: TreeState, update: Mapping[str, DataFrame], batch_id: str | tuple[str, int] | None = None, validate: bool = True, mode: str = "touched", publish: bool = True) -> tuple[TreeState, DeltaState]:
    """The state after an update and what changed. update: signed rows (variables, __m, sums) of each changed atom. publish: makes it the next version; else the caller does, after further steps.

    All changes are computed from the state as it was and kept before any is added. A batch id that the store knows is passed over. Nodes without a changed descendant aren't read.
    """
    delta, store = DeltaState(state.copy()), state.store
    if store.knows(batch_id):
        return state, delta
    added: list[tuple[Node, str, DataFrame]] = []
    leaves = [n for n in state.tree.leaves if n.atom.name in update]
    changes = store.keep_all([(delta_atom(state, n, update[n.atom.name]), f"{state.label(n, LIVE)}.delta", n.pvar) for n in leaves])
    for node, change in zip(leaves, changes, strict=True):
        if known_empty(change):
            continue
        if validate:
            validate_update(state, node, change)
        delta.live[node], delta.touched[node] = change, change.select(*node.vars)
        delta.up[node] = change if state.same_up(node) else store.keep(zproject(change, node.pvar), f"{state.label(node, UP)}.delta", node.pvar)
        added += [(node, LIVE, change), (node, UP, delta.up[node])]
    for node in state.tree.inner:
        deltas = {c: delta.up[c] for c in node.children if c in delta.up and not known_empty(delta.up[c])}
        if not deltas:
            continue
        if only := state.only_child(node):
            delta.touched[node], change, guard_change = delta.up[only].select(*node.vars), delta.up[only], None
        else:
            delta.touched[node], change, guard_change = delta_inner(state, node, deltas, mode)
        wanted = [(LIVE, node.pvar, change)] if state.keeps_live(node) and not only else []
        wanted += [] if state.same_up(node) else [(UP, node.pvar, zproject(change, node.pvar))]
        wanted += [(kind, key, guard_change) for kind, key in state.guard_kinds(node)] if guard_change is not None else []
        kept = dict(zip([w[0] for w in wanted], store.keep_all([(z, f"{state.label(node, kind)}.delta", key) for kind, key, z in wanted]), strict=True))
        delta.live[node] = kept.get(LIVE, change)
        delta.up[node] = kept.get(UP, delta.live[node])
        if guard_change is not None:
            delta.guard[node] = kept[state.guard_kinds(node)[0][0]]
        added += [(node, kind, z) for kind, z in kept.items() if not known_empty(z)]
    after = state.copy()
    for node, kind, change in added:
        after.add(node, kind, change)
    if publish:
        after.publish(batch_id)
    return after, delta


def split_update(update: Mapping[str, DataFrame]) -> list[dict[str, DataFrame]]:
    """An update as steps of one atom and one sign each, taken out first. Within such a step nothing cancels."""
    steps = []
    for sign in (-1, 1):
        for name, rows in update.items():
            z = consolidate(rows)
            steps.append({name: z.where(F.col(M) * sign > 0)})
    return steps


def inverse(update: Mapping[str, DataFrame]) -> dict[str, DataFrame]:
    return {k: negate(v) for k, v in update.items()}
