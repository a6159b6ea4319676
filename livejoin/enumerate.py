"""Reading results from a state: all of it, the first k, single tuples, counts, and changes."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.jointree import Node
from livejoin.maintain import DeltaState, apply_update, split_update
from livejoin.state import LIVE, TreeState
from livejoin.static import PAIRS, spread_join
from livejoin.store import FileStore
from livejoin.zset import M, consolidate, measures, variables, zantijoin, zjoin, zsemijoin, zsub


def _crown(state: TreeState) -> set[Node]:
    crown = state.tree.crown(state.query.out)
    if crown is None:
        raise ValueError("the tree has no top with exactly the output variables")
    return set(crown)


def _unnumbered(z: DataFrame) -> DataFrame:
    """Tuples as rows that count once: the multiplicity comes from the nodes below."""
    return z.select(*variables(z), *[F.lit(1).cast("long").alias(c) for c in measures(z)])


def _read(state: TreeState, live, up, limit: int | None = None, crown: set[Node] | None = None, out: Sequence[str] | None = None) -> DataFrame:
    """Joins the crown top-down, each node by the variables it shares with its parent. Every tuple of a view has partners in all views below, so no row that is read is in vain, and a limit may be taken after each join."""
    crown = _crown(state) if crown is None else crown
    cut = lambda df: df.limit(limit) if limit is not None else df

    def grow(rows: DataFrame, node: Node) -> DataFrame:
        for c in node.children:
            inside = c in crown
            below = inside and any(x in crown for x in c.children)
            view = live(c) if inside else up(c)
            rows = cut(zjoin(rows, _unnumbered(view) if below else view, c.pvar, state.private))
            if below:
                rows = grow(rows, c)
        return rows

    root = state.tree.root
    top = cut(live(root))
    has_children = any(c in crown for c in root.children)
    rows = grow(_unnumbered(top), root) if has_children else top
    return rows.select(*(state.query.out if out is None else out), *measures(rows))


def _read_whole(state: TreeState, live=None, up=None) -> DataFrame:
    """Joins the crown bottom-up: a child's subtree is joined before it meets its parent, so rows that a parent's other children multiply aren't dealt again by a deeper key. Views are cut to their parent's keys first, so here too no row is in vain. How many rows of a subtree a key has is known from the up views, whose derivations are no fewer."""
    crown, root = _crown(state), state.tree.root
    spread = isinstance(state.store, FileStore)
    live, up = live or state.live, up or state.up

    def subtree(view: DataFrame, node: Node) -> DataFrame:
        one = F.lit(1).cast("long")
        rows, size = _unnumbered(view), view.select(*node.vars, one.alias(M))
        for c in node.children:
            part = live(c) if c in crown else up(c)
            if c in crown and any(x in crown for x in c.children):
                part = subtree(zsemijoin(part, view, c.pvar, state.private), c)
            below = up(c).select(*c.pvar, (F.abs(M) if c in crown else one).alias(M))
            rows = spread_join(rows, part, c.pvar, state.private, (size, below)) if spread else zjoin(rows, part, c.pvar, state.private)
            size = zjoin(size, below, c.pvar, state.private)
        return rows

    rows = subtree(live(root), root) if any(c in crown for c in root.children) else live(root)
    return rows.select(*state.query.out, *measures(rows))


def enumerate_result(state: TreeState, limit: int | None = None) -> DataFrame:
    """The result, one row for each tuple with its multiplicity. limit: so many tuples, whichever."""
    return _read_whole(state) if limit is None else _read(state, state.live, state.up, limit)


def result_count(state: TreeState) -> DataFrame:
    """Number of derivations: the one row stored above the root. Without projection, the size of the result as a bag."""
    top = state.up(state.tree.root)
    return top.agg(F.coalesce(F.sum(M), F.lit(0)).cast("long").alias("n"))


def is_nonempty(state: TreeState) -> bool:
    return bool(state.live(state.tree.root).limit(1).count())


def lookup(state: TreeState, tuples: DataFrame) -> DataFrame:
    """Multiplicity of each given tuple over the output, 0 for those not in the result: one probe for each lowest crown node and each child left out, whatever the result's size."""
    crown = _crown(state)
    probes = [(n, state.live(n), n.vars) for n in crown if not any(c in crown for c in n.children)]
    probes += [(c, state.up(c), c.pvar) for n in crown if any(x in crown for x in n.children) for c in n.children if c not in crown]
    out, found = tuples.withColumn(M, F.lit(1).cast("long")), 0
    for k, (_, view, on) in enumerate(probes):
        part = view.select(*[F.col(v).alias(f"__k_{v}") for v in on], F.col(M).alias(f"__f{k}"))
        tests = [F.col(v).eqNullSafe(F.col(f"__k_{v}")) if v in state.private else F.col(v) == F.col(f"__k_{v}") for v in on]
        out = out.join(part, reduce(lambda a, b: a & b, tests), "left") if tests else out.crossJoin(part.agg(F.coalesce(F.sum(f"__f{k}"), F.lit(0)).alias(f"__f{k}")))
        out = out.withColumn(M, F.col(M) * F.coalesce(f"__f{k}", F.lit(0))).drop(f"__f{k}", *[f"__k_{v}" for v in on])
        found += 1
    return out.select(*tuples.columns, M)


def enumerate_delta(delta: DeltaState) -> DataFrame:
    """Change of the result by an update of one atom and one sign: changed views on the way from the atom to the root, old ones elsewhere.

    Such changes don't cancel below, so each row read belongs to the output. For other updates use enumerate_delta_batch. A change of many rows is read as a whole result is.
    """
    before = delta.before
    live = lambda n: delta.live[n] if n in delta.live else before.live(n)
    up = lambda n: delta.up[n] if n in delta.up else before.up(n)
    if before.tree.root not in delta.live:
        return enumerate_result(before, 0)
    return _read_whole(before, live, up) if change_size(delta) > PAIRS else _read(before, live, up)


def change_size(delta: DeltaState) -> int:
    """Derivations that the result won or lost by such an update, from the root's view: its change has no more rows."""
    root = delta.before.tree.root
    if root not in delta.live:
        return 0
    if "_size" not in delta.__dict__:
        delta._size = int(delta.live[root].agg(F.sum(F.abs(M))).first()[0] or 0)
    return delta._size


def enumerate_delta_batch(state: TreeState, update: Mapping[str, DataFrame], validate: bool = True, batch_id: str | tuple[str, int] | None = None) -> tuple[TreeState, DataFrame]:
    """State after any update, and the change of the result. The update is taken in steps of one atom and one sign; each step's change is exact because the query is linear in that atom, and the steps' changes add up. The steps are published as one version; a batch id that the store knows changes nothing."""
    if state.store.knows(batch_id):
        return state, enumerate_result(state, 0)
    changes, rows = [enumerate_result(state, 0)], 0
    for step in split_update(update):
        state, delta = apply_update(state, step, validate=validate, publish=False)
        changes.append(enumerate_delta(delta))
        rows += change_size(delta)
    state.publish(batch_id)
    return state, consolidate(reduce(DataFrame.unionByName, changes), rows)


def group_from_crown(state: TreeState, group: Sequence[str]) -> DataFrame:
    """Grouped sums read from the tree: if some nodes connected to the root hold exactly the group's variables, from those and the sums of what hangs below them; the root's view alone if the group is its variables. Else the result is enumerated and summed."""
    crown = state.tree.crown(group)
    if crown is not None and all(state.keeps_live(n) for n in crown):
        return _read(state, state.live, state.up, crown=set(crown), out=group)
    rows = enumerate_result(state)
    return consolidate(rows.select(*group, *measures(rows)))


def dangling(state: TreeState, atom: str, live=None) -> DataFrame:
    """Tuples of an atom without partners in the rest of the query, for an outer join that keeps them. The atom must be a child of the root and hold its variables. live: the root's view, if another than the state's."""
    leaf, root = state.tree.leaf(atom), state.tree.root
    if leaf not in root.guards:
        raise ValueError(f"{atom} isn't a guard of the root")
    return zantijoin(state.live(leaf), state.live(root) if live is None else live, root.vars, state.private)


def enumerate_left_outer(state: TreeState, atom: str) -> DataFrame:
    """The result of the left outer join that keeps all tuples of an atom: the inner result, and the dangling tuples with nulls for what other atoms would give."""
    rows = enumerate_result(state)
    alone = dangling(state, atom)
    return rows.unionByName(alone.select(*[F.col(c) if c in alone.columns else F.lit(None).cast(rows.schema[c].dataType).alias(c) for c in rows.columns]))


def dangling_delta(delta: DeltaState, after: TreeState, atom: str) -> DataFrame:
    """Change of the dangling tuples by an update: only tuples whose root key changed, or that changed themselves, are looked at."""
    before, root, leaf = delta.before, after.tree.root, after.tree.leaf(atom)
    keys = [delta.live[n].select(*root.vars) for n in (root, leaf) if n in delta.live]
    if not keys:
        return after.live(leaf).limit(0)
    keys = after.store.keep(reduce(DataFrame.unionByName, keys).distinct(), "dangling.keys", root.vars)

    def near(state: TreeState) -> DataFrame:
        mine, tops = (reduce(DataFrame.unionByName, state.views[n, LIVE].near(keys, root.vars, state.private)) if set(n.pvar) == set(root.vars) else zsemijoin(state.live(n), keys, root.vars, state.private) for n in (leaf, root))
        return zantijoin(consolidate(mine), consolidate(tops), root.vars, state.private)

    return zsub(near(after), near(before))
