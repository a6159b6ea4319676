"""What can be said about a query from its variables alone: acyclicity, free-connexity, hierarchies, and trees for each class. All of it runs on the driver; queries are small whatever the data."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass
from itertools import combinations

from livejoin.jointree import JoinTree, Node, check_join_tree
from livejoin.query import Atom, ConjunctiveQuery

HEAD = "__head"


def _ears(edges: Mapping[str, frozenset[str]]) -> list[tuple[str, str | None]] | None:
    """Order in which edges can be removed, each with the edge that covers what it shares; None for a cyclic hypergraph."""
    left, order = dict(edges), []
    while left:
        for name in sorted(left, key=lambda n: (len(left[n]), n)):
            others = [k for k in left if k != name]
            shared = {v for v in left[name] if any(v in left[k] for k in others)}
            witness = next((k for k in sorted(others, key=lambda k: (-len(shared & left[k]), k == HEAD, k)) if shared <= left[k]), None)
            if witness is not None or not others:
                order.append((name, witness))
                del left[name]
                break
        else:
            return None
    return order


def _edges(query: ConjunctiveQuery) -> dict[str, frozenset[str]]:
    return {a.name: frozenset(a.vars) for a in query.atoms}


def is_acyclic(query: ConjunctiveQuery) -> bool:
    return _ears(_edges(query)) is not None


def is_free_connex(query: ConjunctiveQuery) -> bool:
    """Acyclic, and still so with an atom over the output variables added."""
    return is_acyclic(query) and _ears(_edges(query) | {HEAD: frozenset(query.out)}) is not None


def _at(query: ConjunctiveQuery) -> dict[str, frozenset[str]]:
    return {v: frozenset(a.name for a in query.atoms if v in a.vars) for v in query.vars}


def is_hierarchical(query: ConjunctiveQuery) -> bool:
    """The sets of atoms of two variables contain one another or share nothing."""
    at = _at(query)
    return all(at[x] <= at[y] or at[y] <= at[x] or not at[x] & at[y] for x, y in combinations(sorted(at), 2))


def is_q_hierarchical(query: ConjunctiveQuery) -> bool:
    """Hierarchical, and a variable above an output variable is one itself."""
    at, out = _at(query), set(query.out)
    return is_hierarchical(query) and not any(x in out and y not in out and at[x] < at[y] for x in at for y in at)


def classic_tree(query: ConjunctiveQuery, root: str | None = None) -> dict[str, str | None]:
    """A traditional join tree, each atom with its parent. Raises ValueError for cyclic queries."""
    order = _ears(_edges(query))
    if order is None:
        raise ValueError("the query is cyclic")
    parent = dict(order)
    if root is not None:  # turn the edges on the way from the new root
        at, above = root, None
        while at is not None:
            parent[at], above, at = above, at, parent[at]
    return parent


def generalize(query: ConjunctiveQuery, parent: Mapping[str, str | None]) -> JoinTree:
    """A traditional tree as one with atoms at the leaves: an inner atom becomes a set of its variables over itself and its children."""
    kids = {a.name: [c for c in parent if parent[c] == a.name] for a in query.atoms}

    def build(name: str) -> Node:
        atom = query.atom(name)
        return Node(atom.vars, None, [Node(atom.vars, atom), *map(build, kids[name])]) if kids[name] else Node(atom.vars, atom)

    tree = JoinTree(build(next(n for n in parent if parent[n] is None)))
    check_join_tree(tree, query)
    return tree


def compatible_tree(query: ConjunctiveQuery) -> JoinTree:
    """A tree whose top holds exactly the output variables. Raises ValueError unless the query is free-connex.

    The traditional tree of the query with an atom over its output is rooted at that atom. What a branch shares with the output becomes a node over the branch; those nodes, which form an acyclic hypergraph again, are put in a tree of their own.
    """
    order = _ears(_edges(query) | {HEAD: frozenset(query.out)}) if is_acyclic(query) else None
    if order is None:
        raise ValueError("the query isn't free-connex")
    parent = dict(order)
    at, above = HEAD, None
    while at is not None:
        parent[at], above, at = above, at, parent[at]
    kids = {n: sorted(c for c in parent if parent[c] == n) for n in parent}
    out = set(query.out)

    def branch(name: str) -> Node:
        atom = query.atom(name)
        return Node(atom.vars, None, [Node(atom.vars, atom), *map(branch, kids[name])]) if kids[name] else Node(atom.vars, atom)

    tops: dict[tuple[str, ...], list[Node]] = {}
    for c in kids[HEAD]:
        shared = tuple(v for v in query.atom(c).vars if v in out)
        tops.setdefault(tuple(sorted(shared)), []).append(branch(c))
    nodes = {k: Node(k, None, v) for k, v in tops.items()}
    sub = _ears({str(k): frozenset(k) for k in nodes})
    if sub is None:
        raise ValueError("the query isn't free-connex")
    named = {str(k): n for k, n in nodes.items()}
    root = None
    for name, witness in sub:
        if witness is None:
            root = named[name]
        else:
            named[witness].children.append(named[name])
    tree = JoinTree(_without_doubles(root))
    check_join_tree(tree, query)
    if tree.crown(query.out) is None:
        raise ValueError("no top with exactly the output variables")
    return tree


def _without_doubles(node: Node) -> Node:
    """A node over one child with the same variables is that child."""
    node.children = [_without_doubles(c) for c in node.children]
    if node.atom is None and len(node.children) == 1 and set(node.children[0].vars) == set(node.vars):
        return node.children[0]
    return node


def simple_tree(query: ConjunctiveQuery) -> JoinTree:
    """For q-hierarchical queries a tree in which each child holds its parent's variables, and whose top holds the output variables.

    Variables of the same atoms form a class, output variables first; classes are ordered by containment. A node's variables are all classes down to it, atoms hang where their last class is.
    """
    if not is_q_hierarchical(query):
        raise ValueError("the query isn't q-hierarchical")
    at, out = _at(query), set(query.out)
    classes: dict[tuple[frozenset[str], bool], list[str]] = {}
    for v in sorted(query.vars):
        classes.setdefault((at[v], v not in out), []).append(v)
    steps = sorted(classes, key=lambda c: (-len(c[0]), c[1], sorted(c[0])))

    def grow(atoms: frozenset[str], prefix: tuple[str, ...], done: frozenset) -> Node:
        """The node for atoms that all hold the prefix."""
        own = [s for s in steps if s not in done and s[0] == atoms]
        if own:
            return nest(atoms, prefix + tuple(classes[own[0]]), done | {own[0]})
        return nest(atoms, prefix, done)

    def nest(atoms: frozenset[str], vars: tuple[str, ...], done: frozenset) -> Node:
        more = [s for s in steps if s not in done and s[0] <= atoms]
        if len(atoms) == 1 and not more:
            atom = query.atom(next(iter(atoms)))
            return Node(atom.vars, atom)
        node, left = Node(vars), set(atoms)
        for s in more:
            if s[0] <= left:
                left -= s[0]
                node.children.append(grow(s[0], vars, done))
        node.children += [Node(query.atom(n).vars, query.atom(n)) for n in sorted(left)]
        return node

    root = _without_doubles(grow(frozenset(a.name for a in query.atoms), (), frozenset()))
    if not set(root.vars) <= out:
        root = Node((), None, [root])
    tree = JoinTree(root)
    check_join_tree(tree, query)
    return tree


def all_trees(query: ConjunctiveQuery) -> list[JoinTree]:
    """Candidates: each rooting of the traditional tree, the compatible and the simple tree where there are any; only those that fit the output."""
    found = {}
    makers = [lambda r=r: generalize(query, classic_tree(query, r)) for r in sorted(a.name for a in query.atoms)] + [lambda: compatible_tree(query), lambda: simple_tree(query)]
    for make in makers:
        try:
            tree = make()
        except ValueError:
            continue
        if tree.crown(query.out) is not None:
            found.setdefault(str(tree), tree)
    return list(found.values())


def free_connex_cover(query: ConjunctiveQuery, distinct: Mapping[str, float] | None = None) -> ConjunctiveQuery:
    """The query with the fewest variables added to its output that make it free-connex; of equals those with the least product of distinct values."""
    if not is_acyclic(query):
        raise ValueError("the query is cyclic")
    rest = sorted(query.vars - set(query.out))
    weight = lambda vs: (len(vs), _product((distinct or {}).get(v, 1.0) for v in vs), vs)
    for n in range(len(rest) + 1):
        fits = [vs for vs in combinations(rest, n) if is_free_connex(ConjunctiveQuery(query.atoms, (*query.out, *vs)))]
        if fits:
            return ConjunctiveQuery(query.atoms, (*query.out, *min(fits, key=weight)))
    raise AssertionError("a join query is always free-connex")


def _product(xs) -> float:
    out = 1.0
    for x in xs:
        out *= x
    return out


@dataclass(frozen=True)
class Statistics:
    """Rows of each atom, distinct values of each atom's variables, and each atom's share of the updates."""

    rows: Mapping[str, float]
    distinct: Mapping[tuple[str, str], float]
    rates: Mapping[str, float]


def tree_cost(tree: JoinTree, stats: Statistics) -> tuple[float, float]:
    """Expected tuples touched by one update tuple, with a little for each node and each change of partitioning on the way; and the share of update tuples handled in constant time."""
    total, constant = 0.0, 0.0
    rates = sum(stats.rates.values()) or 1.0

    def size(node: Node) -> float:
        return min(_product(_ndv(v, stats) for v in node.vars), *(stats.rows[leaf.atom.name] for leaf in _leaves(node) if set(node.vars) <= set(leaf.vars)), float("inf"))

    for leaf in tree.leaves:
        touched, cost, fan = 1.0, 1.0, False
        for node in tree.path(leaf.atom.name)[:-1]:
            up = node.parent
            if node in up.fanout:
                rows = size(up)
                touched = min(rows, touched * max(1.0, rows / max(1.0, _product(_ndv(v, stats) for v in node.pvar))))
                fan = True
            cost += touched + 0.01 + 0.05 * (set(node.pvar) != set(up.pvar))
        share = stats.rates.get(leaf.atom.name, 0.0) / rates
        total += share * cost
        constant += share * (not fan)
    return total, constant


def _leaves(node: Node) -> list[Node]:
    return [node] if node.atom else [x for c in node.children for x in _leaves(c)]


def _ndv(var: str, stats: Statistics) -> float:
    return max([1.0, *(n for (_, v), n in stats.distinct.items() if v == var)])


def best_tree(query: ConjunctiveQuery, stats: Statistics) -> JoinTree:
    trees = all_trees(query)
    if not trees:
        raise ValueError("no tree fits the output; take the free-connex cover first")
    return min(trees, key=lambda t: (tree_cost(t, stats)[0], str(t)))


@dataclass(frozen=True)
class Classification:
    acyclic: bool
    free_connex: bool
    hierarchical: bool
    q_hierarchical: bool

    @property
    def guarantee(self) -> str:
        """What maintenance can promise; the negative halves rest on the usual hypotheses on Boolean matrices and on online matrix-vector products, for queries that use no table twice."""
        if self.q_hierarchical:
            return "linear in the update, constant delay"
        if self.free_connex:
            return "linear in database and update, constant delay"
        return "cover by a free-connex query" if self.acyclic else "recompute"


def classify(query: ConjunctiveQuery) -> Classification:
    return Classification(is_acyclic(query), is_free_connex(query), is_hierarchical(query), is_q_hierarchical(query))


def join_query(atoms: Mapping[str, str], out: str | None = None) -> ConjunctiveQuery:
    """From names and letters, for tests and reports: join_query({"R": "xyz", "S": "xyu"}, "xy")."""
    made = tuple(Atom(n, tuple(v), "") for n, v in atoms.items())
    return ConjunctiveQuery(made, tuple(out) if out is not None else tuple(sorted({v for a in made for v in a.vars})))
