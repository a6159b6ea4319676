import random
from itertools import product

import pytest

from livejoin import hypergraph as H
from livejoin.jointree import JoinTree, Node, check_join_tree, parse_tree

RUN = {"R": "xyz", "S": "xyu", "T": "yvw", "U": "yvp"}


def random_query(rng):
    names = "abcdef"[: rng.randint(2, 6)]
    atoms = {f"A{k}": "".join(sorted(rng.sample(names, rng.randint(1, min(3, len(names)))))) for k in range(rng.randint(1, 5))}
    used = sorted(set("".join(atoms.values())))
    return H.join_query(atoms, "".join(sorted(rng.sample(used, rng.randint(0, len(used))))))


def test_worked_example():
    q = H.join_query(RUN)
    assert H.is_q_hierarchical(q) and H.is_q_hierarchical(H.join_query(RUN, "xy"))
    u = H.join_query(RUN, "u")
    assert not H.is_q_hierarchical(u) and H.is_free_connex(u)
    plain = parse_tree("[y]{[x,y]{R, S}, [y,v]{T, U}}", q)
    assert plain.is_simple and plain.leaf("S").pvar == ("x", "y")
    other = parse_tree("[y]{[x,y,z]{R, S!}, [y,v]{T, U}}", q)
    assert not other.is_simple and [n.id for n in other.crown("yvxz")] == ["R", "[x,y,z]", "[y,v]", "[y]"]
    assert other.crown("yu") is None


def test_cyclic():
    triangle = H.join_query({"R": "xy", "S": "yz", "T": "xz"})
    assert not H.is_acyclic(triangle)
    with pytest.raises(ValueError, match="cyclic"):
        H.classic_tree(triangle)


def test_random_queries():
    rng = random.Random(4)
    for _ in range(3000):
        q = random_query(rng)
        if H.is_acyclic(q):
            for a in q.atoms:
                check_join_tree(H.generalize(q, H.classic_tree(q, a.name)), q)
            cover = H.free_connex_cover(q)
            assert H.is_free_connex(cover) and set(q.out) <= set(cover.out)
            assert cover == q or not H.is_free_connex(q)
        if H.is_free_connex(q):
            assert H.compatible_tree(q).crown(q.out) is not None
        else:
            with pytest.raises(ValueError):
                H.compatible_tree(q)
        if H.is_q_hierarchical(q):
            assert H.is_free_connex(q)
            tree = H.simple_tree(q)
            assert tree.is_simple and tree.crown(q.out) is not None
        for tree in H.all_trees(q):
            assert not (tree.is_simple and tree.crown(q.out) is not None) or H.is_q_hierarchical(q)


def test_partial_edges_are_needed():
    """No tree made of atoms alone is simple for the four-atom query."""
    q = H.join_query(RUN)
    names = [a.name for a in q.atoms]
    for parents in product([None, *names], repeat=4):
        up = dict(zip(names, parents))
        if list(up.values()).count(None) != 1 or any(k == v for k, v in up.items()):
            continue
        root = next(k for k in up if up[k] is None)
        seen, todo = set(), [root]
        while todo:
            n = todo.pop()
            seen.add(n)
            todo += [c for c in up if up[c] == n and c not in seen]
        if len(seen) == 4:
            try:
                tree = H.generalize(q, up)
            except ValueError:
                continue
            assert not tree.is_simple
    assert H.simple_tree(q).is_simple


def test_cost_prefers_the_simple_tree():
    q = H.join_query(RUN)
    stats = H.Statistics({n: 1e8 for n in RUN}, {(n, v): 1e3 for n, vs in RUN.items() for v in vs}, {n: 1.0 for n in RUN})
    simple = parse_tree("[y]{[x,y]{R, S}, [y,v]{T, U}}", q)
    other = parse_tree("[y]{[x,y,z]{R, S!}, [y,v]{T, U}}", q)
    assert H.tree_cost(simple, stats)[0] < H.tree_cost(other, stats)[0]
    assert H.tree_cost(simple, stats)[1] == 1 and H.tree_cost(other, stats)[1] == 0.75
    assert H.best_tree(q, stats).is_simple


def test_bad_trees():
    q = H.join_query({"R": "xy", "S": "yz"})
    with pytest.raises(ValueError):
        parse_tree("[x,z]{R, S}", q)
    with pytest.raises(ValueError):
        parse_tree("[x]{R, S!}", q)
    with pytest.raises(ValueError):
        check_join_tree(JoinTree(Node(("x", "y"), q.atom("R"), [Node(("y", "z"), q.atom("S"))])), q)
