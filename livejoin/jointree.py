"""Join trees: atoms at the leaves, sets of variables inside, each inner node with a child that holds all its variables (a guard)."""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from livejoin.query import Atom, ConjunctiveQuery


@dataclass(eq=False)
class Node:
    vars: tuple[str, ...]
    atom: Atom | None = None
    children: list[Node] = field(default_factory=list)
    parent: Node | None = None

    @property
    def id(self) -> str:
        return self.atom.name if self.atom else f"[{','.join(self.vars)}]"

    @property
    def guards(self) -> list[Node]:
        return [c for c in self.children if set(self.vars) <= set(c.vars)]

    @property
    def fanout(self) -> list[Node]:
        """Children that lack a variable of this node."""
        return [c for c in self.children if not set(self.vars) <= set(c.vars)]

    @property
    def pvar(self) -> tuple[str, ...]:
        """Variables shared with the parent; none for the root."""
        return tuple(v for v in self.vars if v in self.parent.vars) if self.parent else ()


class JoinTree:
    def __init__(self, root: Node):
        self.root = root
        self.nodes: list[Node] = []
        self._link(root)
        seen: dict[str, int] = {}
        self.ids: dict[Node, str] = {}
        for n in self.nodes:
            k = seen[n.id] = seen.get(n.id, 0) + 1
            self.ids[n] = n.id if k == 1 else f"{n.id}#{k}"

    def _link(self, node: Node) -> None:
        for c in node.children:
            c.parent = node
            self._link(c)
        self.nodes.append(node)  # children before parents

    @property
    def leaves(self) -> list[Node]:
        return [n for n in self.nodes if n.atom]

    @property
    def inner(self) -> list[Node]:
        return [n for n in self.nodes if not n.atom]

    def leaf(self, atom: str) -> Node:
        return next(n for n in self.leaves if n.atom.name == atom)

    def path(self, atom: str) -> list[Node]:
        """From the atom's leaf to the root."""
        out, n = [], self.leaf(atom)
        while n:
            out.append(n)
            n = n.parent
        return out

    @property
    def is_simple(self) -> bool:
        """Each child is a guard."""
        return all(not n.fanout for n in self.inner)

    def crown(self, out: tuple[str, ...] | set[str]) -> list[Node] | None:
        """Nodes connected to the root that hold exactly the output variables; None if there are none. All output variables: the whole tree."""
        out = set(out)
        if out == {v for n in self.nodes for v in n.vars}:
            return list(self.nodes)
        if not set(self.root.vars) <= out:
            return None
        found, todo = [], [self.root]
        while todo:
            n = todo.pop()
            found.append(n)
            todo += [c for c in n.children if set(c.vars) <= out]
        return [n for n in self.nodes if n in found] if {v for n in found for v in n.vars} == out else None

    def __str__(self) -> str:
        def text(n: Node) -> str:
            mark = "!" if n.parent and n in n.parent.fanout else ""
            return n.id + mark + (f"{{{', '.join(map(text, n.children))}}}" if n.children else "")

        return text(self.root)


def parse_tree(text: str, query: ConjunctiveQuery) -> JoinTree:
    """From the notation of __str__: `[O]{[O,C]{orders, customer!}, lineitem}`. The marks are checked."""
    tokens = re.findall(r"\[[^\]]*\]|\w+|[{},!]", text)
    at = 0

    def node() -> tuple[Node, bool]:
        nonlocal at
        head = tokens[at]
        at += 1
        if head.startswith("["):
            n = Node(tuple(v.strip() for v in head[1:-1].split(",") if v.strip()))
        else:
            n = Node(query.atom(head).vars, query.atom(head))
        marked = at < len(tokens) and tokens[at] == "!"
        at += marked
        marks = []
        if at < len(tokens) and tokens[at] == "{":
            at += 1
            while True:
                child, mark = node()
                n.children.append(child)
                marks.append(mark)
                at += 1
                if tokens[at - 1] == "}":
                    break
        for c, mark in zip(n.children, marks, strict=True):
            if mark == (set(n.vars) <= set(c.vars)):
                raise ValueError(f"{c.id} under {n.id}: the mark ! belongs to children that lack a variable")
        return n, marked

    tree = JoinTree(node()[0])
    check_join_tree(tree, query)
    return tree


def check_decomposition(tree: JoinTree, query: ConjunctiveQuery) -> None:
    """Each node's variables lie in an atom, each atom is there once, and the nodes with a variable are connected."""
    names = sorted(n.atom.name for n in tree.leaves)
    if names != sorted(a.name for a in query.atoms):
        raise ValueError(f"atoms {names}")
    for n in tree.nodes:
        if not any(set(n.vars) <= set(a.vars) for a in query.atoms):
            raise ValueError(f"{n.id} is part of no atom")
    for v in query.vars:
        tops = [n for n in tree.nodes if v in n.vars and not (n.parent and v in n.parent.vars)]
        if len(tops) != 1:
            raise ValueError(f"nodes with {v} aren't connected")


def check_join_tree(tree: JoinTree, query: ConjunctiveQuery) -> None:
    """A decomposition with atoms at the leaves only and a guard at each inner node."""
    check_decomposition(tree, query)
    for n in tree.nodes:
        if n.atom and n.children:
            raise ValueError(f"atom {n.id} isn't a leaf")
        if not n.atom and not n.guards:
            raise ValueError(f"{n.id} has no guard")
