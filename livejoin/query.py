"""Queries as data: atoms, conjunctive queries and aggregate queries."""

from __future__ import annotations

import re
from dataclasses import dataclass, field


@dataclass(frozen=True)
class Atom:
    """A use of a table: SQL that yields one column for each variable, sums `__s_*` (whole numbers, one for each row) and optionally `__key`, a whole number by which streams deal rows out.

    Tables are named in braces: `SELECT l_orderkey AS O FROM {lineitem}`. The same text, with plain names, runs in other SQL engines. Selections on one atom belong in its SQL, so they reach the scan.
    """

    name: str
    vars: tuple[str, ...]
    sql: str
    sums: tuple[str, ...] = ()

    @property
    def tables(self) -> list[str]:
        return sorted(set(re.findall(r"\{(\w+)\}", self.sql)))

    def plain_sql(self) -> str:
        return re.sub(r"\{(\w+)\}", r"\1", self.sql)


@dataclass(frozen=True)
class ConjunctiveQuery:
    """A projection of the natural join of its atoms; a join query if nothing is projected away."""

    atoms: tuple[Atom, ...]
    out: tuple[str, ...]

    def __post_init__(self):
        if missing := set(self.out) - self.vars:
            raise ValueError(f"output variables in no atom: {sorted(missing)}")
        if len({a.name for a in self.atoms}) < len(self.atoms):
            raise ValueError("atoms need names of their own, also those of one table")

    @property
    def vars(self) -> set[str]:
        return {v for a in self.atoms for v in a.vars}

    @property
    def is_join_query(self) -> bool:
        return set(self.out) == self.vars

    def atom(self, name: str) -> Atom:
        return next(a for a in self.atoms if a.name == name)

    def private(self) -> set[str]:
        """Variables of one atom only. They never join two atoms, so null is a value of theirs like any other."""
        return {v for v in self.vars if sum(v in a.vars for a in self.atoms) == 1}


@dataclass(frozen=True)
class AggregateQuery:
    """Grouped sums over a conjunctive query. aggs: alias -> SQL over `__m` (the number of joined rows) and the sums `__s_*`, applied when the array is read, so averages and constant multiples need no state of their own."""

    cq: ConjunctiveQuery
    group: tuple[str, ...]
    aggs: dict[str, str] = field(default_factory=dict)
    having: str | None = None


def from_sql(text: str) -> tuple[list[tuple[str, str]], list[tuple[str, str]], list[str], list[str]]:
    """A restricted SELECT (tables, equalities, filters on one table, GROUP BY) as (tables with aliases, equalities, filters, output columns). Raises ValueError for anything else."""
    m = re.fullmatch(r"\s*select\s+(.*?)\s+from\s+(.*?)(?:\s+where\s+(.*?))?(?:\s+group\s+by\s+(.*?))?\s*;?\s*", text, re.I | re.S)
    if not m or re.search(r"\b(union|order|limit|having|or|join|distinct)\b", text, re.I):
        raise ValueError("only SELECT columns FROM tables WHERE conditions GROUP BY columns, joined by AND, is read")
    tables = []
    for part in m[2].split(","):
        names = part.split()
        if len(names) not in (1, 2):
            raise ValueError(f"table {part!r}")
        tables.append((names[0], names[-1]))
    equalities, filters = [], []
    for part in re.split(r"\s+and\s+", m[3] or "", flags=re.I):
        if not part.strip():
            continue
        if e := re.fullmatch(r"\s*(\w+\.\w+)\s*=\s*(\w+\.\w+)\s*", part):
            equalities.append((e[1], e[2]))
        else:
            if len({t for t in re.findall(r"\b(\w+)\.\w+", part)}) != 1:
                raise ValueError(f"condition over several tables: {part!r}")
            filters.append(part.strip())
    return tables, equalities, filters, [c.strip() for c in (m[4] or m[1]).split(",")]


def query_from_sql(text: str, columns: dict[str, list[str]]) -> ConjunctiveQuery:
    """The restricted SELECT as a conjunctive query; equal columns become one variable. columns: those of each table. Output columns are written alias.column."""
    tables, equalities, filters, out = from_sql(text)
    parent = {f"{alias}.{c}": f"{alias}.{c}" for name, alias in tables for c in columns[name]}

    def find(x: str) -> str:
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in equalities:
        parent[find(b)] = find(a)
    used = {c for e in equalities for c in e} | set(out)
    var = lambda c: find(c).replace(".", "_")
    atoms = []
    for name, alias in tables:
        mine = [c for c in columns[name] if f"{alias}.{c}" in used]
        pairs = {var(f"{alias}.{c}"): c for c in mine}
        tests = [f.replace(f"{alias}.", "") for f in filters if f"{alias}." in f]
        same = [f"{pairs[var(f'{alias}.{c}')]} = {c}" for c in mine if pairs[var(f"{alias}.{c}")] != c]
        where = f" WHERE {' AND '.join(tests + same)}" if tests or same else ""
        atoms.append(Atom(alias, tuple(pairs), f"SELECT {', '.join(f'{c} AS {v}' for v, c in pairs.items())} FROM {{{name}}}{where}"))
    return ConjunctiveQuery(tuple(atoms), tuple(dict.fromkeys(var(c) for c in out)))
