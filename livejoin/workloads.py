"""The experiment workloads on the given tables: atoms, trees, aggregates, update streams, and the SQL that says what must come out."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livejoin.functions import N, average, cents, gross, net, total, whole
from livejoin.jointree import JoinTree, parse_tree
from livejoin.query import AggregateQuery, Atom, ConjunctiveQuery
from livejoin.state import TreeState, build_state, leaf_zset, load_atom
from livejoin.store import FileStore
from livejoin.zset import M, negate

PRICE, DISC, TAX = cents("l_extendedprice"), cents("l_discount"), cents("l_tax")
REVENUE = net(PRICE, DISC)
LINE_KEY = "l_orderkey * 7 + l_partkey * 3 + l_linenumber"
#: Stand-ins for tables that aren't given: what a supplier holds of a part, and days of business, each with gaps so that facts dangle.
PARTSUPP = f"(SELECT l_partkey AS ps_partkey, l_suppkey AS ps_suppkey, CAST(sum(l_quantity) AS BIGINT) AS ps_availqty, min({PRICE}) AS ps_cost FROM {{lineitem}} WHERE (l_partkey + l_suppkey) % 4 <> 0 GROUP BY l_partkey, l_suppkey)"
SHIP_DAYS = "(SELECT DISTINCT CAST(l_shipdate AS DATE) AS d FROM {lineitem} WHERE unix_date(CAST(l_shipdate AS DATE)) % 5 <> 0)"
EVENT_DAYS = "(SELECT DISTINCT CAST(ts AS DATE) AS d FROM {events} WHERE unix_date(CAST(ts AS DATE)) % 5 <> 0)"


def engine_sql(atom: Atom) -> str:
    """The atom's SQL for DuckDB."""
    return atom.plain_sql().replace("unix_date(", "date_diff('day', DATE '1970-01-01', ")


def atom(name: str, vars: dict[str, str], table: str, key: str | None = None, where: str | None = None, sums: dict[str, str] | None = None) -> Atom:
    columns = [f"{e} AS {v}" for v, e in vars.items()] + [f"{e} AS __s_{s}" for s, e in (sums or {}).items()] + ([f"{key} AS __key"] if key else [])
    source = table if table.startswith("(") else f"{{{table}}}"
    return Atom(name, tuple(vars), f"SELECT {', '.join(columns)} FROM {source} t{f' WHERE {where}' if where else ''}", tuple(f"__s_{s}" for s in sums or {}))


def lines(vars: str, where: str | None = None, sums: dict[str, str] | None = None, name: str = "lineitem") -> Atom:
    columns = {"O": "l_orderkey", "P": "l_partkey", "S": "l_suppkey", "D": "CAST(l_shipdate AS DATE)", "F": "l_returnflag", "L": "l_linestatus"}
    return atom(name, {v: columns[v] for v in vars}, "lineitem", LINE_KEY, where, sums)


def orders(vars: dict[str, str], where: str | None = None, sums: dict[str, str] | None = None) -> Atom:
    return atom("orders", vars, "orders", "o_orderkey", where, sums)


def parts(vars: dict[str, str], where: str | None = None) -> Atom:
    return atom("part", vars, "part", "p_partkey", where)


def customers(vars: dict[str, str], where: str | None = None) -> Atom:
    return atom("customer", vars, "customer", "c_custkey", where)


def stock(sums: dict[str, str] | None = None, vars: dict[str, str] | None = None) -> Atom:
    return atom("partsupp", vars or {"P": "ps_partkey", "S": "ps_suppkey"}, PARTSUPP, "ps_partkey + ps_suppkey", None, sums)


def suppliers(vars: dict[str, str]) -> Atom:
    return atom("supplier", vars, "supplier", "s_suppkey")


O_, OC, C_, P_, S_ = {"O": "o_orderkey"}, {"O": "o_orderkey", "C": "o_custkey"}, {"C": "c_custkey"}, {"P": "p_partkey"}, {"S": "s_suppkey"}
SEGMENT = "c_mktsegment = 'BUILDING'"
EVENTS_C = atom("events", {"C": "user_id", "E": "event_id"}, "events", "event_id")


@dataclass(frozen=True)
class Workload:
    """atoms, the tree, and what is asked for. changed: the atoms that updates reach, the busiest first."""

    atoms: tuple[Atom, ...]
    tree: str
    changed: tuple[str, ...]
    out: tuple[str, ...] | None = None
    group: tuple[str, ...] | None = None
    aggs: dict[str, str] = field(default_factory=dict)
    having: str | None = None
    post_filter: str | None = None
    rollup: bool = False

    @property
    def query(self) -> ConjunctiveQuery:
        return ConjunctiveQuery(self.atoms, self.out if self.out is not None else tuple(dict.fromkeys(v for a in self.atoms for v in a.vars)))

    @property
    def join_tree(self) -> JoinTree:
        return parse_tree(self.tree, self.query)

    @property
    def aggregate(self) -> AggregateQuery:
        return AggregateQuery(self.query, self.group, self.aggs, self.having)


RUNNING = (
    atom("R", {"x": "o_orderpriority", "y": "o_custkey", "z": "o_orderkey"}, "orders", "o_orderkey"),
    atom("S", {"x": "x", "y": "y", "u": "u"}, "(SELECT o_orderpriority AS x, o_custkey AS y, count(*) AS u FROM {orders} WHERE o_orderstatus = 'F' GROUP BY o_orderpriority, o_custkey)", "y"),
    atom("T", {"y": "user_id", "v": "event_type", "w": "event_id"}, "events", "event_id"),
    atom("U", {"y": "y", "v": "v", "p": "p"}, "(SELECT user_id AS y, event_type AS v, count(*) AS p FROM {events} WHERE value > 100 GROUP BY user_id, event_type)", "y"),
)
JOINS: dict[str, Workload] = {
    "fj1": Workload((lines("OPS"), orders(O_), stock(), parts(P_)), "[O,P,S]{lineitem, orders!, [P,S]!{partsupp, part!}}", ("lineitem", "part")),
    "fj1f": Workload((lines("OPS"), orders(O_, "o_orderstatus <> 'P'"), stock(), parts(P_, "p_size <= 40")), "[O,P,S]{lineitem, orders!, [P,S]!{partsupp, part!}}", ("lineitem", "part")),
    "fj2": Workload((lines("OP"), orders(OC), customers(C_), parts(P_)), "[O]{[O,C]{orders, customer!}, [O,P]{lineitem, part!}}", ("lineitem", "orders")),
    "fj3": Workload((customers(C_), orders(OC), lines("OPS"), stock(), suppliers(S_)), "[O]{[O,C]{orders, customer!}, [O,P,S]{lineitem, [P,S]!{partsupp, supplier!}}}", ("lineitem", "supplier")),
    "fj4": Workload((lines("PS"), stock(), suppliers(S_)), "[S]{supplier, [P,S]{lineitem, partsupp}}", ("lineitem", "partsupp")),
    "fj5": Workload((atom("events", {"C": "user_id", "D": "CAST(ts AS DATE)", "E": "event_id"}, "events", "event_id"), customers(C_), atom("calendar", {"D": "d"}, EVENT_DAYS, "unix_date(d)")), "[C]{customer, [C,D]{events, calendar!}}", ("events", "calendar")),
    "fj5b": Workload((EVENTS_C, customers({"C": "c_custkey", "N": "c_nationkey"}), atom("nation", {"N": "n_nationkey", "R": "n_regionkey"}, "nation", "n_nationkey"), atom("region", {"R": "r_regionkey"}, "region")), "[N]{[C,N]{customer, events!}, [N,R]{nation, region!}}", ("events", "nation")),
    "x1": Workload(RUNNING, "[y]{[x,y]{R, S}, [y,v]{T, U}}", ("R", "U")),
    "x1_other_tree": Workload(RUNNING, "[y]{[x,y,z]{R, S!}, [y,v]{T, U}}", ("T", "S")),
    "x1_xy": Workload(RUNNING, "[y]{[x,y]{R, S}, [y,v]{T, U}}", ("R", "T"), ("x", "y")),
    "x1_u": Workload(RUNNING, "[u]{[x,y,u]{S, [x,y]!{R}, [y]!{[y,v]{T, U}}}}", ("T", "S"), ("u",)),
    "x2": Workload((suppliers({"N": "s_nationkey", "S": "s_suppkey"}), customers({"N": "c_nationkey", "C": "c_custkey"})), "[N]{supplier, customer}", ("customer", "supplier")),
    "x2b": Workload((lines("PO", name="L1"), atom("L2", {"P": "l_partkey", "Q": "l_orderkey"}, "lineitem", LINE_KEY)), "[P]{L1, L2}", ("L1", "L2")),
    "x7": Workload((orders({"C": "o_custkey", "O": "o_orderkey"}), EVENTS_C), "[C]{orders, events}", ("events", "orders")),
    "x8": Workload((suppliers({"N": "s_nationkey", "S": "s_suppkey"}), customers({"N": "c_nationkey", "C": "c_custkey"}), orders(OC)), "[N]{supplier, [N,C]{customer, orders!}}", ("orders", "supplier")),
    "x9_documents": Workload((atom("documents", {"I": "doc_id", "A": "lang"}, "documents", "doc_id"), atom("labels", {"I": "doc_id", "Q": "quality"}, "labels", "doc_id")), "[I]{documents, labels}", ("documents", "labels")),
    "x9_conversations": Workload((atom("asked", {"I": "conv_id", "A": "turn"}, "conversations", "conv_id + turn", "role = 'user'"), atom("said", {"I": "conv_id", "B": "turn"}, "conversations", "conv_id + turn", "role = 'assistant'")), "[I]{asked, said}", ("asked", "said")),
    "x9_embeddings": Workload((atom("E1", {"L": "label", "A": "vec_id"}, "embeddings", "vec_id"), atom("E2", {"L": "label", "B": "vec_id"}, "embeddings", "vec_id")), "[L]{E1, E2}", ("E1", "E2")),
    "x10": Workload((atom("region", {"R": "r_regionkey"}, "region", "r_regionkey"), atom("segments", {"G": "g"}, "(SELECT DISTINCT c_mktsegment AS g FROM {customer})")), "[]{region, segments}", ("region",)),
}
DAYS = atom("calendar", {"D": "d"}, SHIP_DAYS, "unix_date(d)")
AGGREGATES: dict[str, Workload] = {
    "aq1": Workload((lines("FL", "l_shipdate <= TIMESTAMP '2001-06-01 00:00:00'", {"q": whole("l_quantity"), "p": PRICE, "r": REVENUE, "c": gross(REVENUE, TAX), "d": DISC}),), "lineitem", ("lineitem",), None, ("F", "L"),
        {"sum_qty": total("q"), "sum_price": total("p", 100), "sum_disc_price": total("r", 10_000), "sum_charge": total("c", 1_000_000), "avg_qty": average("q"), "avg_price": average("p", 100), "avg_disc": average("d", 100), "n": N}),
    "aq3": Workload((customers(C_, SEGMENT), orders({"O": "o_orderkey", "C": "o_custkey", "T": "CAST(o_orderdate AS DATE)"}, "o_orderdate < TIMESTAMP '1998-03-15 00:00:00'"), lines("O", "l_shipdate > TIMESTAMP '1998-03-15 00:00:00'", {"r": REVENUE})),
        "[O]{lineitem, [O,T]{[O,C,T]{orders, customer!}}}", ("lineitem", "orders"), ("O", "T"), ("O", "T"), {"revenue": total("r", 10_000)}),
    "aq6": Workload((atom("lineitem", {}, "lineitem", LINE_KEY, f"year(l_shipdate) = 1997 AND {DISC} BETWEEN 5 AND 7 AND l_quantity < 24", {"r": f"{PRICE} * {DISC}"}),), "lineitem", ("lineitem",), None, (), {"revenue": total("r", 10_000), "n": N}),
    "aq9": Workload((parts(P_, "p_name LIKE '%widget%'"), lines("OPS", None, {"r": REVENUE, "q": whole("l_quantity")}), stock({"q": "ps_cost"}), suppliers({"S": "s_suppkey", "N": "s_nationkey"}), orders({"O": "o_orderkey", "Y": "CAST(year(o_orderdate) AS BIGINT)"})),
        "[O,S]{[O,P,S]{lineitem, [P,S]!{partsupp, part!}}, [O,Y]!{orders}, [S,N]!{supplier}}", ("lineitem", "part"), ("N", "Y", "S", "O"), ("N", "Y"), {"profit": "CAST(__s_r - 100 * __s_q AS DOUBLE) / 10000"}),
    "aq12": Workload((orders(O_, None, {"high": "CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 1 ELSE 0 END"}), lines("FO", "year(l_shipdate) = 1997")), "[F]{[F,O]{lineitem, orders!}}", ("lineitem", "orders"), ("F",), ("F",), {"high": "__s_high", "low": f"{N} - __s_high"}),
    "aq16": Workload((stock(), parts({"P": "p_partkey", "B": "p_brand", "Y": "p_type", "Z": "p_size"}, "p_size IN (49, 14, 23, 45, 19, 3, 36, 9)")), "[P]{part, partsupp}", ("partsupp", "part"), None, ("B", "Y", "Z"), {"n": N}),
    "dq3": Workload((lines("PD", None, {"r": REVENUE}), parts({"P": "p_partkey", "B": "p_brand"}), DAYS), "[P]{part, [P,D]{lineitem, calendar!}}", ("lineitem", "part"), ("P", "D", "B"), ("Y", "B"), {"revenue": total("r", 10_000)}),
    "dq7": Workload((lines("OPD", None, {"q": whole("l_quantity"), "p": PRICE, "d": DISC, "t": TAX}), orders(OC, "o_orderpriority IN ('1-URGENT', '2-HIGH')"), customers(C_, SEGMENT), parts({"P": "p_partkey", "A": "p_name"}), DAYS),
        "[A]{[A,P]{part, [P]!{[O,P,D]{lineitem, calendar!, [O]!{[O,C]{orders, customer!}}}}}}", ("lineitem", "orders"), ("A",), ("A",), {"avg_qty": average("q"), "avg_price": average("p", 100), "avg_disc": average("d", 100), "avg_tax": average("t", 100)}),
    "dq19": Workload((lines("OPS", None, {"r": REVENUE}), parts({"P": "p_partkey", "B": "p_brand"}, "p_size <= 10"), orders(OC), customers(C_), suppliers(S_)),
        "[B]{[B,P]{part, [P]!{[O,P,S]{lineitem, supplier!, [O]!{[O,C]{orders, customer!}}}}}}", ("lineitem", "supplier"), ("B",), ("B",), {"revenue": total("r", 10_000)}),
    "dq19r": Workload((lines("OPS", None, {"r": REVENUE}), parts({"P": "p_partkey", "B": "p_brand"}, "p_size <= 10"), orders(OC), customers({"C": "c_custkey", "CN": "c_nationkey"}), suppliers({"S": "s_suppkey", "SN": "s_nationkey"})),
        "[O,P,S]{lineitem, [P,B]!{part}, [S,SN]!{supplier}, [O,C]!{orders, [C,CN]!{customer}}}", ("lineitem", "part"), None, ("B",), {"revenue": total("r", 10_000)}, None, "CN <> SN"),
    "dq22": Workload((stock({"q": "ps_availqty"}), parts({"P": "p_partkey", "Y": "p_type", "B": "p_brand", "A": "p_name"})), "[Y,B,A]{[P,Y,B,A]{part, partsupp!}}", ("partsupp", "part"), ("Y", "B", "A"), ("Y", "B", "A"), {"avg_qty": average("q")}, None, None, True),
    "x3": Workload((stock(None, {"P": "ps_partkey", "S": "ps_suppkey", "X": "ps_availqty"}), lines("PS", None, {"v": whole("l_quantity")})), "[P,X]{[P,S,X]{partsupp, lineitem!}}", ("lineitem", "partsupp"), ("P", "X"), ("P", "X"), {"avg_qty": average("v"), "triple": "3 * __s_v"}),
    "x4": Workload((lines("OP", None, {"t": whole("l_quantity")}), stock()), "[P]{[O,P]{lineitem}, partsupp}", ("lineitem", "partsupp"), ("O", "P"), ("O", "P"), {"sum_qty": "__s_t", "n": N}),
}

#: What rows of a changed atom do, by their key's last digit: there from the start, added, or taken out.
FIRST, ADDED, GONE = "__key % 10 <= 6", "__key % 10 IN (7, 8, 9)", "__key % 10 IN (0, 1)"
LEFT = "__key % 10 NOT IN (0, 1)"


def tables_of(spark: SparkSession, sf_dir: str, workload: Workload) -> dict[str, DataFrame]:
    return {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in {t for a in workload.atoms for t in a.tables}}


def leaves(spark: SparkSession, sf_dir: str, workload: Workload, where: str | None = None) -> dict[str, DataFrame]:
    """Multisets of all atoms; where: a condition on the keys of the changed ones."""
    tables = tables_of(spark, sf_dir, workload)
    return {a.name: load_atom(spark, a, tables, workload.query, where if a.name in workload.changed else None) for a in workload.atoms}


def steps(spark: SparkSession, sf_dir: str, workload: Workload) -> Iterator[dict[str, DataFrame]]:
    """The updates from FIRST to LEFT, one atom and one sign each."""
    tables, query = tables_of(spark, sf_dir, workload), workload.query
    for k, name in enumerate(workload.changed):
        yield {name: load_atom(spark, query.atom(name), tables, query, ADDED)}
        if k == 0:
            yield {name: negate(load_atom(spark, query.atom(name), tables, query, GONE))}
    for name in workload.changed[1:]:
        yield {name: negate(load_atom(spark, query.atom(name), tables, query, GONE))}


def batches(spark: SparkSession, sf_dir: str, workload: Workload) -> Iterator[dict[str, DataFrame]]:
    """The same change as two updates of all changed atoms at once: all additions, then all deletions."""
    tables, query = tables_of(spark, sf_dir, workload), workload.query
    load = lambda name, where: load_atom(spark, query.atom(name), tables, query, where)
    yield {name: load(name, ADDED) for name in workload.changed}
    yield {name: negate(load(name, GONE)) for name in workload.changed}


def start(spark: SparkSession, sf_dir: str, workload: Workload, where: str | None = FIRST, tree: JoinTree | None = None, store=None) -> TreeState:
    return build_state(workload.query, tree or workload.join_tree, leaves(spark, sf_dir, workload, where), store or FileStore(spark))


def joined_sql(workload: Workload, where: str | None = LEFT) -> tuple[str, str]:
    """(CTEs, FROM clause) of the join of all atoms; sums are named atom__sum."""
    ctes, have, source = [], set(), ""
    left = list(workload.atoms)
    while left:
        a = next((x for x in left if have & set(x.vars)), left[0])
        left.remove(a)
        columns = [*a.vars, *[f"{s} AS {a.name}{s}" for s in a.sums]] or ["1 AS one"]
        cut = f" WHERE {where}" if where and a.name in workload.changed else ""
        ctes.append(f"a_{a.name} AS (SELECT {', '.join(columns)} FROM ({engine_sql(a)}) z{cut})")
        shared = [v for v in a.vars if v in have]
        source += f"a_{a.name}" if not source else f" JOIN a_{a.name} USING ({', '.join(shared)})" if shared else f" CROSS JOIN a_{a.name}"
        have |= set(a.vars)
    return "WITH " + ", ".join(ctes), source


def join_sql(workload: Workload, where: str | None = LEFT) -> str:
    """The result with multiplicities as `mult`."""
    ctes, source = joined_sql(workload, where)
    out = ", ".join(workload.query.out)
    return f"{ctes} SELECT {out}, CAST(count(*) AS BIGINT) AS mult FROM {source} GROUP BY {out}"


def aggregate_sql(workload: Workload, where: str | None = LEFT) -> str:
    ctes, source = joined_sql(workload, where)
    names = dict.fromkeys(s for a in workload.atoms for s in a.sums)
    sums = [f"CAST(sum({' * '.join(f'{a.name}{s}' for a in workload.atoms if s in a.sums)}) AS BIGINT) AS {s}" for s in names]
    group = [("CAST(year(D) AS BIGINT) AS Y" if g == "Y" and not any("Y" in a.vars for a in workload.atoms) else g) for g in workload.group]
    keys = ", ".join(str(k + 1) for k in range(len(group)))
    by = (f" GROUP BY ROLLUP ({', '.join(workload.group)})" if workload.rollup else f" GROUP BY {keys}") if group else ""
    if group and not workload.rollup:
        by = f" GROUP BY {', '.join(g.removesuffix(' AS Y') for g in group)}"
    cut = f" WHERE {workload.post_filter}" if workload.post_filter else ""
    inner = f"SELECT {', '.join([*group, f'count(*) AS {M}', *sums])} FROM {source}{cut}{by}"
    aggs = ", ".join(f"{e} AS {a}" for a, e in workload.aggs.items())
    head = f"{', '.join(workload.group)}, " if group else ""
    return f"{ctes} SELECT {head}{aggs} FROM ({inner}) z WHERE {M} <> 0{f' AND {workload.having}' if workload.having else ''}"


def result_rows(z: DataFrame) -> DataFrame:
    return z.select(*[c for c in z.columns if not c.startswith("__")], F.col(M).alias("mult"))


def make_stream(spark: SparkSession, sf_dir: str, workload: Workload, seed: int = 42, batches: int = 10, deletes: float = 0.0) -> Callable[[int], dict[str, DataFrame]]:
    """The update stream: all rows of all atoms in random order, dealt into batches; batch(k) is the k-th. deletes: the share of rows taken out again a batch later."""
    tables, query = tables_of(spark, sf_dir, workload), workload.query
    rows = {}
    for a in workload.atoms:
        z = spark.sql(a.sql, **{t: tables[t] for t in a.tables})
        at = F.xxhash64(F.lit(seed), F.lit(a.name), *z.columns)
        rows[a.name] = z.withColumn("__batch", F.pmod(at, F.lit(batches))).withColumn("__again", F.pmod(F.shiftright(at, 8), F.lit(1000)) < int(deletes * 1000))

    def batch(k: int) -> dict[str, DataFrame]:
        out = {}
        for a in query.atoms:
            z = rows[a.name].where(F.col("__batch") == k).withColumn(M, F.lit(1).cast("long"))
            if deletes and k:
                z = z.unionByName(rows[a.name].where((F.col("__batch") == k - 1) & F.col("__again")).withColumn(M, F.lit(-1).cast("long")))
            joining = [v for v in a.vars if v not in query.private()]
            out[a.name] = leaf_zset(z, a).dropna(subset=joining) if joining else leaf_zset(z, a)
        return out

    return batch
