import random

import pytest
from pyspark.sql import functions as F

from livejoin import hypergraph as H
from livejoin.enumerate import enumerate_delta_batch, enumerate_result, lookup, result_count
from livejoin.jointree import parse_tree
from livejoin.maintain import NegativeMultiplicity, apply_update, inverse
from livejoin.state import build_state
from livejoin.store import FileStore

RUN = {"R": "xyz", "S": "xyu", "T": "yvw", "U": "yvp"}


@pytest.fixture(autouse=True)
def small_plans(spark):
    """Many tiny queries: compiling them would take longer than running them."""
    quick = {"spark.sql.codegen.wholeStage": "false", "spark.sql.codegen.factoryMode": "NO_CODEGEN", "spark.sql.shuffle.partitions": "1", "spark.sql.adaptive.enabled": "false", "spark.sql.autoBroadcastJoinThreshold": "-1"}
    before = {k: spark.conf.get(k, None) for k in quick}
    for k, v in quick.items():
        spark.conf.set(k, v)
    yield
    for k, v in before.items():
        spark.conf.set(k, v) if v is not None else spark.conf.unset(k)


def zset(spark, vars, rows):
    return spark.createDataFrame([(*t, m) for t, m in rows.items()], ", ".join(f"{v} long" for v in vars) + ", __m long")


def brute(query, data):
    out = [({}, 1)]
    for a in query.atoms:
        out = [({**row, **dict(zip(a.vars, t))}, m * n) for row, m in out for t, n in data[a.name].items() if all(v is None or row.get(k, v) == v for k, v in zip(a.vars, t)) and all(not (k in row and row[k] != v) for k, v in zip(a.vars, t))]
    found = {}
    for row, m in out:
        key = tuple(row[v] for v in query.out)
        found[key] = found.get(key, 0) + m
    return {k: v for k, v in found.items() if v}


def rows_of(df, vars):
    return {tuple(r[v] for v in vars): r["__m"] for r in df.collect()}


def minus(a, b):
    return {k: a.get(k, 0) - b.get(k, 0) for k in a.keys() | b.keys() if a.get(k, 0) != b.get(k, 0)}


def test_worked_update(spark):
    """Adding a tuple twice to S leaves the inner guard alone and moves 24 derivations to the root."""
    q = H.join_query(RUN)
    tree = parse_tree("[y]{[x,y,z]{R, S!}, [y,v]{T, U}}", q)
    data = {"R": {(1, 5, 6): 1, (1, 5, 7): 1, (3, 6, 8): 2}, "S": {(3, 6, 4): 1}, "T": {(5, 1, 2): 1, (5, 1, 3): 2, (6, 2, 2): 1}, "U": {(5, 1, 4): 2, (6, 3, 1): 1}}
    state = build_state(q, tree, {n: zset(spark, RUN[n], data[n]) for n in RUN})
    xyz, yv, y = (next(n for n in tree.nodes if n.id == i) for i in ("[x,y,z]", "[y,v]", "[y]"))
    assert rows_of(state.live(xyz), "xyz") == {(3, 6, 8): 2} and rows_of(state.up(yv), "y") == {(5,): 6} and rows_of(state.live(y), "y") == {}
    after, delta = apply_update(state, {"S": zset(spark, "xyu", {(1, 5, 9): 2})})
    assert xyz not in delta.guard and rows_of(delta.live[xyz], "xyz") == {(1, 5, 6): 2, (1, 5, 7): 2}
    assert rows_of(delta.up[xyz], "y") == {(5,): 4} and rows_of(delta.live[y], "y") == {(5,): 24} and rows_of(delta.up[y], "") == {(): 24}
    assert sum(rows_of(enumerate_result(after), q.out).values()) == 24 == result_count(after).first()[0]


CASES = [
    (RUN, None, "[y]{[x,y]{R, S}, [y,v]{T, U}}"),
    (RUN, "xy", "[y]{[x,y]{R, S}, [y,v]{T, U}}"),
    (RUN, "u", "[u]{[x,y,u]{S, [x,y]!{R}, [y]!{[y,v]{T, U}}}}"),
    ({"A": "xyz", "B": "yw"}, "xyw", "[x,y]{A, [y,w]!{B}}"),
    ({"A": "x", "B": "y"}, None, "[]{A, B}"),
]


@pytest.mark.parametrize(("mode", "atoms", "out", "text"), [("touched", *c) for c in CASES] + [("telescope", *c) for c in CASES[2:4]])
def test_updates_equal_brute_force(spark, mode, atoms, out, text):
    rng = random.Random(text + mode)
    q = H.join_query(atoms, out)
    tree = parse_tree(text, q)
    draw = lambda vs: tuple(rng.randint(1, 4) for _ in vs)
    data = {n: {} for n in atoms}
    for n, vs in atoms.items():
        for _ in range(12):
            t = draw(vs)
            data[n][t] = data[n].get(t, 0) + rng.randint(1, 2)
    state = build_state(q, tree, {n: zset(spark, vs, data[n]) for n, vs in atoms.items()})
    for turn in range(2):
        before = brute(q, data)
        update = {}
        for n, vs in atoms.items():
            change = {}
            for _ in range(4):
                t = draw(vs)
                change[t] = change.get(t, 0) + 1
            for t in rng.sample(sorted(data[n]), min(3, len(data[n]))):
                change[t] = change.get(t, 0) - rng.randint(1, data[n][t])
            change = {t: m for t, m in change.items() if m}
            update[n] = zset(spark, vs, change)
            data[n] = {t: data[n].get(t, 0) + change.get(t, 0) for t in data[n].keys() | change.keys()}
            data[n] = {t: m for t, m in data[n].items() if m}
        after, _ = apply_update(state, update, mode=mode)
        want = brute(q, data)
        assert rows_of(enumerate_result(after), q.out) == want
        if mode == "touched" and turn == 0:
            stepped, change = enumerate_delta_batch(state, update)
            assert rows_of(change, q.out) == minus(want, before)
            assert rows_of(enumerate_result(stepped), q.out) == want
            back, _ = apply_update(after, inverse(update))
            assert rows_of(enumerate_result(back), q.out) == before
        fresh = build_state(q, tree, {n: zset(spark, vs, data[n]) for n, vs in atoms.items()})
        for (node, kind) in fresh.views:
            assert rows_of(after.view(node, kind), [c for c in fresh.view(node, kind).columns if c != "__m"]) == rows_of(fresh.view(node, kind), [c for c in fresh.view(node, kind).columns if c != "__m"])
        asked = list(want)[:5] + [draw(q.out) for _ in range(5)]
        got = lookup(after, spark.createDataFrame([(*t,) for t in asked], ", ".join(f"{v} long" for v in q.out)))
        assert all(r["__m"] == want.get(tuple(r[v] for v in q.out), 0) for r in got.collect())
        k = max(1, len(want) // 2)
        some = rows_of(enumerate_result(after, limit=k), q.out)
        assert len(some) == min(k, len(want)) and all(want[t] == m for t, m in some.items())
        state = after


def test_nulls_and_negative(spark):
    q = H.join_query({"A": "xy", "B": "yz"})
    tree = parse_tree("[y]{A, B}", q)
    leaf = {"A": zset(spark, "xy", {(None, 1): 1, (2, None): 1}).dropna(subset=["y"]), "B": zset(spark, "yz", {(1, None): 2, (1, 3): 1})}
    state = build_state(q, tree, leaf)
    assert rows_of(enumerate_result(state), "xyz") == {(None, 1, None): 2, (None, 1, 3): 1}
    with pytest.raises(NegativeMultiplicity):
        apply_update(state, {"B": zset(spark, "yz", {(1, 3): -2})})


def test_files_replay_and_linear_size(spark):
    q = H.join_query({"A": "xy", "B": "yz"})
    n = 100
    leaf = {"A": spark.range(n).select(F.col("id").alias("x"), F.lit(1).cast("long").alias("y"), F.lit(1).cast("long").alias("__m")), "B": spark.range(n).select(F.lit(1).cast("long").alias("y"), F.col("id").alias("z"), F.lit(1).cast("long").alias("__m"))}
    store = FileStore(spark)
    state = build_state(q, parse_tree("[y]{A, B}", q), leaf, store)
    assert result_count(state).first()[0] == n * n and enumerate_result(state).count() == n * n
    assert sum(state.sizes().values()) <= 4 * n
    update = {"A": spark.createDataFrame([(500, 1, 1)], "x long, y long, __m long")}
    state, _ = apply_update(state, update, batch_id="b1")
    state, _ = apply_update(state, update, batch_id="b1")
    assert result_count(state).first()[0] == n * n + n
    assert FileStore(spark, store.path).knows("b1") and store.manifest()["version"] == 2
