"""The durable state: buckets, tiers, versions, restart; streams; sources and sinks."""

import uuid

import pytest
from pyspark.sql import functions as F

from livejoin import hypergraph as H
from livejoin import plans, sources
from livejoin.enumerate import enumerate_result
from livejoin.jointree import parse_tree
from livejoin.maintain import apply_update
from livejoin.query import Atom, ConjunctiveQuery
from livejoin.state import UP, TreeState, View, build_state
from livejoin.store import FOLD, Batches, FileStore, shared_dir
from livejoin.streaming import late_split, run_stream, stateful_join

SHAPES = {"simple": ({"A": "xy", "B": "yz"}, "[y]{A, B}"), "fan-out": ({"A": "xy", "B": "yz", "C": "z"}, "[y,z]{B, A!, C!}")}


def z(spark, vars, rows):
    return spark.createDataFrame([(*r, m) for r, m in rows.items()], ", ".join(f"{v} long" for v in vars) + ", __m long")


def content(state):
    return {tuple(r[v] for v in state.query.out): r["__m"] for r in enumerate_result(state).collect()}


def folder(spark, name):
    return f"{shared_dir(spark)}/test-{name}-{uuid.uuid4().hex}"


@pytest.mark.parametrize("shape", SHAPES)
def test_an_update_of_one_key_reads_one_bucket_of_each_view(spark, shape, monkeypatch):
    atoms, text = SHAPES[shape]
    q = H.join_query(atoms)
    data = {n: {tuple(k + i for i in range(len(vs))): 1 for k in range(64)} for n, vs in atoms.items()}
    store = FileStore(spark, buckets=8)
    state = build_state(q, parse_tree(text, q), {n: z(spark, vs, data[n]) for n, vs in atoms.items()}, store)
    assert all(len(p._segment.present) == 8 for v in state.views.values() for p in v.parts if v.key)
    asked, whole = [], []
    read = FileStore.read
    monkeypatch.setattr(FileStore, "read", lambda self, segment, buckets=None: asked.append(buckets) or read(self, segment, buckets))
    monkeypatch.setattr(View, "whole", lambda self: whole.append(self.label))
    after, delta = apply_update(state, {"A": z(spark, atoms["A"], {(7, 8): 2})})
    pruned = [b for b in asked if b is not None]
    assert pruned and all(len(b) <= 1 for b in pruned) and not whole
    monkeypatch.undo()
    want = dict(data["A"]) | {(7, 8): 3}
    assert content(after) == {k: m for k, m in content(build_state(q, parse_tree(text, q), {n: z(spark, vs, want if n == "A" else data[n]) for n, vs in atoms.items()})).items()}
    view = state.views[state.tree.leaf("B"), UP]
    (near,) = view.near(spark.createDataFrame([(9,)], "y long"), ["y"]) if shape == "simple" else view.near(spark.createDataFrame([(9, 10)], "y long, z long"), ["y", "z"])
    assert len(plans.buckets_read(near)) == 1 and near.count() == 1


def test_tiers_versions_and_vacuum(spark):
    q = H.join_query(SHAPES["simple"][0])
    tree = parse_tree(SHAPES["simple"][1], q)
    store = FileStore(spark, buckets=2)
    state = build_state(q, tree, {"A": z(spark, "xy", {(0, 0): 1}), "B": z(spark, "yz", {(k, k): 1 for k in range(40)})}, store)
    for k in range(1, 2 * FOLD + 2):
        state, _ = apply_update(state, {"A": z(spark, "xy", {(k, k): 1})}, ("numbers", k))
        again, _ = apply_update(state, {"A": z(spark, "xy", {(k, k): 1})}, ("numbers", k))
        assert again is state
    n = 2 * FOLD + 2
    assert max(len(v.parts) for v in state.views.values()) <= FOLD and len(content(state)) == n
    opened = TreeState.open(q, tree, FileStore(spark, store.path))
    assert content(opened) == content(state) and opened.version == state.version and opened.store.buckets == 2
    assert content(TreeState.open(q, tree, FileStore(spark, store.path), 3)) == {(k, k, k): 1 for k in range(3)}
    assert store.vacuum(1) > 0 and store.versions() == [state.version]
    opened, _ = apply_update(TreeState.open(q, tree, FileStore(spark, store.path)), {"A": z(spark, "xy", {(0, 0): -1})}, "gone")
    assert content(opened) == {(k, k, k): 1 for k in range(1, n)}
    with pytest.raises(RuntimeError):
        state.publish()  # another writer was first
    label = opened.label(opened.tree.leaf("A"), UP)
    assert {r.y for r in sources.read_view(opened.store, label, opened.version - 1).collect()} == set(range(n))


def test_batches_remember_numbers_and_names():
    b = Batches()
    for k in (0, 1, 5):
        b.add(("s", k))
    b.add("x")
    assert b.knows(("s", 3)) and not b.knows(("s", 6)) and not b.knows(("t", 0)) and b.knows("x") and not b.knows("y")


QUERY = ConjunctiveQuery((Atom("L", ("k", "a"), "SELECT k, a FROM {left}"), Atom("R", ("k", "b"), "SELECT k, b FROM {right}")), ("k", "a", "b"))


def test_a_stream_that_was_cut_off_is_taken_up(spark):
    base, tree = folder(spark, "stream"), parse_tree("[k]{L, R}", QUERY)
    write = lambda rows: spark.createDataFrame(rows, "k long, b long, sign int").coalesce(1).write.mode("append").parquet(f"{base}/in")
    first = {"L": z(spark, "ka", {(k, 10 * k): 1 for k in range(4)}), "R": z(spark, "kb", {})}
    stream = lambda: sources.stream_updates(spark, f"{base}/in", "k long, b long, sign int")
    seen = []

    def broken(change, number):
        seen.append((number, sum(r["__m"] for r in change.collect())))
        if number == 1:
            raise ValueError("cut off after the version was published")

    for rows in ([(0, 1, 1), (1, 1, 1)], [(1, 2, 1), (0, 1, -1)], [(2, 3, 1)]):
        write(rows)
    with pytest.raises(Exception):
        run_stream(spark, QUERY, tree, first, stream(), "R", base, broken, "sign")
    state = run_stream(spark, QUERY, tree, first, stream(), "R", base, lambda change, k: seen.append((k, sum(r["__m"] for r in change.collect()))), "sign")
    assert content(state) == {(1, 10, 1): 1, (1, 10, 2): 1, (2, 20, 3): 1}
    assert seen == [(0, 2), (1, 0), (1, 0), (2, 1)]
    write([(3, 4, 1)])
    state = run_stream(spark, QUERY, tree, first, stream(), "R", base, sign="sign")
    assert content(state) == {(1, 10, 1): 1, (1, 10, 2): 1, (2, 20, 3): 1, (3, 30, 4): 1}


def test_late_rows_are_split_alike_when_delivered_again(spark):
    base, late = folder(spark, "late"), []
    rows = lambda *days: spark.createDataFrame([(d,) for d in days], "day int").select(F.to_timestamp(F.date_add(F.lit("2024-01-01"), F.col("day"))).alias("t"))
    stream = spark.readStream.format("rate").load().select(F.col("timestamp").alias("t"))
    split = late_split(stream, "t", "2 DAYS", base, lambda z_: late.append(z_.count()))
    assert split(rows(10, 1), 0).count() == 2
    assert split(rows(7, 9, 20), 1).count() == 2 and split(rows(7, 9, 20), 1).count() == 2 and late == [1, 1]


def test_stateful_star_of_three(spark):
    base = folder(spark, "star")
    rows = [[(1, "u", 1, 1), (1, "v", 2, 1), (2, "u", 5, 1)], [(1, "w", 3, 2), (1, "w", 4, 1), (2, "v", 1, 1)], [(1, "v", 2, -1), (2, "w", 9, 1), (1, "u", 7, 1)], [(1, "v", 8, 1)]]
    for part in rows:
        spark.createDataFrame(part, "C long, rel string, id long, m long").coalesce(1).write.mode("append").parquet(f"{base}/in")
    out = stateful_join(sources.stream_updates(spark, f"{base}/in", "C long, rel string, id long, m long"), rels=("u", "v", "w"))
    sources.stream_to(out, "parquet", f"{base}/log", f"{base}/out")
    got = {tuple(r)[:4]: r.m for r in spark.read.parquet(f"{base}/out").groupBy("C", "u", "v", "w").agg(F.sum("m").alias("m")).where("m <> 0").collect()}
    assert got == {(2, 5, 1, 9): 1, (1, 1, 8, 3): 2, (1, 1, 8, 4): 1, (1, 7, 8, 3): 2, (1, 7, 8, 4): 1}


def test_sources_and_plans(spark):
    path = folder(spark, "updates")
    sources.write_updates({2: {"A": z(spark, "xy", {(1, 2): 1})}, 10: {"A": z(spark, "xy", {(1, 2): -1}), "B": z(spark, "yz", {})}}, path)
    assert [(k, sorted(u)) for k, u in sources.scan_updates(spark, path)] == [(2, ["A"]), (10, ["A", "B"])]
    assert sorted(map(tuple, sources.rows_to_zset(spark, [(1,), (1,), (2,)], "x long").collect())) == [(1, 2), (2, 1)]
    assert sources.rate_updates(spark, 10, 3).isStreaming
    df = spark.read.parquet("/root/testdata/sf0.001/orders.parquet").where("o_orderstatus = 'F'").groupBy("o_custkey").count()
    assert "EqualTo(o_orderstatus,F)" in plans.pushed(df) and plans.shuffles(df) == 1 and plans.operators(df)["HashAggregate"] >= 1
    with pytest.raises(RuntimeError):
        class Cluster:
            conf = type("C", (), {"get": staticmethod(lambda k, d: d)})
            sparkContext = type("S", (), {"master": "yarn"})
        shared_dir(Cluster)
