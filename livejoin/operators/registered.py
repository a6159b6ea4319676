"""One registered query for each surrounding operator, with its SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livejoin import operators as op
from livejoin import sources
from livejoin.store import FileStore, shared_dir

Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def add(name: str, f: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    Q[f"rel_{name}"] = f
    if sql:
        SQL[f"rel_{name}"] = sql


def t(s: SparkSession, d: str, name: str) -> DataFrame:
    return s.read.parquet(f"{d}/{name}.parquet")


def same(name: str, sql: str, *tables: str) -> None:
    """For plain SQL that both engines read alike."""

    def run(s: SparkSession, d: str) -> DataFrame:
        text = sql
        for x in tables:
            text = text.replace(f"<{x}>", f"{{{x}}}")
        return s.sql(text, **{x: t(s, d, x) for x in tables})

    plain = sql
    for x in tables:
        plain = plain.replace(f"<{x}>", x)
    add(name, run, plain)


add("scan", lambda s, d: sources.scan(s, d, "orders", ["o_orderkey", "o_custkey"], "o_orderstatus = 'F'"), "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderstatus = 'F'")


def _text(fmt: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(s, d):
        path = f"{shared_dir(s)}/text-{uuid.uuid4().hex}"
        t(s, d, "nation").write.format(fmt).save(path)
        return sources.scan_text(s, path, fmt, "n_nationkey int, n_name string, n_regionkey int")

    return run


add("csv", _text("csv"), "SELECT * FROM nation")
add("json_lines", _text("json"), "SELECT * FROM nation")


def _sink(s, d):
    path = f"{shared_dir(s)}/sink-{uuid.uuid4().hex}"
    rows = t(s, d, "orders").select("o_orderkey", "o_custkey", "o_orderstatus")
    sources.write_result(rows, path, ["o_orderstatus"], ["o_custkey"])
    return s.read.parquet(path).where("o_orderstatus = 'P'").select("o_orderkey", "o_custkey")


add("parquet_sink", _sink, "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderstatus = 'P'")
same("filter", "SELECT l_orderkey, l_linenumber, l_quantity FROM <lineitem> WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND NOT l_discount > 0.05", "lineitem")
same("like", "SELECT p_partkey, p_name FROM <part> WHERE p_name LIKE '%widget%'", "part")
same("distinct", "SELECT DISTINCT text FROM <documents>", "documents")
same("case", "SELECT o_orderkey, CASE WHEN o_orderpriority LIKE '1%' THEN 'high' ELSE 'other' END AS kind, coalesce(nullif(o_orderstatus, 'F'), 'done') AS status, CAST(greatest(o_custkey, o_orderkey) AS BIGINT) AS larger FROM <orders>", "orders")
for _s in (None, "broadcast", "shuffle_hash", "merge"):
    add(f"join_{_s or 'auto'}", lambda s, d, h=_s: op.equi_join(t(s, d, "lineitem").select("l_orderkey", F.col("l_partkey").alias("k")), t(s, d, "part").select(F.col("p_partkey").alias("k"), "p_brand"), ["k"], h), "SELECT l_orderkey, l_partkey AS k, p_brand FROM lineitem JOIN part ON p_partkey = l_partkey")
add("semi", lambda s, d: t(s, d, "orders").join(t(s, d, "lineitem").where("l_quantity > 45"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_quantity > 45)")
add("anti", lambda s, d: t(s, d, "documents").join(t(s, d, "labels"), "doc_id", "left_anti").select("doc_id"), "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
for _h in ("left", "right", "full"):
    same(f"outer_{_h}", f"SELECT c_custkey, o_orderkey FROM (SELECT * FROM <customer> WHERE c_mktsegment = 'BUILDING') c {_h.upper()} OUTER JOIN (SELECT * FROM <orders> WHERE o_orderstatus = 'P') o ON c_custkey = o_custkey", "customer", "orders")
same("cross", "SELECT r_regionkey, n_nationkey FROM <region> CROSS JOIN <nation>", "region", "nation")
same("theta", "SELECT s_suppkey, n_nationkey FROM <supplier> JOIN <nation> ON s_acctbal > 300 * n_nationkey", "supplier", "nation")


def _interval(s, d):
    day = F.unix_date(F.to_date("o_orderdate"))
    events = t(s, d, "events").where("event_type = 'purchase'").select("event_id", (F.unix_date(F.to_date("ts")) % 40 + 9500).cast("long").alias("at"))
    spans = t(s, d, "orders").select("o_orderkey", day.cast("long").alias("low"), (day + 5).cast("long").alias("high"))
    return op.interval_join(events, spans, "at", "low", "high", 7).select("event_id", "o_orderkey")


add("interval", _interval, "WITH e AS (SELECT event_id, date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) % 40 + 9500 AS at_ FROM events WHERE event_type = 'purchase'), o AS (SELECT o_orderkey, date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS low FROM orders) SELECT event_id, o_orderkey FROM e JOIN o ON at_ >= low AND at_ < low + 5")


def _asof(s, d):
    events = t(s, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    views = events.where("event_type = 'view'").groupBy("user_id", "at").agg(F.max("event_id").alias("seen"))
    return op.asof_join(events.where("event_type = 'purchase'").select("event_id", "user_id", "at"), views, "user_id", "at", ["seen"]).select("event_id", "seen")


add("asof", _asof, "WITH v AS (SELECT user_id, ts, max(event_id) AS seen FROM events WHERE event_type = 'view' GROUP BY user_id, ts) SELECT e.event_id, v.seen FROM (SELECT * FROM events WHERE event_type = 'purchase') e ASOF LEFT JOIN v ON e.user_id = v.user_id AND e.ts >= v.ts")
add("nullsafe", lambda s, d: op.nullsafe_join(t(s, d, "nation").select("n_nationkey", F.expr("nullif(n_regionkey, 0)").alias("k")), t(s, d, "region").select("r_name", F.expr("nullif(r_regionkey, 0)").alias("k")), ["k"]).select("n_nationkey", "r_name"), "SELECT n_nationkey, r_name FROM nation JOIN region ON nullif(n_regionkey, 0) IS NOT DISTINCT FROM nullif(r_regionkey, 0)")
same("sums", "SELECT l_returnflag, count(*) AS n, CAST(sum(l_quantity) AS DOUBLE) AS q, CAST(sum(l_quantity) AS DOUBLE) / count(*) AS mean, 3 * CAST(sum(l_linenumber) AS BIGINT) AS thrice FROM <lineitem> GROUP BY l_returnflag", "lineitem")
same("min_max", "SELECT l_suppkey, min(l_extendedprice) AS low, max(l_shipdate) AS last FROM <lineitem> GROUP BY l_suppkey", "lineitem")
same("moments", "SELECT event_type, round(stddev_samp(value), 6) AS sd, round(var_pop(value), 4) AS vp, round(corr(value, CAST(user_id AS DOUBLE)), 6) AS r FROM <events> GROUP BY event_type", "events")
same("distinct_counts", "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, CAST(sum(DISTINCT l_linenumber) AS BIGINT) AS numbers FROM <lineitem> GROUP BY l_suppkey", "lineitem")


def _approximate(s, d):
    """Approximate aggregates next to exact ones: whether the error is within what they promise."""
    near = t(s, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"), F.percentile_approx("value", 0.5, 10_000).alias("middle"))
    exact = t(s, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("n_users"), F.count("*").alias("n"))
    below = t(s, d, "events").join(near, "event_type").groupBy("event_type").agg(F.sum((F.col("value") <= F.col("middle")).cast("long")).alias("below"))
    return near.join(exact, "event_type").join(below, "event_type").select("event_type", (F.abs(F.col("users") - F.col("n_users")) <= 0.1 * F.col("n_users")).alias("users_near"), (F.abs(F.col("below") / F.col("n") - 0.5) <= 0.01).alias("middle_near"))


add("approximate", _approximate, "SELECT event_type, true AS users_near, true AS middle_near FROM events GROUP BY event_type")
add("collect", lambda s, d: t(s, d, "conversations").groupBy("conv_id").agg(F.array_join(F.sort_array(F.collect_set("role")), ",").alias("roles"), F.max_by("role", "turn").alias("last"), F.bool_or(F.col("role") == "system").alias("system")), "SELECT conv_id, array_to_string(list_sort(list(DISTINCT role)), ',') AS roles, arg_max(role, turn) AS last, bool_or(role = 'system') AS system FROM conversations GROUP BY conv_id")
same("filtered_sums", "SELECT l_suppkey, count(*) FILTER (WHERE l_returnflag = 'R') AS returned, CAST(sum(CASE WHEN l_linestatus = 'O' THEN 1 ELSE 0 END) AS BIGINT) AS open FROM <lineitem> GROUP BY l_suppkey", "lineitem")
for _g, _x in (("rollup", "ROLLUP (p_type, p_brand)"), ("cube", "CUBE (p_type, p_brand)"), ("sets", "GROUPING SETS ((p_type), (p_brand), ())")):
    same(_g, f"SELECT p_type, p_brand, count(*) AS n, CAST(grouping(p_type) AS BIGINT) AS g FROM <part> GROUP BY {_x}", "part")
add("pivot", lambda s, d: op.pivot_counts(t(s, d, "events"), "user_id", "event_type", ["click", "view"]), "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'view') AS view FROM events GROUP BY user_id")
same("having", "SELECT l_orderkey, CAST(sum(l_quantity) AS DOUBLE) AS q FROM <lineitem> GROUP BY l_orderkey HAVING sum(l_quantity) > 200", "lineitem")
same("ranks", "SELECT o_orderkey, CAST(row_number() OVER w AS BIGINT) AS rn, CAST(rank() OVER v AS BIGINT) AS rk, CAST(dense_rank() OVER v AS BIGINT) AS dr, percent_rank() OVER v AS pr, CAST(ntile(4) OVER w AS BIGINT) AS quarter FROM <orders> WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderstatus)", "orders")
same("shifts", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS later, first_value(event_id) OVER w AS first FROM <events> WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)", "events")
same("frames", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS near, CAST(sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS total, count(*) OVER (PARTITION BY event_type ORDER BY event_id RANGE BETWEEN 100 PRECEDING AND CURRENT ROW) AS in_range FROM <events>", "events")
add("top", lambda s, d: op.top_k(t(s, d, "part").select("p_partkey", "p_retailprice"), [F.col("p_retailprice").desc(), F.col("p_partkey")], 20), "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20")
add("top_per_group", lambda s, d: op.top_k(t(s, d, "part").select("p_partkey", "p_brand", "p_retailprice"), [F.col("p_retailprice").desc(), F.col("p_partkey")], 3, ["p_brand"]), "SELECT p_partkey, p_brand, p_retailprice FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")
for _o in ("union", "intersect", "except"):
    for _all in (False, True):
        add(f"{_o}{'_all' if _all else ''}", lambda s, d, o=_o, a=_all: op.set_op(t(s, d, "customer").select(F.col("c_nationkey").alias("n")), t(s, d, "supplier").select(F.col("s_nationkey").alias("n")), o, a), f"SELECT c_nationkey AS n FROM customer {_o.upper()}{' ALL' if _all else ''} SELECT s_nationkey FROM supplier")
same("strings", "SELECT p_partkey, upper(p_name) AS u, length(trim(p_name)) AS n, substr(p_name, 2, 3) AS part, concat(p_brand, '/', p_type) AS both, replace(p_name, 'a', 'b') AS swapped, levenshtein(p_name, p_type) AS distance, md5(p_name) AS digest FROM <part>", "part")
same("dates", "SELECT o_orderkey, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(quarter(o_orderdate) AS BIGINT) AS q, CAST(month(o_orderdate) AS BIGINT) AS m, CAST(date_trunc('month', o_orderdate) AS DATE) AS start, CAST(o_orderdate + INTERVAL 3 DAY AS DATE) AS due FROM <orders>", "orders")
same("numbers", "SELECT l_orderkey, l_linenumber, CAST(floor(l_extendedprice) AS BIGINT) AS f, CAST(ceil(l_extendedprice) AS BIGINT) AS c, abs(l_linenumber - 4) AS a, round(sqrt(l_quantity), 6) AS r, CAST(CAST(l_extendedprice AS DECIMAL(18,2)) * CAST(l_discount AS DECIMAL(18,2)) AS DOUBLE) AS exact FROM <lineitem>", "lineitem")
add("arrays", lambda s, d: t(s, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.element_at("embedding", 1).cast("double").alias("first"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), F.array_max("embedding").cast("double").alias("most")), "SELECT vec_id, len(embedding) AS n, CAST(embedding[1] AS DOUBLE) AS first, len(list_filter(embedding, lambda x: x > 0)) AS positive, CAST(list_max(embedding) AS DOUBLE) AS most FROM embeddings")
add("explode", lambda s, d: t(s, d, "documents").select(F.explode(F.split("text", " ")).alias("word")).groupBy("word").agg(F.count("*").alias("n")).where("n > 20"), "SELECT word, count(*) AS n FROM (SELECT unnest(string_split(text, ' ')) AS word FROM documents) GROUP BY word HAVING count(*) > 20")
add("structs", lambda s, d: t(s, d, "events").select("event_id", F.create_map(F.lit("kind"), F.col("event_type"), F.lit("user"), F.col("user_id").cast("string")).alias("m"), F.struct("user_id", "value").alias("p")).select("event_id", F.col("m")["kind"].alias("kind"), F.col("p.value").alias("value"), F.size(F.map_keys("m")).cast("long").alias("n")), "SELECT event_id, event_type AS kind, value, CAST(2 AS BIGINT) AS n FROM events")
add("json", lambda s, d: t(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long")["k"].alias("parsed")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(json_extract_string(props, '$.k') AS BIGINT) AS parsed FROM events")
same("subqueries", "WITH big AS (SELECT * FROM <orders> WHERE o_totalprice > (SELECT avg(o_totalprice) FROM <orders>)) SELECT c_custkey FROM <customer> c WHERE EXISTS (SELECT 1 FROM big WHERE o_custkey = c_custkey) AND c_custkey NOT IN (SELECT o_custkey FROM <orders> WHERE o_orderpriority = '1-URGENT')", "orders", "customer")


def _scalar_udf(s, d):
    @F.pandas_udf("long")
    def vowels(x: pd.Series) -> pd.Series:
        return x.str.count("[aeiou]").astype("int64")

    return t(s, d, "part").select("p_partkey", vowels("p_name").alias("vowels"))


add("pandas_scalar", _scalar_udf, "SELECT p_partkey, CAST(len(regexp_extract_all(p_name, '[aeiou]')) AS BIGINT) AS vowels FROM part")


def _grouped_udf(s, d):
    @F.pandas_udf("long")
    def spread(x: pd.Series) -> int:
        return int(x.max() - x.min())

    return t(s, d, "events").groupBy("user_id").agg(spread("event_id").alias("spread"))


add("pandas_aggregate", _grouped_udf, "SELECT user_id, max(event_id) - min(event_id) AS spread FROM events GROUP BY user_id")
add("pandas_groups", lambda s, d: t(s, d, "events").select("user_id", "event_id").groupBy("user_id").applyInPandas(lambda p: p.nlargest(1, "event_id"), "user_id long, event_id long"), "SELECT user_id, max(event_id) AS event_id FROM events GROUP BY user_id")


def _view(s, d):
    """A maintained join, published after updates under a name that SQL reads."""
    from livejoin import workloads as W
    from livejoin.api import LiveQuery

    w = W.JOINS["x2"]
    live = LiveQuery(w.query, w.join_tree, store=FileStore(s)).load_leaves(W.leaves(s, d, w, W.FIRST))
    for update in W.batches(s, d, w):
        live.apply(update, validate=False)
    live.publish_view("livejoin_partners")
    return s.sql("SELECT N, count(*) AS partners FROM livejoin_partners GROUP BY N")


add("published_view", _view, "SELECT s_nationkey AS N, count(*) AS partners FROM supplier JOIN customer ON c_nationkey = s_nationkey WHERE s_suppkey % 10 NOT IN (0, 1) AND c_custkey % 10 NOT IN (0, 1) GROUP BY s_nationkey")


def _stream(make) -> Callable[[SparkSession, str], DataFrame]:
    """Reads the events as a stream, in one go, into a Parquet sink with exactly-once files."""

    def run(s, d):
        base = f"{shared_dir(s)}/stream-{uuid.uuid4().hex}"
        events = s.read.parquet(f"{d}/events.parquet")
        for part in ("ts < TIMESTAMP_NTZ '2024-01-16 00:00:00'", "ts >= TIMESTAMP_NTZ '2024-01-16 00:00:00'"):
            events.where(part).coalesce(1).write.mode("append").parquet(f"{base}/in")
        stream = s.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/in").withColumn("ts", F.col("ts").cast("timestamp"))
        out = make(s, d, stream)
        query = out.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/log").outputMode("append").trigger(availableNow=True).start()
        query.awaitTermination()
        return s.read.schema(out.schema).parquet(f"{base}/out")

    return run


add("stream_dedup", _stream(lambda s, d, e: e.withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id")), "SELECT event_id FROM events")
add("stream_static_join", _stream(lambda s, d, e: e.join(t(s, d, "customer"), F.col("user_id") == F.col("c_custkey")).select("event_id", "c_nationkey")), "SELECT event_id, c_nationkey FROM events JOIN customer ON user_id = c_custkey")


def _windows(kind: str) -> Callable[[SparkSession, str], DataFrame]:
    """Event-time windows, each put out once the watermark has passed its end; those still open at the stream's end are left to the next run."""

    def make(s, d, e):
        at = {"tumbling": F.window("ts", "1 day"), "sliding": F.window("ts", "2 days", "1 day"), "session": F.session_window("ts", "1 hour")}[kind]
        return e.withWatermark("ts", "2 days").groupBy(at.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n")

    return _stream(make)


_CLOSED = "(SELECT max(ts) - INTERVAL 2 DAY FROM events)"
add("stream_tumbling", _windows("tumbling"), f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY date_trunc('day', ts), event_type HAVING date_trunc('day', ts) + INTERVAL 1 DAY <= {_CLOSED}")
add("stream_sliding", _windows("sliding"), f"WITH w AS (SELECT date_trunc('day', ts) - INTERVAL 1 DAY * k AS start, event_type FROM events CROSS JOIN (VALUES (0), (1)) v(k)) SELECT strftime(start, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM w GROUP BY start, event_type HAVING start + INTERVAL 2 DAY <= {_CLOSED}")
add("stream_session", _windows("session"), f"WITH g AS (SELECT event_type, ts, CASE WHEN ts - lag(ts) OVER w <= INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY event_type ORDER BY ts)), n AS (SELECT *, sum(new) OVER (PARTITION BY event_type ORDER BY ts RANGE UNBOUNDED PRECEDING) AS k FROM g) SELECT strftime(min(ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM n GROUP BY event_type, k HAVING max(ts) + INTERVAL 1 HOUR <= {_CLOSED}")


def _maintained_stream(s, d):
    """A join kept up to date by a stream: each micro-batch is an update, delivered with its number so a repeat changes nothing."""
    from livejoin import workloads as W
    from livejoin.enumerate import enumerate_result
    from livejoin.state import load_atom
    from livejoin.streaming import run_stream

    w = W.JOINS["x7"]
    base = f"{shared_dir(s)}/live-{uuid.uuid4().hex}"
    events = s.read.parquet(f"{d}/events.parquet")
    events.repartition(2, "event_id").write.parquet(f"{base}/in")
    empty = {"orders": load_atom(s, w.query.atom("orders"), W.tables_of(s, d, w), w.query), "events": load_atom(s, w.query.atom("events"), {"events": events.limit(0)}, w.query)}
    stream = s.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    state = run_stream(s, w.query, w.join_tree, empty, stream, "events", base)
    return W.result_rows(enumerate_result(state))


add("stream_maintained_join", _maintained_stream, "SELECT o_custkey AS C, o_orderkey AS O, event_id AS E, CAST(1 AS BIGINT) AS mult FROM orders JOIN events ON user_id = o_custkey")


def _stream_stream(s, d, e):
    clicks = e.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("ts").alias("c_ts"), F.col("event_id").alias("click")).withWatermark("c_ts", "40 days")
    bought = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("p_ts"), F.col("event_id").alias("purchase")).withWatermark("p_ts", "40 days")
    return clicks.join(bought, F.expr("u = user_id AND p_ts >= c_ts AND p_ts <= c_ts + INTERVAL 6 HOURS")).select("click", "purchase")


add("stream_stream_join", _stream(_stream_stream), "SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 6 HOUR")


def _late(s, d):
    """A stream that brings the later days first: rows of the second batch that lie two days before the newest of the first are late. They are stored aside, as many as the query returns."""
    from livejoin.streaming import late_split

    base = f"{shared_dir(s)}/late-{uuid.uuid4().hex}"
    events = t(s, d, "events").select("event_id", "ts")
    for part in ("ts >= TIMESTAMP_NTZ '2024-01-16 00:00:00'", "ts < TIMESTAMP_NTZ '2024-01-16 00:00:00'"):
        events.where(part).coalesce(1).write.mode("append").parquet(f"{base}/in")
    stream = sources.stream_updates(s, f"{base}/in", events.schema)
    split = late_split(stream, "ts", "2 DAYS", f"{base}/newest", lambda late: late.write.mode("append").parquet(f"{base}/late"))
    sources.stream_to(stream, lambda batch, k: split(batch, k).write.mode("append").parquet(f"{base}/kept"), f"{base}/log")
    kept, late = (s.read.schema(events.schema).parquet(f"{base}/{x}").select("event_id", F.lit(x == "late").alias("late")) for x in ("kept", "late"))
    return kept.union(late)


add("stream_late_rows", _late, "SELECT event_id, ts < TIMESTAMP '2024-01-16 00:00:00' AND ts < (SELECT max(ts) - INTERVAL 2 DAY FROM events) AS late FROM events")


def _expiry(s, d):
    """A sliding content of half the table's range of event numbers, moved over the whole range in four steps; counts per user."""
    from livejoin.streaming import expiring
    from livejoin.zset import M, zadd, zproject

    rows, content, last = t(s, d, "events").select("event_id", "user_id"), None, None
    low, high = rows.agg(F.min("event_id"), F.max("event_id")).first()
    for k in (1, 2, 3, 4):
        now = low + (high - low) * k // 4
        change = expiring(rows, "event_id", last, now, (high - low) // 2)
        content, last = (change if content is None else zadd(content, change)), now
    return zproject(content, ["user_id"]).select("user_id", F.col(M).alias("n"))


add("expiry", _expiry, "SELECT user_id, count(*) AS n FROM events WHERE event_id > (SELECT max(event_id) - (max(event_id) - min(event_id)) // 2 FROM events) GROUP BY user_id")


def _stateful(s, d):
    """Orders and purchases per customer from one stream of changes; pending orders are taken out again."""
    from livejoin.streaming import stateful_join

    base = f"{shared_dir(s)}/stateful-{uuid.uuid4().hex}"
    row = lambda df, c, i, rel, m: df.select(F.col(c).alias("C"), F.lit(rel).alias("rel"), F.col(i).alias("id"), F.lit(m).cast("long").alias("m"))
    orders, events = t(s, d, "orders"), t(s, d, "events").where("event_type = 'purchase'")
    for part in (row(orders, "o_custkey", "o_orderkey", "left", 1), row(events, "user_id", "event_id", "right", 1), row(orders.where("o_orderstatus = 'P'"), "o_custkey", "o_orderkey", "left", -1)):
        part.coalesce(1).write.mode("append").parquet(f"{base}/in")
    stream = s.readStream.schema("C long, rel string, id long, m long").option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    out = stateful_join(stream)
    out.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/log").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return s.read.schema(out.schema).parquet(f"{base}/out").groupBy("C", F.col("left").alias("l"), F.col("right").alias("r")).agg(F.sum("m").alias("m")).where("m <> 0")


add("stream_stateful_join", _stateful, "SELECT o_custkey AS C, o_orderkey AS l, event_id AS r, CAST(1 AS BIGINT) AS m FROM orders JOIN events ON user_id = o_custkey WHERE event_type = 'purchase' AND o_orderstatus <> 'P'")


def _cursor(s, d):
    """The first k result tuples of each key of a maintained join, by a table function. Of each side only a key's first k tuples are read from the stored views, so no key is gathered whole."""
    from pyspark.sql.functions import udtf

    from livejoin import workloads as W
    from livejoin.experiments import maintained

    @udtf(returnType="O long, E long")
    class Cursor:
        def eval(self, left: list, right: list, k: int):
            for n, (o, e) in enumerate((o, e) for o in left for e in right):
                if n >= k:
                    return
                yield o, e

    s.udtf.register("livejoin_cursor", Cursor)
    state, k = maintained(s, d, W.JOINS["x7"]), 3

    def side(atom: str, v: str) -> DataFrame:
        rows = op.top_k(state.live(state.tree.leaf(atom)), [F.col(v)], k, ["C"])
        return rows.groupBy("C").agg(F.sort_array(F.collect_list(v)).alias(v))

    sides = state.live(state.tree.root).select("C").join(side("orders", "O"), "C").join(side("events", "E"), "C")
    return s.sql(f"SELECT C, c.O AS O, c.E AS E FROM {{sides}} s, LATERAL livejoin_cursor(s.O, s.E, {k}) c", sides=sides)


add("cursor", _cursor, "SELECT o_custkey AS C, o_orderkey AS O, event_id AS E FROM orders JOIN events ON user_id = o_custkey WHERE o_orderkey % 10 NOT IN (0, 1) AND event_id % 10 NOT IN (0, 1) QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey, event_id) <= 3")


def _sinks(s, d):
    """One stream into each kind of sink; how many rows arrived where that can be told."""
    base = f"{shared_dir(s)}/sinks-{uuid.uuid4().hex}"
    rows = t(s, d, "events").select("event_id", "user_id")
    rows.write.parquet(f"{base}/in")
    stream, seen = sources.stream_updates(s, f"{base}/in", rows.schema), {}
    sources.stream_to(stream, "noop", f"{base}/log1")
    sources.stream_to(stream, "parquet", f"{base}/log2", f"{base}/out")
    table = sources.stream_to(stream.groupBy("user_id").count(), "memory", f"{base}/log3", mode="complete").name
    sources.stream_to(stream, lambda batch, k: seen.update({k: batch.count()}), f"{base}/log4")
    return s.createDataFrame([(s.read.parquet(f"{base}/out").count(), s.table(table).agg(F.sum("count")).first()[0], sum(seen.values()))], "files long, memory long, batches long")


add("stream_sinks", _sinks, "SELECT count(*) AS files, count(*) AS memory, count(*) AS batches FROM events")


def _versions(s, d):
    """Stored views as of each version of a state: rows of the changed atom."""
    from livejoin import workloads as W
    from livejoin.state import LIVE
    from livejoin.zset import M

    w = W.JOINS["x2"]
    store = FileStore(s)
    from livejoin.experiments import maintained

    state = maintained(s, d, w, store=store)
    leaf = state.tree.leaf("customer")
    rows = [sources.read_view(store, state.label(leaf, LIVE), v).agg(F.lit(v).cast("long").alias("version"), F.sum(M).alias("n")) for v in store.versions()]
    out = rows[0]
    for r in rows[1:]:
        out = out.union(r)
    return out


add("versioned_view", _versions, "SELECT CAST(v AS BIGINT) AS version, (SELECT count(*) FROM customer WHERE CASE v WHEN 1 THEN c_custkey % 10 <= 6 WHEN 2 THEN true ELSE c_custkey % 10 NOT IN (0, 1) END) AS n FROM (VALUES (1), (2), (3)) t(v)")
