"""Queries for the operators around the algebra: joins, set operators, computed columns, groups, windows, streams."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from bagview.change import Change, State, Transaction, normalize_transaction, refresh
from bagview.functions import aggregates as agg
from bagview.operators import bag, relational
from bagview.operators.durable import durable, shared_dir
from bagview.plans import cost, ir, sqlfront
from bagview.plans.ir import MULT
from bagview.plans.net import NetEngine
from bagview.sources.store import Store
from bagview.streaming import feed
from bagview.workloads import LINEAR, SLICES, UNPAID, Base, Workload, _A, _B, _one_row, _slices, add_query, cents, output, pair_by, register, table

ORDERS = Base("SELECT o_orderkey AS ok, o_custkey AS ck FROM orders", "SELECT o_orderkey AS ok, o_custkey AS ck FROM orders WHERE o_orderkey % 50 = 3", "SELECT o_orderkey AS ok, o_custkey + 1 AS ck FROM orders WHERE o_orderkey % 60 = 7")
PEOPLE = Base("SELECT c_custkey AS cust, c_nationkey AS nat FROM customer", "SELECT c_custkey AS cust, c_nationkey AS nat FROM customer WHERE c_custkey % 25 = 4", "SELECT c_custkey AS cust, c_nationkey AS nat FROM customer WHERE c_custkey % 40 = 6")
_ON = [("ck", "cust")]
_SOME = "SELECT c_custkey AS cust, c_nationkey AS nat FROM customer WHERE c_custkey % 3 > 0"
_SOME_PEOPLE = Base(_SOME, f"{_SOME} AND c_custkey % 25 = 4", f"{_SOME} AND c_custkey % 40 = 7")


def _joined(build, sql: str, columns: list[str], people: Base = PEOPLE) -> Workload:
    return Workload({"o": ORDERS, "c": people}, lambda s: build(s.bag("o"), s.bag("c")), sql, columns)


JOINS = {
    "inner": _joined(lambda o, c: ir.equi_join(o, c, _ON), "SELECT ok, ck, cust, nat FROM {o} AS o JOIN {c} AS c ON ck = cust", ["ok", "ck", "cust", "nat"]),
    "semi": _joined(lambda o, c: ir.semi_join(o, c, _ON), "SELECT ok, ck FROM {o} AS o WHERE ck IN (SELECT cust FROM {c})", ["ok", "ck"], _SOME_PEOPLE),
    "anti": _joined(lambda o, c: ir.anti_join(o, c, _ON), "SELECT ok, ck FROM {o} AS o WHERE ck NOT IN (SELECT cust FROM {c})", ["ok", "ck"], _SOME_PEOPLE),
    "left": _joined(lambda o, c: ir.outer_join(o, c, _ON, "left"), "SELECT ok, ck, cust, nat FROM {o} AS o LEFT JOIN {c} AS c ON ck = cust", ["ok", "ck", "cust", "nat"], _SOME_PEOPLE),
    "full": _joined(lambda o, c: ir.outer_join(o, c, _ON, "full"), "SELECT ok, ck, cust, nat FROM {o} AS o FULL JOIN {c} AS c ON ck = cust", ["ok", "ck", "cust", "nat"], _SOME_PEOPLE),
}
for _name, _w in JOINS.items():
    register(f"join_{_name}", _w, "net", ("old", "removed", "added"))
# the whole customer table; orders without partner come from the transaction, which removes customers
for _name in ("semi", "anti", "left", "full"):
    register(f"join_{_name}_all", Workload(JOINS[_name].bases | {"c": PEOPLE}, JOINS[_name].view, JOINS[_name].sql, JOINS[_name].columns), "net")
register("join_inner_recursive", JOINS["inner"], "recursive", ("removed", "added"))
_NATIONS = Base("SELECT n_nationkey AS n, n_regionkey AS r FROM nation", "SELECT n_nationkey AS n, n_regionkey AS r FROM nation WHERE n_nationkey = 4")
_REGIONS = Base("SELECT r_regionkey AS lo, r_regionkey + 1 AS hi FROM region")
register("join_range", Workload({"na": _NATIONS, "re": _REGIONS}, lambda s: ir.range_join(s.bag("na"), s.bag("re"), "r", "lo", "hi"), "SELECT n, r, lo, hi FROM {na} AS a JOIN {re} AS b ON r >= lo AND r <= hi", ["n", "r", "lo", "hi"]), "net")

SETS = {
    "union": _slices(lambda s: ir.set_union(s.bag("a"), s.bag("b")), f"{_A} UNION {_B}"),
    "intersect": _slices(lambda s: ir.set_intersect(s.bag("a"), s.bag("b")), f"{_A} INTERSECT {_B}"),
    "except": _slices(lambda s: ir.set_except(s.bag("a"), s.bag("b")), f"{_A} EXCEPT {_B}"),
}
for _name, _w in SETS.items():
    register(f"set_{_name}", _w, "net", ("old", "removed", "added"))
_COMPUTED = {"code": ("concat(rf, '-', CAST(pk % 10 AS STRING))", T.StringType()), "half": ("CAST(floor(pk / 2) AS BIGINT)", T.LongType())}
register("extend", _slices(lambda s: ir.project(["code", "half"], ir.extend(_COMPUTED, s.bag("a"))), "SELECT concat(rf, '-', CAST(pk % 10 AS VARCHAR)) AS code, CAST(floor(pk / 2) AS BIGINT) AS half FROM {a}", ["code", "half"]), "net", ("old", "removed", "added"))
register("rename", _slices(lambda s: ir.monus(ir.rename({"pk": "x"}, s.bag("a")), ir.rename({"pk": "x"}, s.bag("c"))), "(SELECT pk AS x, rf FROM {a}) EXCEPT ALL (SELECT pk AS x, rf FROM {c})", ["x", "rf"]), "recursive", ("old", "removed", "added"))


def _grouped(spark: SparkSession, sf_dir: str) -> DataFrame:
    t, e, pair = pair_by(UNPAID, "net", spark, sf_dir)
    g = agg.GroupedSums(("pid",), {"total": "cost"})
    done = g.advance(g.of(t.lowering(driven=False).bag(e)), pair)
    return done.select("pid", F.col("__rows").cast("long").alias("n"), F.col("total").cast("long").alias("total"))


add_query("grouped_sums", _grouped, f"{UNPAID._with('new')} SELECT pid, CAST(COUNT(*) AS BIGINT) AS n, CAST(SUM(cost) AS BIGINT) AS total FROM out GROUP BY pid")


def _distinct_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    t, e = UNPAID.transaction(spark, sf_dir)
    view = ir.dedup(ir.project(["pid"], e))
    state = agg.count_state().start(t.lowering(driven=False).bag(view)).advance(NetEngine(t).pair(view))
    return _one_row(spark, n=state.value)


add_query("agg_count_distinct", _distinct_count, f"{UNPAID._with('new')} SELECT CAST(COUNT(DISTINCT pid) AS BIGINT) AS n FROM out")


def _top(spark: SparkSession, sf_dir: str) -> DataFrame:
    t, e, pair = pair_by(UNPAID, "net", spark, sf_dir)
    old = t.lowering(driven=False).bag(e)
    top = agg.TopK(5, ("cost DESC", "pid"), 40)
    held, _ = top.advance(top.start(old), pair, lambda: refresh(old, pair))
    return spark.createDataFrame([(r["pid"], r["cost"], r[MULT]) for r in held[:5]], "pid long, cost long, copies long")


add_query("top_k", _top, f"{UNPAID._with('new')} SELECT pid, cost, COUNT(*) AS copies FROM out GROUP BY pid, cost ORDER BY cost DESC, pid LIMIT 5")


def _regrouped(view):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        w = JOINS["inner"]
        t, _ = w.transaction(spark, sf_dir)
        old, leaf = t.state.frames["o"], t.state.bag("o")
        pair = relational.regroup(bag.counted(old), NetEngine(t).pair(leaf), ["ck"], view)
        return output(refresh(bag.counted(view(bag.rows(bag.counted(old)))), pair))

    return run


add_query("window_rank", _regrouped(lambda df: relational.window_view(df, ["ck"], ["ok"], {"place": "dense_rank()", "running": "sum(ok)", "before": "min(ok)"})), f"{JOINS['inner']._with('new')} SELECT ok, ck, CAST(dense_rank() OVER w AS INTEGER) AS place, CAST(sum(ok) OVER w AS BIGINT) AS running, min(ok) OVER w AS before, CAST(1 AS BIGINT) AS copies FROM o_new WINDOW w AS (PARTITION BY ck ORDER BY ok)")


def _asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    errors = e.where("event_type = 'error'").select("user_id", F.col("ts").alias("error_ts"), F.col("event_id").alias("error_id"))
    left = e.where("event_type <> 'error'").select("event_id", "user_id", "ts")
    return relational.asof_join(left, errors, ["user_id"], "ts", "error_ts", ["error_ts", "error_id"]).select("event_id", "user_id", "error_id")


add_query("join_asof", _asof, """SELECT l.event_id, l.user_id, r.error_id FROM (SELECT * FROM events WHERE event_type <> 'error') AS l
ASOF LEFT JOIN (SELECT user_id, ts, MAX(event_id) AS error_id FROM events WHERE event_type = 'error' GROUP BY user_id, ts) AS r ON l.user_id = r.user_id AND l.ts >= r.ts""")


def _interval(only: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        points = table(spark, sf_dir, "part").select("p_partkey", F.expr(cents("p_retailprice")).alias("price"))
        spans = table(spark, sf_dir, "supplier").where(only).select("s_suppkey", (F.col("s_suppkey") * 500).alias("low"), (F.col("s_suppkey") * 500 + 1000).alias("high"))
        return relational.interval_join(points, spans, "price", "low", "high", 1000).groupBy("s_suppkey").agg(F.count("*").alias("n"))

    return run


add_query("join_interval", _interval("s_suppkey % 10 = 1"), f"SELECT s_suppkey, COUNT(*) AS n FROM part JOIN supplier ON {cents('p_retailprice')} BETWEEN s_suppkey * 500 AND s_suppkey * 500 + 1000 WHERE s_suppkey % 10 = 1 GROUP BY s_suppkey")
# every supplier meets every part
add_query("join_interval_all", _interval("true"), f"SELECT s_suppkey, COUNT(*) AS n FROM part JOIN supplier ON {cents('p_retailprice')} BETWEEN s_suppkey * 500 AND s_suppkey * 500 + 1000 GROUP BY s_suppkey")


def _sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = table(spark, sf_dir, "lineitem").select("l_returnflag", "l_linestatus", F.expr("CAST(l_quantity AS BIGINT)").alias("q"))
    return relational.grouping_sets(li, [["l_returnflag", "l_linestatus"], ["l_returnflag"], []], {"total": "q"}).drop("grouping_set")


add_query("grouping_sets", _sets, "SELECT l_returnflag, l_linestatus, COUNT(*) AS rows, CAST(SUM(CAST(l_quantity AS BIGINT)) AS BIGINT) AS total FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
add_query("read_sorted", lambda s, d: relational.read_sorted(bag.counted(table(s, d, "nation").select("n_name", "n_regionkey")), ["n_regionkey DESC", "n_name"], 7, 2), "SELECT n_name, n_regionkey FROM nation ORDER BY n_regionkey DESC, n_name LIMIT 7 OFFSET 2")
add_query("window_tumbling", lambda s, d: feed.windowed(table(s, d, "events"), "ts", "1 hour").groupBy("window_start", "event_type").agg(F.count("*").alias("n")), "SELECT date_trunc('hour', ts) AS window_start, event_type, COUNT(*) AS n FROM events GROUP BY ALL")
add_query("window_sessions", lambda s, d: feed.sessions(table(s, d, "events"), "user_id", "ts", "30 minutes"), """WITH m AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
g AS (SELECT user_id, ts, SUM(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM m)
SELECT user_id, MIN(ts) AS session_start, MAX(ts) + INTERVAL 30 MINUTE AS session_end, COUNT(*) AS rows FROM g GROUP BY user_id, k""")

# --- streams and storage


def _store_of(spark: SparkSession) -> Store:
    return Store(spark, f"{shared_dir(spark)}/store-{uuid.uuid4().hex}", 4)


def _stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events arrive in ten micro-batches; an eleventh takes some error rows back."""
    root = f"{shared_dir(spark)}/feed-{uuid.uuid4().hex}"
    events = table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.expr(cents("value")).alias("amount"))
    schema = T.StructType([*events.schema.fields, T.StructField("__op", T.StringType())])
    for i in range(10):
        events.where(F.col("event_id") % 10 == i).withColumn("__op", F.lit("+")).coalesce(1).write.mode("append").parquet(root)
    events.where("event_type = 'error' AND event_id % 2 = 0").withColumn("__op", F.lit("-")).coalesce(1).write.mode("append").parquet(root)
    store = _store_of(spark)
    store.create({"ev": events.where(F.lit(False))})
    view = ir.project(["user_id", "event_type"], store.state().bag("ev"))
    store.create({"by_user": events.select("user_id", "event_type").where(F.lit(False))})
    feed.maintain(store, "ev", {"by_user": view}, feed.read_changes(spark, root, schema, files_per_batch=4), f"{root}-checkpoint").awaitTermination()
    return output(store.read("by_user"))


add_query("stream_view_final", _stream, "SELECT user_id, event_type, COUNT(*) AS copies FROM events WHERE NOT (event_type = 'error' AND event_id % 2 = 0) GROUP BY user_id, event_type")


def _stored_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    t, e = LINEAR.transaction(spark, sf_dir)
    store = _store_of(spark)
    store.create({**t.state.frames, "view": t.lowering(driven=False).bag(e)})
    at = store.state(names=list(SLICES))
    moved = Transaction(at, t.changes, normal=True)
    store.commit(moved, {"view": e}, ("one", 1))
    store.commit(moved, {"view": e}, ("one", 1))  # the ledger knows it
    store.compact("view")
    return output(store.read("view"))


add_query("store_commit", _stored_view, LINEAR.oracle("new"))


def _sql_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    state = LINEAR.state(spark, sf_dir)
    for n, df in state.frames.items():
        bag.rows(df).createOrReplaceTempView(n)
    e = sqlfront.parse_view(spark, "SELECT DISTINCT pk, rf FROM ((SELECT pk, rf FROM a EXCEPT ALL SELECT pk, rf FROM b) UNION ALL (SELECT pk, rf FROM a INTERSECT ALL SELECT pk, rf FROM c)) AS u WHERE rf <> 'N'", state)
    t, _ = LINEAR.transaction(spark, sf_dir)
    return output(refresh(t.lowering(driven=False).bag(e), NetEngine(t).pair(e)))


add_query("sql_view_new", _sql_view, LINEAR.oracle("new"))


def _costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recomputation cost of the unpaid view and the change-driven cost of both change expressions, retrieval 1."""
    t, e = UNPAID.transaction(spark, sf_dir)
    env = cost.measure(t)
    env.size = {n: df.agg(F.sum(MULT)).first()[0] for n, df in t.state.frames.items()}
    env.change = {n: bag.counted(df).agg(F.coalesce(F.sum(MULT), F.lit(0))).first()[0] for n, df in t.frames.items()}
    from bagview.plans.propagate import propagate

    gone, new = propagate(t, e)
    return _one_row(spark, recompute=int(cost.t_view(e, env)), removed_side=int(cost.t_delta(gone, env)), added_side=int(cost.t_delta(new, env)))


_COUNTS = f"{UNPAID._with('old')}, p_out AS (SELECT * FROM paid_old EXCEPT ALL SELECT * FROM paid_new), p_in AS (SELECT * FROM paid_new EXCEPT ALL SELECT * FROM paid_old), k AS (SELECT (SELECT COUNT(*) FROM s1_old) AS a, (SELECT COUNT(*) FROM s2_old) AS b, (SELECT COUNT(*) FROM paid_old) AS c, (SELECT COUNT(*) FROM p_out) AS o, (SELECT COUNT(*) FROM p_in) AS i)"
# the removed side meets what is newly paid with the view (three stored bags); the added side takes right's lead off
add_query("cost_unpaid", _costs, f"{_COUNTS} SELECT CAST(a + b + c AS BIGINT) AS recompute, CAST(LEAST(3 * i, (a + b) * 1) AS BIGINT) * 1 AS removed_side, CAST(3 * o AS BIGINT) AS added_side FROM k")
