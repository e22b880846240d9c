"""Upkeep of interval joins, windows and grouping sets; outer joins in SQL; sources, sinks and keyed streams."""

from collections import Counter
from datetime import datetime, timedelta

import pytest
from pyspark.sql import functions as F

from bagview import workloads_upkeep as up
from bagview.change import Change, ChangePair, State, Transaction, normalize_transaction
from bagview.functions import aggregates as agg
from bagview.operators import bag
from bagview.plans import cost, ir, sqlfront
from bagview.plans.net import NetEngine
from bagview.sources import readers
from bagview.streaming import feed
from tests.test_spark_core import counter


def test_interval_join_with_nulls_ties_and_empty_spans(spark):
    points = spark.createDataFrame([(1, 5), (2, 10), (2, 10), (3, None), (4, -7)], "p int, at long")
    spans = spark.createDataFrame([(1, 0, 10), (2, 10, 10), (3, 10, 0), (4, None, 9), (5, -7, 40), (5, -7, 40)], "s int, lo long, hi long")
    state = State({"p": points, "s": spans})
    e = ir.project(["p", "s"], ir.interval_join(state.bag("p"), state.bag("s"), "at", "lo", "hi", 4))
    want = lambda ps, ss: Counter((p, s) for p, at in ps for s, lo, hi in ss if None not in (at, lo, hi) and lo <= at <= hi)
    ps, ss = [tuple(r) for r in points.collect()], [tuple(r) for r in spans.collect()]
    assert counter(state.evaluate(e)) == want(ps, ss)
    t = normalize_transaction(Transaction(state, {"p": Change(points.where("p = 2").limit(1), spark.createDataFrame([(9, 10)], points.schema)), "s": Change(spans.where("s = 1"))}))
    pair = NetEngine(t).pair(e)
    new = want([ps[0], ps[1], *ps[3:], (9, 10)], ss[1:])
    assert counter(pair.removed) == want(ps, ss) - new and counter(pair.added) == new - want(ps, ss)
    plan = state.evaluate(e)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan


def test_windows_cover_each_time_width_over_slide_times(spark):
    rows = [(1, datetime(2024, 1, 1, 0, 59, 59)), (2, datetime(2024, 1, 1, 1)), (3, None)]
    state = State({"e": spark.createDataFrame(rows, "k int, ts timestamp_ntz")})
    got = counter(state.evaluate(ir.project(["k", "w"], ir.windowed(state.bag("e"), "ts", 10800, 3600, "w"))))
    start = lambda ts, i: datetime(ts.year, ts.month, ts.day, ts.hour) - timedelta(hours=i)
    assert got == Counter((k, start(ts, i)) for k, ts in rows if ts for i in range(3))
    with pytest.raises(ir.BagError):
        ir.windowed(state.bag("e"), "ts", 100, 30, "w")


def test_grouping_sets_lose_and_gain_groups(spark):
    assert agg.rollup("a", "b") == (("a", "b"), ("a",), ()) and agg.cube("a", "b") == (("a", "b"), ("a",), ("b",), ())
    df = spark.createDataFrame([(1, "x", 5), (1, "y", 6), (2, None, 7)], "a int, b string, v int")
    g = agg.GroupingSets(agg.cube("a", "b"), {"total": "v"})
    pair = ChangePair(bag.counted(df.where("a = 2")), bag.counted(spark.createDataFrame([(3, "x", 1)], df.schema)))
    got = {(r.grouping_set, r.a, r.b): (r["__rows"], int(r.total)) for r in g.advance(g.of(df), pair).collect()}
    assert got == {(0, 1, "x"): (1, 5), (0, 1, "y"): (1, 6), (0, 3, "x"): (1, 1), (1, 1, None): (2, 11), (1, 3, None): (1, 1), (2, None, "x"): (2, 6), (2, None, "y"): (1, 6), (3, None, None): (3, 12)}
    assert g.of(df.limit(0)).collect() == []


def test_sql_outer_semi_and_anti_joins(spark):
    state = State({"oa": spark.createDataFrame([(1, "x"), (1, "x"), (2, "y"), (None, "z")], "k int, v string"), "ob": spark.createDataFrame([(1, "p"), (1, "q"), (4, "r"), (None, "s")], "j int, w string")})
    for n, df in state.frames.items():
        df.createOrReplaceTempView(n)
    for how in ("LEFT", "RIGHT", "FULL", "LEFT SEMI", "LEFT ANTI"):
        cols = "k, v" if "LEFT " in how else "k, v, j, w"
        sql = f"SELECT {cols} FROM oa {how} JOIN ob ON k = j"
        e = sqlfront.parse_view(spark, sql, state)
        assert counter(state.evaluate(e)) == Counter(tuple(r) for r in spark.sql(sql).collect()), how
        with pytest.raises(sqlfront.Unsupported):
            sqlfront.parse_view(spark, sql.replace("=", "<"), state)


def test_readers_and_sinks_keep_copies(spark, tmp_path):
    rows = [(1, "a"), (1, "a"), (2, None)]
    df = readers.from_rows(spark, rows, "k int, v string")
    for fmt in ("parquet", "json", "orc", "csv"):
        readers.export_rows(bag.exact(bag.counted(df)), f"{tmp_path}/{fmt}", fmt)
        assert counter(readers.from_files(spark, fmt, f"{tmp_path}/{fmt}", "k int, v string")) == Counter(rows), fmt
    readers.export_rows(df, f"{tmp_path}/state/t.parquet")
    assert counter(readers.from_parquet(spark, f"{tmp_path}/state", ["t"]).frames["t"]) == Counter(rows)
    df.createOrReplaceTempView("rows_of_a_table")
    assert counter(readers.from_table(spark, "rows_of_a_table")) == Counter(rows)


def test_keyed_state_and_watermark_of_a_stream(spark, tmp_path):
    root = f"{tmp_path}/in"
    for k, op in ((1, "+"), (1, "+"), (2, "+"), (1, "-")):
        spark.createDataFrame([(k, op, datetime(2024, 1, 1, k))], "k int, __op string, ts timestamp_ntz").coalesce(1).write.mode("append").parquet(root)
    schema = spark.read.parquet(root).schema
    last = {}

    def take(df, _):
        last.update({r.k: r.copies for r in df.collect()})

    counts = feed.stateful_counts(feed.read_changes(spark, root, schema), "k")
    counts.writeStream.outputMode("update").option("checkpointLocation", f"{tmp_path}/c1").foreachBatch(take).trigger(availableNow=True).start().awaitTermination()
    assert last == {1: 1, 2: 1}
    late = feed.watermarked(feed.read_changes(spark, root, schema), "ts", "1 hour").groupBy(F.window("__event_time", "1 hour")).count()
    late.writeStream.format("memory").queryName("late_windows").outputMode("complete").option("checkpointLocation", f"{tmp_path}/c2").trigger(availableNow=True).start().awaitTermination()
    assert sorted(r["count"] for r in spark.table("late_windows").collect()) == [1, 3]


def test_space_and_ratio_of_change_driven_evaluation():
    schema = (("k", up.ir.T.LongType()),)
    a, b, d = (ir.stored(n, schema) for n in ("a", "b", "a~removed"))
    env = cost.CostEnv({"a": 100, "b": 1000}, {"a~removed": 3})
    assert cost.space_view(ir.monus(a, b), env) == 1100 and cost.space_delta(ir.monus(d, b), env) == 3 and cost.space_delta(ir.meet(d, b), env) == 3
    steered = frozenset({"a~removed"})
    assert cost.is_change_steered(ir.monus(d, b), steered) and cost.is_change_steered(ir.meet(b, d), steered) and not cost.is_change_steered(ir.add(d, b), steered) and not cost.is_change_steered(ir.monus(b, d), steered)
