"""Lowering, engines, aggregates, store, streams and plans on Spark."""

import contextlib
import io
import random
from collections import Counter

import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

from __spark_entry__ import queries
from bagview import baselines, workloads
from bagview.change import Change, ChangePair, IntegrityRule, State, Transaction, excess_tuples, is_solution, is_strongly_minimal, is_weakly_minimal, normalize_transaction, preview_expr, refresh
from bagview.functions import aggregates as agg
from bagview.operators import bag, relational
from bagview.plans import cost, ir, sqlfront
from bagview.plans.explain import explain
from bagview.plans.ir import MULT
from bagview.plans.net import NetEngine
from bagview.plans.propagate import propagate
from bagview.sources.store import CommitConflict, Store
from bagview.streaming import feed
from tests.test_local import K, random_view, value

KV = "k int, v string"


def counter(df):
    out = Counter()
    for r in bag.counted(df).collect():
        out[tuple(r)[:-1]] += r[MULT]
    return +out


def frame(spark, c, schema="k int"):
    return spark.createDataFrame([t for t, n in c.items() for _ in range(n)], schema)


@pytest.mark.parametrize("seed", range(2))
def test_all_engines_agree_with_the_laws(spark, seed):
    rnd = random.Random(seed + 50)
    old = {n: Counter({(k if k else None,): rnd.randrange(4) for k in range(4)}) for n in "ABC"}
    gone = {n: Counter({(k if k else None,): rnd.randrange(4) for k in range(4)}) for n in "AB"}
    new = {n: Counter({(k if k else None,): rnd.randrange(3) for k in range(5)}) for n in "AB"}
    after = {n: (old[n] - gone.get(n, Counter())) + new.get(n, Counter()) for n in "ABC"}
    state = State({n: frame(spark, +c) for n, c in old.items()})
    raw = Transaction(state, {n: Change(frame(spark, +gone[n]), frame(spark, +new[n])) for n in "AB"})
    t = normalize_transaction(raw)
    for n in "AB":
        assert counter(t.all_frames[f"{n}~removed"]) == old[n] - after[n] and counter(t.all_frames[f"{n}~added"]) == after[n] - old[n]
    nulls = lambda s: {k: Counter({x: m for x, m in v.items()}) for k, v in s.items()}
    done = 0
    while done < 2:
        e = random_view(rnd, 3)
        if any(n.op == "select" for n in ir.walk(e)):
            continue
        done += 1
        want_old, want_new = value(e, nulls(old)), value(e, nulls(after))
        low = t.lowering(driven=False)
        assert counter(low.bag(e)) == want_old
        assert counter(t.lowering(driven=False).bag(preview_expr(t, e))) == want_new
        for pair in (NetEngine(t).pair(e), baselines.symbolic_pair(t, e), baselines.symbolic_pair(t, e, driven=False)):
            assert (counter(pair.removed), counter(pair.added)) == (want_old - want_new, want_new - want_old), e
        assert counter(refresh(low.bag(e), pair)) == want_new
        assert is_solution(low.bag(e), frame(spark, want_new), pair) and is_strongly_minimal(low.bag(e), pair) and excess_tuples(low.bag(e), pair) == 0


def test_hand_written_bags(spark):
    s = spark.createDataFrame([(1, "x")] * 2 + [(2, None)] * 3 + [(None, None)], KV)
    t = spark.createDataFrame([(1, "x"), (2, None), (3, "y"), (3, "y")], KV)
    state = State({"s": s, "t": t})
    a, b = state.bag("s"), state.bag("t")
    assert counter(state.evaluate(ir.monus(a, b))) == {(1, "x"): 1, (2, None): 2, (None, None): 1}
    assert counter(state.evaluate(ir.meet(a, b))) == {(1, "x"): 1, (2, None): 1}
    assert counter(state.evaluate(ir.join_max(a, b))) == {(1, "x"): 2, (2, None): 3, (None, None): 1, (3, "y"): 2}
    assert counter(state.evaluate(ir.select("v = 'x' OR v <> 'x'", a))) == {(1, "x"): 2}
    assert bag.multiplicity(s, {"k": 2, "v": None}) == 3 and bag.multiplicity(s, {"k": 9, "v": None}) == 0
    d = spark.createDataFrame([(0.0,), (-0.0,), (float("nan"),), (float("nan"),)], "d double")
    assert sorted(r[MULT] for r in bag.exact(bag.counted(d)).collect()) == [2, 2]
    m = spark.createDataFrame([({"a": 1},), ({"a": 1},), ({"b": 2},)], "m map<string,int>")
    assert sorted(r[MULT] for r in bag.exact(bag.counted(m)).collect()) == [1, 2]
    assert bag.bag_equal(s, s.orderBy("k")) and not bag.bag_equal(s, t) and bag.is_empty(s.limit(0))
    assert sorted(map(tuple, bag.rows(bag.exact(bag.counted(s))).collect()), key=str) == sorted(map(tuple, s.collect()), key=str)
    with pytest.raises(ir.BagError):
        state.bag("nothing")
    many = spark.createDataFrame([(1, 2**40)], f"k int, {MULT} long")
    big = State({"p": many, "q": many.withColumnRenamed("k", "j")})
    with pytest.raises(Exception, match="64 bits"):
        big.evaluate(ir.product(big.bag("p"), big.bag("q"))).collect()


def test_minimality_checks_and_trivial_pairs(spark):
    old = frame(spark, {(1,): 2})
    some = lambda **c: frame(spark, {(int(k[1:]),): n for k, n in c.items()})
    assert is_weakly_minimal(old, ChangePair(bag.counted(some(k1=1)), bag.counted(some(k1=1))))
    assert not is_strongly_minimal(old, ChangePair(bag.counted(some(k1=1)), bag.counted(some(k1=1))))
    assert excess_tuples(old, ChangePair(bag.counted(some(k1=3)), bag.counted(some(k1=1)))) == 2
    state = State({"A": old})
    t = normalize_transaction(Transaction(state, {"A": Transaction.update(some(k1=1), some(k7=1))}))
    pair = baselines.trivial_pair(t, state.bag("A"))
    assert counter(pair.removed) == {(1,): 2} and counter(pair.added) == {(1,): 1, (7,): 1}
    assert counter(t.apply().frames["A"]) == {(1,): 1, (7,): 1}
    rule = IntegrityRule(ir.select("k = 7", state.bag("A")))
    assert not rule.check(t) and IntegrityRule(ir.select("k = 8", state.bag("A"))).check(t)


def plan(df):
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def test_contradictory_deletion_scans_nothing(spark):
    t, e = workloads.contradiction(spark, "/root/testdata/sf0.001")
    gone, new = propagate(t, e)
    assert gone.op == "empty" and new.op == "empty"
    assert "Scan parquet" not in plan(t.lowering(driven=False).bag(gone))


def test_driven_retrieval_shuffles_no_base(spark, tmp_path):
    spark.range(20000).select((F.col("id") % 5000).cast("int").alias("k")).write.parquet(f"{tmp_path}/b")
    base = spark.read.parquet(f"{tmp_path}/b")
    state = State({"A": base, "B": base})
    t = normalize_transaction(Transaction(state, {"A": Change(None, frame(spark, {(1,): 1, (2,): 9}))}))
    low = t.lowering()
    df = low.bag(ir.monus(t.added(state.bag("A")), state.bag("B")))
    text = plan(df)
    assert "BroadcastHashJoin" in text and "LeftSemi" in text and "SortMergeJoin" not in text
    assert low.trace == ["monus: left arm drives"]
    assert counter(df) == {(2,): 5}
    text = explain(ir.monus(state.bag("A"), state.bag("B")), t, cost.measure(t))
    assert "ratio" in text and "left arm drives" in text


@pytest.mark.parametrize("name,outcome", [("min_case_a", "added"), ("min_case_b", "kept"), ("min_case_c", "recompute"), ("min_case_d", "added"), ("min_case_e", "recompute"), ("min_case_e_copies", "copies"), ("min_case_f", "kept"), ("min_case_tie", "added"), ("max_case_c", "recompute"), ("max_case_e_copies", "copies")])
def test_every_branch_of_extremes(spark, name, outcome):
    assert workloads.extreme_state(name, spark, "/root/testdata/sf0.001").outcome == outcome


def test_aggregates_on_empty_and_null_values(spark):
    none = spark.createDataFrame([], "x long")
    pair = ChangePair(bag.counted(none), bag.counted(spark.createDataFrame([(3,), (None,), (5,), (5,)], "x long")))
    assert agg.total_state("x").start(none).value == 0 and agg.avg_state("x").start(none).value is None and agg.stdev_state("x").start(none).value is None
    assert agg.count_state().start(none).advance(pair).value == 4
    assert agg.avg_state("x").start(none).advance(pair).value == 13 / 3
    assert agg.variance_state("x", False).start(none).advance(pair).value == pytest.approx(8 / 9)
    assert agg.min_state("x").start(none).value is None and agg.min_state("x").start(none).advance(pair).value == 3
    with pytest.raises(ir.BagError):
        agg.min_state("x").start(spark.createDataFrame([(3,)], "x long")).advance(ChangePair(bag.counted(spark.createDataFrame([(1,)], "x long")), bag.counted(none)))
    g = agg.GroupedSums(("k",), {"s": "x"})
    old = spark.createDataFrame([(1, 5), (1, 6), (None, 2)], "k int, x long")
    gone = spark.createDataFrame([(None, 2), (1, 5)], "k int, x long")
    out = g.advance(g.of(old), ChangePair(bag.counted(gone), bag.counted(gone.limit(0)))).collect()
    assert [(r.k, r["__rows"], int(r.s)) for r in out] == [(1, 1, 6)]


def test_store_versions_ledger_and_buckets(spark, tmp_path):
    store = Store(spark, f"file://{tmp_path}/s", 4)
    store.create({"A": frame(spark, {(1,): 2, (2,): 1, (None,): 1}), "V": frame(spark, {(1,): 1, (2,): 1, (None,): 1})})
    view = ir.dedup(store.state().bag("A"))
    t = feed.transaction_of(store, "A", spark.createDataFrame([(1, "-"), (2, "-"), (3, "+"), (3, "+"), (9, "+"), (9, "-")], "k int, __op string"))
    before = store.version()
    assert store.commit(t, {"V": view}, ("b", 1)) == before + 1 and store.commit(t, {"V": view}, ("b", 1)) is None and store.commit(t, {"V": view}, ("b", 0)) is None
    assert counter(store.read("A")) == {(1,): 1, (3,): 2, (None,): 1} and counter(store.read("V")) == {(1,): 1, (3,): 1, (None,): 1}
    assert counter(store.read("A", before)) == {(1,): 2, (2,): 1, (None,): 1}
    store.compact("A")
    assert counter(store.read("A")) == {(1,): 1, (3,): 2, (None,): 1}
    parts = [counter(store.read("A", buckets=[b])) for b in range(4)]
    assert sum(parts, Counter()) == counter(store.read("A"))
    assert set(store.touched_buckets(NetEngine(t).pair(t.state.bag("A")))) <= set(range(4))


def test_feed_hands_pairs_to_callbacks_once(spark, tmp_path):
    store = Store(spark, f"file://{tmp_path}/s", 2)
    store.create({"A": frame(spark, {(1,): 1}), "V": frame(spark, {(1,): 1})})
    seen = []
    batch = spark.createDataFrame([(1, "-"), (4, "+")], "k int, __op string")
    for _ in range(2):
        feed.apply_batch(store, "A", {"V": store.state().bag("A")}, batch, ("x", 0), lambda n, p: seen.append((n, counter(p.removed), counter(p.added), store.version())))
    assert seen == [("V", {(1,): 1}, {(4,): 1}, 2)]  # after the commit


def test_of_two_writers_the_second_loses_nothing(spark, tmp_path):
    store = Store(spark, f"file://{tmp_path}/s", 2)
    store.create({"A": frame(spark, {(1,): 1})})
    change = lambda k: feed.transaction_of(store, "A", spark.createDataFrame([(k, "+")], "k int, __op string"))
    first, second, stale = change(2), change(3), store.manifest()
    store.commit(first, {})
    with pytest.raises(CommitConflict):
        store.commit(second, {})
    with pytest.raises(CommitConflict):
        store._publish(stale)
    assert not store.files.publish("manifest-000000002.json", "{}")
    assert counter(store.read("A")) == {(1,): 1, (2,): 1} and store.version() == 2
    assert not [n for n in store.files.names() if n.startswith("_draft")]
    real, raced = store.commit, []

    def commit(t, views, batch, engine):
        if not raced:
            raced.append(real(change(7), {}))
        return real(t, views, batch, engine)

    store.commit = commit
    assert feed.apply_batch(store, "A", {}, spark.createDataFrame([(3, "+")], "k int, __op string"), ("f", 0))
    assert counter(store.read("A")) == {(1,): 1, (2,): 1, (3,): 1, (7,): 1}


def test_two_feeds_and_a_new_checkpoint_lose_nothing(spark, tmp_path):
    store = Store(spark, f"file://{tmp_path}/s", 2)
    store.create({"A": frame(spark, {(0,): 1})})
    for k, checkpoint in ((1, "one"), (2, "two"), (1, "one"), (2, "three")):
        spark.createDataFrame([(k, "+")], "k int, __op string").write.mode("overwrite").parquet(f"{tmp_path}/in{k}")
        stream = feed.read_changes(spark, f"{tmp_path}/in{k}", "k int, __op string", files_per_batch=100)
        feed.maintain(store, "A", {}, stream, f"file://{tmp_path}/{checkpoint}").awaitTermination()
    assert counter(store.read("A")) == {(0,): 1, (1,): 2, (2,): 2} and len(store.manifest()["ledger"]) == 3


def test_sql_views(spark):
    state = State({"sa": spark.createDataFrame([(1, "x"), (1, "x"), (2, "y"), (3, "O''r")], KV), "sb": spark.createDataFrame([(1, "x"), (4, "z")], "j int, w string")})
    for n, df in state.frames.items():
        df.createOrReplaceTempView(n)
    for sql in (
        "SELECT k FROM sa WHERE k >= 1 AND v <> 'y'", "SELECT k AS a, v FROM sa UNION ALL SELECT j, w FROM sb", "SELECT k, v FROM sa EXCEPT ALL SELECT j, w FROM sb", "SELECT k, v FROM sa EXCEPT SELECT j, w FROM sb",
        "SELECT k, v FROM sa INTERSECT ALL SELECT j, w FROM sb", "SELECT DISTINCT v FROM sa", "SELECT v, w FROM sa JOIN sb ON k = j", "SELECT v, w FROM sa JOIN sb ON k < j", "SELECT k FROM sa LEFT JOIN sb ON k = j", "SELECT k + 1 AS n, v FROM sa", "SELECT v FROM sa x WHERE x.v = 'a.b' OR x.k = 2",
    ):
        e = sqlfront.parse_view(spark, sql, state)
        assert counter(state.evaluate(e)) == Counter(tuple(r) for r in spark.sql(sql).collect()), sql
    for sql in ("SELECT max(k) AS m FROM sa", "SELECT k FROM sa ORDER BY k", "SELECT k FROM sa LEFT JOIN sb ON k < j"):
        with pytest.raises(sqlfront.Unsupported):
            sqlfront.parse_view(spark, sql, state)


def test_costs_of_the_worked_examples(spark):
    names = ("s1", "s2", "paid")
    state = State({n: spark.createDataFrame([], "pid long, cost long, x int") for n in names})
    one = spark.createDataFrame([], "pid long, cost long, x int")
    t = Transaction(state, {"paid": Change(one, one)}, normal=True)
    s1, s2, paid = (ir.project(["pid", "cost"], state.bag(n)) for n in names)
    view = ir.monus(ir.add(s1, s2), paid)
    env = cost.CostEnv({"s1": 1000, "s2": 2000, "paid": 500}, {"paid~removed": 10, "paid~added": 7}, retrieval=3)
    assert cost.t_view(view, env) == 3500
    gone, new = propagate(t, view)
    costs = cost.t_delta(new, env)
    env.change["paid~removed"] = 20
    assert cost.t_delta(new, env) == 2 * costs  # linear in the removed payments
    env.retrievable = frozenset(map(id, (ir.add(s1, s2), paid)))
    assert cost.t_delta(new, env) < 2 * costs
    assert cost.relative_change(t, env) == 27 / 500 and cost.total_relative_change(t, env, list(names)) == 27 / 500
    assert not cost.is_linear_class(view) and cost.is_linear_class(ir.monus(state.bag("s1"), state.bag("s2")))
    ratios = []
    for d in (1000, 100, 10, 1):
        env.change = {"paid~removed": d, "paid~added": d}
        ratios.append(cost.cost_ratio(t, view, env))
    assert ratios == sorted(ratios, reverse=True) and ratios[-1] < 0.02
    r1, r2, r3 = (ir.stored(n, s) for n, s in (("r1", (("a", T.LongType()), ("b", T.LongType()))), ("r2", (("a", T.LongType()),)), ("r3", (("b", T.LongType()),))))
    env = cost.CostEnv({"r1": 100, "r2": 100, "r3": 100}, {}, 2)
    assert cost.t_view(ir.meet(r1, ir.product(r2, r3)), env) == 100 + 100 * 100
    assert cost.t_delta(ir.meet(r1, ir.product(r2, r3)), env) == 100 * 4  # driven recomputation is linear too


def test_relational_helpers(spark):
    df = spark.createDataFrame([(1, 10), (1, 20), (2, 5)], "k int, v int")
    pair = ChangePair(bag.counted(spark.createDataFrame([(1, 10)], "k int, v int")), bag.counted(spark.createDataFrame([(2, 1)], "k int, v int")))
    view = lambda x: relational.window_view(x, ["k"], ["v"], {"r": "row_number()"})
    out = relational.regroup(df, pair, ["k"], view)
    assert counter(out.removed) == {(1, 10, 1): 1, (1, 20, 2): 1, (2, 5, 1): 1} and counter(out.added) == {(1, 20, 1): 1, (2, 1, 1): 1, (2, 5, 2): 1}
    assert relational.count_distinct(df, "k") == 2 and relational.approx_distinct(df, "k") == 2
    running = relational.frame_view(df, ["k"], ["v"], "s", lambda: F.sum("v"), rows=(-1, 0))
    assert sorted(tuple(r) for r in running.collect()) == [(1, 10, 10), (1, 20, 30), (2, 5, 5)]


def test_entry_and_registry_without_extras():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert len(workloads.QUERIES) > 150 and set(workloads.QUERIES) == set(workloads.ORACLES)


def test_interval_join_of_every_supplier_equals_brute_force(spark):
    sf = "/root/testdata/sf0.1"
    got = Counter({r.s_suppkey: r.n for r in queries()["join_interval_all"](spark, sf).collect()})
    prices = [round(r.p_retailprice * 100) for r in spark.read.parquet(f"{sf}/part.parquet").collect()]
    keys = [r.s_suppkey for r in spark.read.parquet(f"{sf}/supplier.parquet").collect()]
    want = Counter({k: sum(k * 500 <= p <= k * 500 + 1000 for p in prices) for k in keys})
    assert got == +want and any(k % 10 != 1 for k in got)


def test_joins_of_all_customers_equal_brute_force(spark):
    sf = "/root/testdata/sf0.001"
    orders = [(r.o_orderkey, r.o_custkey) for r in spark.read.parquet(f"{sf}/orders.parquet").collect()]
    people = {r.c_custkey for r in spark.read.parquet(f"{sf}/customer.parquet").collect()}
    got = counter(queries()["join_semi_all_old"](spark, sf).select("ok", "ck", F.col("copies").alias(MULT)))
    assert got == Counter(x for x in orders if x[1] in people) and any(ck % 3 == 0 for _, ck in got)


def test_driven_recomputation_finds_its_arm(spark):
    t, e = workloads.MINPROD.transaction(spark, "/root/testdata/sf0.001")
    low = t.lowering()
    got = low.bag(preview_expr(t, e))
    assert any("arm drives" in x for x in low.trace)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan
    assert counter(got) == counter(baselines.recompute(t, e))


def test_total_change_is_taken_against_every_bag(spark):
    few, many = spark.range(4).toDF("k"), spark.range(100).toDF("k")
    state = State({"few": few, "many": many})
    t = normalize_transaction(Transaction(state, {"many": Change(many.where("k < 2"), many.limit(0))}))
    env = cost.CostEnv(size={"few": 4.0, "many": 100.0}, change={"many~removed": 2.0, "many~added": 0.0})
    assert cost.total_relative_change(t, env) == 0.5 and cost.relative_change(t, env) == 0.02
