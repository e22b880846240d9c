from collections import Counter

import pandas as pd
from pyspark.sql import types as T

from bagview.change import Change, State, Transaction
from bagview.functions.pure import register_pure
from bagview.maintain import maintain
from bagview.operators import bag
from bagview.plans import ir
from bagview.plans.ir import MULT
from bagview.plans.measure import measure


def counter(df):
    return +Counter({tuple(r)[:-1]: r[MULT] for r in bag.exact(bag.counted(df)).collect()})


def test_modes_agree(spark):
    rows = [(i % 50, i % 7) for i in range(2000)]
    state = State({"A": spark.createDataFrame(rows, "k int, g int"), "B": spark.createDataFrame(rows[:900], "k int, g int")})
    view = ir.project(["k"], ir.monus(state.bag("A"), state.bag("B")))
    old = state.evaluate(view)
    t = Transaction(state, {"A": Change(spark.createDataFrame(rows[:3], "k int, g int"), spark.createDataFrame([(99, 1)], "k int, g int"))})
    seen = {m: maintain(view, old, t, m) for m in ("auto", "maintain", "recompute")}
    assert seen["auto"].mode == "maintain"
    assert counter(seen["auto"].view) == counter(seen["maintain"].view) == counter(seen["recompute"].view)
    assert counter(maintain(view, old, t, "maintain", method="clauses").view) == counter(seen["recompute"].view)
    assert maintain(view, old, Transaction(state, {})).mode == "unchanged"


def test_full_replacement_is_recomputed(spark):
    rows = [(i,) for i in range(300)]
    state = State({"A": spark.createDataFrame(rows, "k int")})
    t = Transaction(state, {"A": Change(state.frames["A"], spark.createDataFrame([(i + 1000,) for i in range(300)], "k int"))})
    assert maintain(ir.dedup(state.bag("A")), state.evaluate(ir.dedup(state.bag("A"))), t).mode == "recompute"


def test_measured_cost_and_pure_functions(spark, tmp_path):
    spark.range(1000).selectExpr("cast(id % 10 as int) as k").write.parquet(f"{tmp_path}/a")
    got = measure(bag.exact(bag.counted(spark.read.parquet(f"{tmp_path}/a"))))
    assert got["rows_read"] == 1000 and 10 <= got["shuffle_records"] <= 100 and got["seconds"] > 0

    def twice(x: pd.Series) -> pd.Series:
        return x * 2

    name = register_pure(spark, "twice_of", twice, T.LongType())
    state = State({"A": spark.createDataFrame([(1,), (1,), (4,)], "k long")})
    e = ir.select("k2 > 2", ir.extend({"k2": (f"{name}(k)", T.LongType())}, state.bag("A")))
    assert counter(state.evaluate(e)) == {(4, 8): 1}
