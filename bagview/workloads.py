"""The workloads on the given tables: stored bags, transactions, views, and one query per case with its SQL.

Every query returns a counted bag: the columns and ``copies``. The SQL builds old and new view by the set operators
that keep duplicates; the removed and added bags are old less new and new less old, which determine the strongly
minimal pair.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from bagview import baselines
from bagview.change import Change, ChangePair, State, Transaction, normalize_transaction, preview_expr, refresh
from bagview.functions import aggregates as agg
from bagview.operators import bag
from bagview.operators.durable import durable
from bagview.plans import ir
from bagview.plans.ir import MULT, Node
from bagview.plans.net import NetEngine
from bagview.plans.propagate import propagate
from bagview.plans.rules import bubble

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(column: str) -> str:
    return f"CAST(ROUND({column} * 100) AS BIGINT)"


_WRITTEN: dict[tuple, object] = {}

# --- stored bags with the SQL of their old and changed values


@dataclass
class Base:
    """A stored bag: SQL (the same text for Spark and DuckDB) of its rows, of the removed and of the added rows."""

    old: str
    removed: str = ""
    added: str = ""


@dataclass
class Workload:
    """Stored bags, a view over them, and the view's SQL with {name} for each stored bag."""

    bases: dict[str, Base]
    view: Callable[[State], Node]
    sql: str
    columns: list[str]

    def views(self, spark: SparkSession, sf_dir: str) -> dict[str, str]:
        """Temp views of the tables the SQL names, under names of their own for each folder."""
        import re

        tag = f"t{abs(hash(sf_dir)) % 10**8}"
        names = {n for b in self.bases.values() for s in (b.old, b.removed, b.added) for n in re.findall(r"\b(?:FROM|JOIN)\s+(\w+)", s)}
        for n in names - set(self.bases):
            table(spark, sf_dir, n).createOrReplaceTempView(f"{n}_{tag}")
        return {n: f"{n}_{tag}" for n in names - set(self.bases)}

    def run(self, spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
        import re

        alias = self.views(spark, sf_dir)
        return spark.sql(re.sub(r"\b(FROM|JOIN)\s+(\w+)", lambda m: f"{m[1]} {alias.get(m[2], m[2])}", sql))

    def _written(self, spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
        """A stored bag or change, as a counted bag on storage; written once for each session and folder."""
        key = (spark.sparkContext.applicationId, sf_dir, sql)
        if key not in _WRITTEN:
            _WRITTEN[key] = durable(bag.exact(bag.counted(self.run(spark, sf_dir, sql))), "stored")
        return _WRITTEN[key]

    def state(self, spark: SparkSession, sf_dir: str) -> State:
        return State({n: self._written(spark, sf_dir, b.old) for n, b in self.bases.items()})

    def transaction(self, spark: SparkSession, sf_dir: str, normal: bool = True) -> tuple[Transaction, Node]:
        state = self.state(spark, sf_dir)
        key = (spark.sparkContext.applicationId, sf_dir, *[(n, b.old, b.removed, b.added) for n, b in self.bases.items()], normal)
        if key not in _WRITTEN:
            side = lambda sql: self._written(spark, sf_dir, sql) if sql else None
            t = Transaction(state, {n: Change(side(b.removed), side(b.added)) for n, b in self.bases.items() if b.removed or b.added})
            _WRITTEN[key] = normalize_transaction(t) if normal else t
        return _WRITTEN[key], self.view(state)

    # --- SQL

    def _with(self, which: str) -> str:
        parts = []
        for n, b in self.bases.items():
            parts.append(f"{n}_old AS ({b.old})")
            now = f"SELECT * FROM {n}_old"
            if b.removed:
                now = f"({now}) EXCEPT ALL ({b.removed})"
            if b.added:
                now = f"({now}) UNION ALL ({b.added})"
            parts.append(f"{n}_new AS ({now})")
        for version in ("old", "new"):
            parts.append(f"v_{version} AS ({self.sql.format(**{n: f'{n}_{version}' for n in self.bases})})")
        rows = {"old": "SELECT * FROM v_old", "new": "SELECT * FROM v_new", "removed": "(SELECT * FROM v_old) EXCEPT ALL (SELECT * FROM v_new)", "added": "(SELECT * FROM v_new) EXCEPT ALL (SELECT * FROM v_old)"}
        return f"WITH {', '.join(parts)}, out AS ({rows[which]})"

    def oracle(self, which: str) -> str:
        cols = ", ".join(self.columns)
        return f"{self._with(which)} SELECT {cols}, COUNT(*) AS copies FROM out GROUP BY {cols}"


def output(df: DataFrame) -> DataFrame:
    """A counted bag, exact, with its copies as the last column."""
    return bag.exact(bag.counted(df)).withColumnRenamed(MULT, "copies")


def pair_by(w: Workload, method: str, spark: SparkSession, sf_dir: str) -> tuple[Transaction, Node, ChangePair]:
    t, e = w.transaction(spark, sf_dir)
    if method == "net":
        return t, e, NetEngine(t).pair(e)
    options = {
        "recursive": {}, "separate": {"combined": False}, "unsimplified": {"rules": None},
        "plain": {"driven": False}, "difference": None, "trivial": None,
        "rules": {"method": "bubble"}, "rules_end": {"method": "bubble", "normalize": "end"},
        "rules_each": {"method": "bubble", "normalize": "each"}, "rules_p8full": {"method": "bubble", "p8": "full"},
    }[method]
    if method in ("difference", "trivial"):
        return t, e, getattr(baselines, f"{method}_pair")(t, e)
    return t, e, baselines.symbolic_pair(t, e, **options)


def add_query(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def register(prefix: str, w: Workload, method: str = "recursive", which: tuple[str, ...] = ("old", "removed", "added", "new")) -> None:
    """One query per case; 'new' is the old view refreshed by the pair."""

    def query(case: str) -> Query:
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            if case == "old":
                state = w.state(spark, sf_dir)
                return output(state.evaluate(w.view(state)))
            t, e, pair = pair_by(w, method, spark, sf_dir)
            if case == "new":
                return output(refresh(t.lowering(driven=False).bag(e), pair))
            return output(getattr(pair, case))

        return run

    for case in which:
        add_query(f"{prefix}_{case}", query(case), w.oracle(case))


# --- W1, W2, W8: unpaid shipments

_SHIP = f"SELECT l_partkey AS pid, {cents('p_retailprice')} AS cost, l_shipdate AS day, l_suppkey % 2 + 1 AS src, l_orderkey AS okey, l_returnflag AS rf FROM lineitem JOIN part ON p_partkey = l_partkey"


def _ship(where: str, columns: str = "pid, cost, day") -> str:
    return f"SELECT {columns} FROM ({_SHIP}) AS ship WHERE {where}"


def _paid(where_ship: str, where_part: str) -> str:
    prepaid = f"SELECT p_partkey AS pid, {cents('p_retailprice')} AS cost, CAST(1 AS BIGINT) AS s FROM part CROSS JOIN (SELECT EXPLODE_40) AS forty WHERE p_partkey % 7 = 0 AND {where_part}"
    ship = f"SELECT pid, cost, CAST(src AS BIGINT) AS s FROM ({_SHIP}) AS ship WHERE rf = 'A' AND {where_ship}"
    return f"{ship} UNION ALL {prepaid}".replace("(SELECT EXPLODE_40) AS forty", "(SELECT a.d FROM " + _digits("a", 8) + " CROSS JOIN " + _digits("b", 5) + ") AS forty")


def _digits(alias: str, n: int) -> str:
    return "(" + " UNION ALL ".join(f"SELECT {i} AS d" if alias == "a" else f"SELECT {i} AS e" for i in range(n)) + f") AS {alias}"


def _unpaid(state: State) -> Node:
    s1, s2, paid = (ir.project(["pid", "cost"], state.bag(n)) for n in ("s1", "s2", "paid"))
    return ir.monus(ir.add(s1, s2), paid)


_UNPAID_SQL = "((SELECT pid, cost FROM {s1}) UNION ALL (SELECT pid, cost FROM {s2})) EXCEPT ALL (SELECT pid, cost FROM {paid})"
_PAID_BASE = Base(_paid("1 = 1", "1 = 1"), _paid("okey % 100 = 3", "p_partkey % 100 = 3"), _ship("rf = 'R' AND okey % 100 = 5", "pid, cost, CAST(src AS BIGINT) AS s"))
UNPAID = Workload({"s1": Base(_ship("src = 1")), "s2": Base(_ship("src = 2")), "paid": _PAID_BASE}, _unpaid, _UNPAID_SQL, ["pid", "cost"])
UNPAID_ALL = Workload(
    {"s1": Base(_ship("src = 1"), removed=_ship("src = 1 AND okey % 100 = 9")), "s2": Base(_ship("src = 2"), added=_ship("src = 1 AND okey % 100 = 11")), "paid": _PAID_BASE}, _unpaid, _UNPAID_SQL, ["pid", "cost"]
)
register("unpaid", UNPAID)
register("unpaid_all", UNPAID_ALL)
for _m in ("net", "separate", "unsimplified", "plain", "rules_end", "rules_each"):
    register(f"unpaid_{_m}", UNPAID_ALL, _m, ("removed", "added"))
for _m in ("rules", "rules_p8full"):
    register(f"unpaid_{_m}", UNPAID_ALL, _m, ("new",))
register("diffpair", UNPAID, "difference", ("removed", "added"))
add_query("trivial_removed", lambda s, d: output(pair_by(UNPAID, "trivial", s, d)[2].removed), UNPAID.oracle("old"))
add_query("trivial_added", lambda s, d: output(pair_by(UNPAID, "trivial", s, d)[2].added), UNPAID.oracle("new"))


def _recomputed(w: Workload, strategy: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        t, e = w.transaction(spark, sf_dir)
        return output(baselines.recompute(t, e, strategy))

    return run


add_query("unpaid_recompute", _recomputed(UNPAID_ALL, "plain"), UNPAID_ALL.oracle("new"))
add_query("unpaid_what_if", lambda s, d: output(baselines.hypothetical(*UNPAID_ALL.transaction(s, d))), UNPAID_ALL.oracle("new"))


def _one_row(spark: SparkSession, **values) -> DataFrame:
    kinds = {int: T.LongType(), float: T.DoubleType(), str: T.StringType()}
    schema = T.StructType([T.StructField(k, kinds[type(v)], True) for k, v in values.items()])
    return spark.createDataFrame([tuple(values.values())], schema)


def _owed(spark: SparkSession, sf_dir: str) -> DataFrame:
    t, e, pair = pair_by(UNPAID, "recursive", spark, sf_dir)
    pair = pair.persist()
    total = agg.total_state("cost").start(t.lowering(driven=False).bag(e)).advance(pair)
    return _one_row(spark, owed=total.value)


def _owed_old(spark: SparkSession, sf_dir: str) -> DataFrame:
    state = UNPAID.state(spark, sf_dir)
    return _one_row(spark, owed=agg.sigma("cost", state.evaluate(_unpaid(state))))


def _owed_as_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    t, e = UNPAID.transaction(spark, sf_dir)
    view = baselines.set_view(e)
    low = t.lowering(driven=False)
    pair = baselines.set_pair(t, e).persist()
    total = agg.total_state("cost").start(low.bag(view)).advance(pair)
    return _one_row(spark, owed=total.value)


def _sum_sql(w: Workload, which: str, expression: str) -> str:
    return f"{w._with(which)} SELECT {expression} FROM out"


add_query("owe_old", _owed_old, _sum_sql(UNPAID, "old", "CAST(SUM(cost) AS BIGINT) AS owed"))
add_query("owe_new_incremental", _owed, _sum_sql(UNPAID, "new", "CAST(SUM(cost) AS BIGINT) AS owed"))
_SETS = "((SELECT DISTINCT pid, cost FROM {s1}) UNION (SELECT DISTINCT pid, cost FROM {s2})) EXCEPT (SELECT DISTINCT pid, cost FROM {paid})"
UNPAID_SETS = Workload(UNPAID.bases, lambda s: baselines.set_view(_unpaid(s)), _SETS, ["pid", "cost"])
add_query("owe_set_semantics", _owed_as_sets, _sum_sql(UNPAID_SETS, "new", "CAST(COALESCE(SUM(cost), 0) AS BIGINT) AS owed"))


def _aggregates(spark: SparkSession, sf_dir: str) -> DataFrame:
    t, e, pair = pair_by(UNPAID, "net", spark, sf_dir)
    pair, old = pair.persist(), t.lowering(driven=False).bag(e).persist()
    states = {"n": agg.count_state(), "total": agg.total_state("cost"), "mean": agg.avg_state("cost"), "stdev_pop": agg.stdev_state("cost", False), "stdev_sample": agg.stdev_state("cost")}
    done = {k: s.start(old).advance(pair).value for k, s in states.items()}
    return _one_row(spark, n=done["n"], total=done["total"], **{k: round(float(done[k]), 6) for k in ("mean", "stdev_pop", "stdev_sample")})


for _n, _c in (("agg_count", ["n"]), ("agg_total", ["total"]), ("agg_avg", ["mean"]), ("agg_stdev", ["stdev_pop", "stdev_sample"])):
    _parts = {"n": "CAST(COUNT(*) AS BIGINT) AS n", "total": "CAST(SUM(cost) AS BIGINT) AS total", "mean": "ROUND(AVG(cost), 6) AS mean", "stdev_pop": "ROUND(STDDEV_POP(cost), 6) AS stdev_pop", "stdev_sample": "ROUND(STDDEV_SAMP(cost), 6) AS stdev_sample"}
    add_query(_n, lambda s, d, c=_c: _aggregates(s, d).select(*c), _sum_sql(UNPAID, "new", ", ".join(_parts[x] for x in _c)))


def _agg_recompute(spark: SparkSession, sf_dir: str) -> DataFrame:
    t, e = UNPAID.transaction(spark, sf_dir)
    new = baselines.recompute(t, e)
    return new.agg(F.sum(MULT).cast("long").alias("n"), F.sum(F.col("cost") * F.col(MULT)).cast("long").alias("total"))


add_query("agg_recompute", _agg_recompute, _sum_sql(UNPAID, "new", "CAST(COUNT(*) AS BIGINT) AS n, CAST(SUM(cost) AS BIGINT) AS total"))

# --- W3: well-paid people, and a deletion that cannot touch them

_PEOPLE = "SELECT c_mktsegment AS seg, c_acctbal AS bal FROM customer"
WELLPAID = Workload({"emp": Base(_PEOPLE, removed=f"{_PEOPLE} WHERE c_custkey % 20 = 3")}, lambda s: ir.project(["seg"], ir.select("bal > 5000", s.bag("emp"))), "SELECT seg FROM {emp} WHERE bal > 5000", ["seg"])
register("wellpaid", WELLPAID)


def contradiction(spark: SparkSession, sf_dir: str) -> tuple[Transaction, Node]:
    """Deletions given as a query whose range excludes the view's."""
    state = WELLPAID.state(spark, sf_dir)
    return Transaction(state, {"emp": Change(ir.select("bal < 500", state.bag("emp")))}), WELLPAID.view(state)


def _contradiction(spark: SparkSession, sf_dir: str) -> DataFrame:
    t, e = contradiction(spark, sf_dir)
    return output(t.lowering(driven=False).bag(propagate(t, e)[0]))


add_query("wellpaid_contradiction", _contradiction, f"SELECT c_mktsegment AS seg, COUNT(*) AS copies FROM customer WHERE c_acctbal > 5000 AND c_acctbal < 500 GROUP BY 1")

# --- W4: the mean needs duplicates

_QTY = "SELECT CAST(l_quantity AS BIGINT) AS q FROM lineitem"
QUANTITY = Workload({"li": Base(_QTY, f"{_QTY} WHERE l_orderkey % 50 = 2", f"{_QTY} WHERE l_orderkey % 70 = 4")}, lambda s: s.bag("li"), "SELECT q FROM {li}", ["q"])
register("quantity", QUANTITY)


def _mean(spark: SparkSession, sf_dir: str, sets: bool) -> DataFrame:
    t, e, pair = pair_by(QUANTITY, "recursive", spark, sf_dir)
    if sets:
        e, pair = ir.dedup(e), baselines.symbolic_pair(t, ir.dedup(e))
    state = agg.avg_state("q").start(t.lowering(driven=False).bag(e)).advance(pair.persist())
    return _one_row(spark, mean=round(state.value, 6))


add_query("avg_incremental", lambda s, d: _mean(s, d, False), _sum_sql(QUANTITY, "new", "ROUND(AVG(q), 6) AS mean"))
add_query("avg_set_semantics", lambda s, d: _mean(s, d, True), _sum_sql(QUANTITY, "new", "ROUND(AVG(DISTINCT q), 6) AS mean"))

# --- W5: both arms of an additive union change

_S5 = "SELECT l_partkey AS p FROM lineitem WHERE l_suppkey % 2 = 0"
_T5 = "SELECT p_partkey AS p FROM part"
UPLUS = Workload(
    {"s": Base(_S5, f"{_S5} AND l_orderkey % 50 = 1", f"{_T5} WHERE p_partkey % 10 IN (2, 4)"), "t": Base(_T5, f"{_T5} WHERE p_partkey % 10 = 2", f"{_S5} AND l_orderkey % 50 = 1 AND l_partkey % 2 = 0")},
    lambda s: ir.add(s.bag("s"), s.bag("t")), "(SELECT p FROM {s}) UNION ALL (SELECT p FROM {t})", ["p"],
)
register("uplus_simpl", UPLUS)
register("uplus_norm", UPLUS, "rules_end", ("removed", "added"))
register("uplus_raw", UPLUS, "rules", ("new",))


def _raw_side(side: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        t, e = UPLUS.transaction(spark, sf_dir)
        return output(t.lowering(driven=False).bag(bubble(t, e)[side == "added"]))

    return run


def _normal_base(old: str, removed: str, added: str) -> tuple[str, str]:
    """SQL of the strongly minimal removed and added bags of one stored bag."""
    now = f"(({old}) EXCEPT ALL ({removed})) UNION ALL ({added})"
    return f"({old}) EXCEPT ALL ({now})", f"({now}) EXCEPT ALL ({old})"


def _raw_sql(side: int) -> str:
    s, t = (_normal_base(b.old, b.removed, b.added) for b in UPLUS.bases.values())
    # rules bubble s first: what it gains is first used up by what t loses
    if side == 0:
        return f"WITH out AS (({s[0]}) UNION ALL (({t[0]}) EXCEPT ALL ({s[1]}))) SELECT p, COUNT(*) AS copies FROM out GROUP BY p"
    return f"WITH out AS ((({s[1]}) EXCEPT ALL ({t[0]})) UNION ALL ({t[1]})) SELECT p, COUNT(*) AS copies FROM out GROUP BY p"


add_query("uplus_raw_removed", _raw_side("removed"), _raw_sql(0))
add_query("uplus_raw_added", _raw_side("added"), _raw_sql(1))

# --- W6: insertion into the left arm of a difference

_ORDERS = "SELECT o_orderkey AS k FROM orders"
KEYS = Workload({"s": Base(_ORDERS, added=f"{_ORDERS} WHERE o_orderkey % 3 = 0"), "t": Base("SELECT l_orderkey AS k FROM lineitem")}, lambda s: ir.monus(s.bag("s"), s.bag("t")), "(SELECT k FROM {s}) EXCEPT ALL (SELECT k FROM {t})", ["k"])
register("monus_left", KEYS)


def _set_rule(spark: SparkSession, sf_dir: str) -> DataFrame:
    t, _ = KEYS.transaction(spark, sf_dir)
    frames = t.all_frames
    return output(baselines.set_difference_rule(frames["s"], frames["s~added"], frames["t"]))


add_query("set_difference_added", _set_rule, f"WITH out AS (({_ORDERS} WHERE o_orderkey % 3 = 0) EXCEPT (SELECT l_orderkey AS k FROM lineitem)) SELECT k, COUNT(*) AS copies FROM out GROUP BY k")

# --- W7: minimum of a bag and a product

_R1 = "SELECT o_custkey AS a1, CAST(o_orderkey % 5 + 1 AS INT) AS a2 FROM orders"
_R2 = "SELECT c_custkey AS a1 FROM customer"
_R3 = "SELECT CAST(n_regionkey + 1 AS INT) AS a2 FROM nation WHERE n_nationkey < 10"
MINPROD = Workload(
    {
        "r1": Base(_R1, f"{_R1} WHERE o_orderkey % 97 = 7", f"{_R1} WHERE o_orderkey % 101 = 5"),
        "r2": Base(_R2, f"{_R2} WHERE c_custkey % 53 = 4", f"{_R2} WHERE c_custkey % 59 = 6 AND c_custkey % 53 <> 4"),
        "r3": Base(_R3, f"{_R3} AND n_nationkey = 3", "SELECT CAST(5 AS INT) AS a2 UNION ALL SELECT CAST(1 AS INT) AS a2"),
    },
    lambda s: ir.meet(s.bag("r1"), ir.product(s.bag("r2"), s.bag("r3"))),
    "(SELECT a1, a2 FROM {r1}) INTERSECT ALL (SELECT r2.a1, r3.a2 FROM {r2} AS r2 CROSS JOIN {r3} AS r3)", ["a1", "a2"],
)
register("minprod", MINPROD)
register("minprod_net", MINPROD, "net", ("removed", "added"))


def _driven_recompute(spark: SparkSession, sf_dir: str) -> DataFrame:
    return output(baselines.recompute(*MINPROD.transaction(spark, sf_dir), strategy="driven"))


add_query("minprod_recompute_driven", _driven_recompute, MINPROD.oracle("new"))

# --- W9: every branch of MIN and MAX upkeep

_PRICE = f"SELECT {cents('l_extendedprice')} AS price, CAST(l_quantity AS BIGINT) AS q FROM lineitem"
_LOW, _HIGH = f"(SELECT MIN({cents('l_extendedprice')}) FROM lineitem)", f"(SELECT MAX({cents('l_extendedprice')}) FROM lineitem)"
_PX = cents("l_extendedprice")


def _extreme(column: str, removed: str, added: str) -> Workload:
    return Workload({"li": Base(_PRICE, removed, added)}, lambda s: s.bag("li"), "SELECT * FROM {li}", ["price", "q"])


_AT_LOW = f"SELECT price, q FROM ({_PRICE}) AS x WHERE price = {_LOW}"
_AT_HIGH = f"SELECT price, q FROM ({_PRICE}) AS x WHERE price = {_HIGH}"
EXTREMES = {
    "min_case_a": ("price", False, False, "", f"SELECT {_LOW} - 1 AS price, CAST(1 AS BIGINT) AS q"),
    "min_case_b": ("price", False, False, f"{_PRICE} WHERE {_PX} > {_HIGH} / 2 AND l_orderkey % 9 = 1", ""),
    "min_case_c": ("price", False, False, _AT_LOW, ""),
    "min_case_d": ("price", False, False, _AT_LOW, f"SELECT {_LOW} - 5 AS price, CAST(1 AS BIGINT) AS q"),
    "min_case_e": ("q", False, False, f"{_PRICE} WHERE CAST(l_quantity AS BIGINT) = 1 AND l_orderkey % 5 = 1", ""),
    "min_case_e_copies": ("q", False, True, f"{_PRICE} WHERE CAST(l_quantity AS BIGINT) = 1 AND l_orderkey % 5 = 1", ""),
    "min_case_f": ("price", False, False, _AT_LOW, _AT_LOW),
    "min_case_tie": ("price", False, False, "", _AT_LOW),
    "max_case_a": ("price", True, False, "", f"SELECT {_HIGH} + 1 AS price, CAST(1 AS BIGINT) AS q"),
    "max_case_b": ("price", True, False, f"{_PRICE} WHERE {_PX} < {_HIGH} / 2 AND l_orderkey % 9 = 1", ""),
    "max_case_c": ("price", True, False, _AT_HIGH, ""),
    "max_case_d": ("price", True, False, _AT_HIGH, f"SELECT {_HIGH} + 5 AS price, CAST(1 AS BIGINT) AS q"),
    "max_case_e": ("q", True, False, f"{_PRICE} WHERE CAST(l_quantity AS BIGINT) = 50 AND l_orderkey % 5 = 1", ""),
    "max_case_e_copies": ("q", True, True, f"{_PRICE} WHERE CAST(l_quantity AS BIGINT) = 50 AND l_orderkey % 5 = 1", ""),
    "max_case_f": ("price", True, False, _AT_HIGH, _AT_HIGH),
    "max_case_tie": ("price", True, False, "", _AT_HIGH),
}


def extreme_state(name: str, spark: SparkSession, sf_dir: str) -> agg.ExtremeState:
    column, largest, copies, removed, added = EXTREMES[name]
    w = _extreme(column, removed, added)
    t, e, pair = pair_by(w, "recursive", spark, sf_dir)
    pair, old = pair.persist(), t.lowering(driven=False).bag(e)
    return agg.ExtremeState(column, largest, copies).start(old).advance(pair, lambda: refresh(old, pair))


for _name, (_col, _largest, _copies, _gone, _new) in EXTREMES.items():
    add_query(_name, lambda s, d, n=_name: _one_row(s, best=int(extreme_state(n, s, d).value)), _sum_sql(_extreme(_col, _gone, _new), "new", f"CAST({'MAX' if _largest else 'MIN'}({_col}) AS BIGINT) AS best"))

# --- W10: a stored bag is replaced outright

_PAIRS = "SELECT o_orderkey AS k, o_custkey AS c FROM orders"
REPLACED = Workload({"o": Base(_PAIRS, _PAIRS, "SELECT o_orderkey AS k, o_custkey + 1 AS c FROM orders")}, lambda s: s.bag("o"), "SELECT k, c FROM {o}", ["k", "c"])
register("replace_view", REPLACED)

# --- W12, W13, W16: three slices of lineitem, one query per operator

_L = "SELECT l_partkey AS pk, l_returnflag AS rf FROM lineitem WHERE l_suppkey % 3 = "
SLICES = {
    "a": Base(f"{_L}0", f"{_L}0 AND l_orderkey % 40 = 1", f"{_L}2 AND l_orderkey % 40 = 2"),
    "b": Base(f"{_L}1", f"{_L}1 AND l_orderkey % 40 = 3", f"{_L}0 AND l_orderkey % 40 = 4"),
    "c": Base(f"{_L}2", f"{_L}2 AND l_orderkey % 40 = 5", f"{_L}1 AND l_orderkey % 40 = 6"),
}
_A, _B = "(SELECT pk, rf FROM {a})", "(SELECT pk, rf FROM {b})"
PAIR = ["pk", "rf"]


def _slices(view: Callable[[State], Node], sql: str, columns: list[str] = PAIR) -> Workload:
    return Workload(SLICES, view, sql, columns)


OPERATORS = {
    "stored": _slices(lambda s: s.bag("a"), "SELECT pk, rf FROM {a}"),
    "select": _slices(lambda s: ir.select("rf = 'R'", s.bag("a")), "SELECT pk, rf FROM {a} WHERE rf = 'R'"),
    "project": _slices(lambda s: ir.project(["pk"], s.bag("a")), "SELECT pk FROM {a}", ["pk"]),
    "plus": _slices(lambda s: ir.add(s.bag("a"), s.bag("b")), f"{_A} UNION ALL {_B}"),
    "monus": _slices(lambda s: ir.monus(s.bag("a"), s.bag("b")), f"{_A} EXCEPT ALL {_B}"),
    "min": _slices(lambda s: ir.meet(s.bag("a"), s.bag("b")), f"{_A} INTERSECT ALL {_B}"),
    "max": _slices(lambda s: ir.join_max(s.bag("a"), s.bag("b")), f"{_A} UNION ALL ({_B} EXCEPT ALL {_A})"),
    "dedup": _slices(lambda s: ir.dedup(s.bag("a")), "SELECT DISTINCT pk, rf FROM {a}"),
}
_X, _Y = "SELECT n_regionkey AS x FROM nation", "SELECT c_nationkey AS y FROM customer WHERE c_custkey % 2 = 0"
_PRODUCT = (lambda s: ir.product(s.bag("x"), s.bag("y")), "SELECT x, y FROM {x} AS xs CROSS JOIN {y} AS ys", ["x", "y"])
_YB = Base(_Y, f"{_Y} AND c_custkey % 20 = 4", "SELECT c_nationkey AS y FROM customer WHERE c_custkey % 100 = 7")
OPERATORS["product"] = Workload({"x": Base(_X, f"{_X} WHERE n_nationkey = 7", "SELECT CAST(3 AS INT) AS x"), "y": _YB}, *_PRODUCT)
OPERATORS["product_cancel"] = Workload({"x": Base(_X, f"{_X} WHERE n_nationkey = 7", "SELECT CAST(2 AS INT) AS x"), "y": _YB}, *_PRODUCT)
for _name, _w in OPERATORS.items():
    register(f"op_{_name}", _w)
    register(f"op_{_name}_net", _w, "net", ("removed", "added"))
for _name in ("monus", "min", "max", "dedup", "product"):
    register(f"op_{_name}_rules", OPERATORS[_name], "rules", ("new",))
add_query("op_min_by_monus", lambda s, d: output((st := OPERATORS["min"].state(s, d)).evaluate(ir.expand_min(st.bag("a"), st.bag("b")))), OPERATORS["min"].oracle("old"))
add_query("op_max_by_monus", lambda s, d: output((st := OPERATORS["max"].state(s, d)).evaluate(ir.expand_max(st.bag("a"), st.bag("b")))), OPERATORS["max"].oracle("old"))
LINEAR = _slices(
    lambda s: ir.dedup(ir.select("rf <> 'N'", ir.add(ir.monus(s.bag("a"), s.bag("b")), ir.meet(s.bag("a"), s.bag("c"))))),
    f"SELECT DISTINCT pk, rf FROM (({_A} EXCEPT ALL {_B}) UNION ALL ({_A} INTERSECT ALL (SELECT pk, rf FROM {{c}}))) AS u WHERE rf <> 'N'",
)
register("linear", LINEAR)
register("linear_net", LINEAR, "net", ("removed", "added"))
register("proj_noindex", _slices(lambda s: ir.project(["rf"], s.bag("a")), "SELECT rf FROM {a}", ["rf"]))

# --- W14: integrity

INTEGRITY = Workload(
    {"li": Base("SELECT l_partkey AS k FROM lineitem"), "pa": Base("SELECT p_partkey AS k FROM part", "SELECT p_partkey AS k FROM part WHERE p_partkey % 100 = 9")},
    lambda s: ir.monus(ir.dedup(s.bag("li")), ir.dedup(s.bag("pa"))), "(SELECT DISTINCT k FROM {li}) EXCEPT ALL (SELECT DISTINCT k FROM {pa})", ["k"],
)
register("integrity", INTEGRITY)

# --- W17: one stored bag twice

_L17 = "SELECT l_partkey AS pk, l_returnflag AS rf FROM lineitem"
SELF = Workload(
    {"li": Base(_L17, f"{_L17} WHERE l_orderkey % 30 = 4")}, lambda s: ir.monus(ir.project(["pk"], s.bag("li")), ir.project(["pk"], ir.select("rf = 'R'", s.bag("li")))),
    "(SELECT pk FROM {li}) EXCEPT ALL (SELECT pk FROM {li} WHERE rf = 'R')", ["pk"],
)
register("selfref", SELF)
register("selfref_net", SELF, "net", ("removed", "added"))
_N = "SELECT n_nationkey AS n, n_regionkey AS r FROM nation"
SELF_JOIN = Workload(
    {"na": Base(_N, f"{_N} WHERE n_nationkey = 3", f"{_N} WHERE n_nationkey = 5")},
    lambda s: ir.project(["n", "m"], ir.equi_join(s.bag("na"), ir.rename({"n": "m", "r": "q"}, s.bag("na")), [("r", "q")])),
    "SELECT one.n, two.n AS m FROM {na} AS one JOIN {na} AS two ON one.r = two.r", ["n", "m"],
)
register("selfref_join", SELF_JOIN)
register("selfref_join_net", SELF_JOIN, "net", ("removed", "added"))

# --- W18: wide values

_TEXT = "SELECT doc_id, text FROM documents"


def _docs_lines(spark: SparkSession, sf_dir: str) -> tuple[Transaction, Node]:
    docs = table(spark, sf_dir, "documents").select("doc_id", F.split("text", "\n", -1).alias("lines"))
    state = State({"docs": docs})
    t = normalize_transaction(Transaction(state, {"docs": Change(docs.where("doc_id % 50 = 1"))}))
    return t, ir.dedup(ir.project(["line"], ir.explode("lines", "line", state.bag("docs"))))


def _docs_case(case: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        t, e = _docs_lines(spark, sf_dir)
        if case == "old":
            return output(t.lowering(driven=False).bag(e))
        return output(getattr(NetEngine(t).pair(e), case))

    return run


_LINES = "SELECT DISTINCT unnest(string_split(text, chr(10))) AS line FROM documents"
add_query("docs_lines_dedup_old", _docs_case("old"), f"SELECT line, CAST(1 AS BIGINT) AS copies FROM ({_LINES}) AS x")
add_query("docs_lines_dedup_removed", _docs_case("removed"), f"SELECT line, CAST(1 AS BIGINT) AS copies FROM (({_LINES}) EXCEPT ({_LINES} WHERE doc_id % 50 <> 1)) AS x")


def _sentences(df: DataFrame) -> DataFrame:
    return df.select(F.explode(F.split("text", "[.\n]", -1)).alias("s")).select(F.trim("s").alias("s")).where("length(s) > 3")


def _docs_minus_bench(spark: SparkSession, sf_dir: str) -> DataFrame:
    state = State({"d": _sentences(table(spark, sf_dir, "documents")), "b": _sentences(table(spark, sf_dir, "benchmark"))})
    return output(state.evaluate(ir.monus(state.bag("d"), state.bag("b"))))


def _sentence_sql(name: str) -> str:
    return f"SELECT s FROM (SELECT trim(unnest(regexp_split_to_array(text, '[.\\n]')), ' ') AS s FROM {name}) AS x WHERE length(s) > 3"


add_query("docs_minus_bench", _docs_minus_bench, f"WITH out AS (({_sentence_sql('documents')}) EXCEPT ALL ({_sentence_sql('benchmark')})) SELECT s, COUNT(*) AS copies FROM out GROUP BY s")
ROLES = Workload({"cv": Base("SELECT role FROM conversations", "SELECT role FROM conversations WHERE conv_id % 10 = 1")}, lambda s: s.bag("cv"), "SELECT role FROM {cv}", ["role"])
register("conv_roles", ROLES)
LABELS = Workload({"lb": Base("SELECT quality, toxic FROM labels", added="SELECT quality, toxic FROM labels WHERE doc_id % 7 = 1")}, lambda s: s.bag("lb"), "SELECT quality, toxic FROM {lb}", ["quality", "toxic"])
register("labels_bag", LABELS)


def _emb_bag(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "embeddings").select("embedding")
    return _one_row(spark, differing=bag.mismatch_count(e, e.repartition(3)), distinct_vectors=bag.exact(bag.counted(e)).count())


add_query("emb_bag", _emb_bag, "SELECT CAST(0 AS BIGINT) AS differing, COUNT(DISTINCT embedding) AS distinct_vectors FROM embeddings")
