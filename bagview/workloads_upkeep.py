"""Queries for the upkeep of joins by interval and by time, windows, sessions and grouping sets; cost measures; text bags.

Interval joins and event windows are expressions of the algebra, so the change comes from the engine; sessions and
as-of joins are evaluated again for the touched keys only; grouping sets are maintained sums under a tag.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bagview.change import refresh
from bagview.functions import aggregates as agg
from bagview.operators import bag, relational
from bagview.plans import cost, ir
from bagview.plans.ir import MULT
from bagview.plans.net import NetEngine
from bagview.plans.propagate import propagate
from bagview.streaming import feed
from bagview.workloads import LINEAR, UNPAID, Base, Query, Workload, _docs_lines, _one_row, add_query, cents, output, pair_by, register
from bagview.workloads_more import _COUNTS

# --- interval join: prices of parts in the spans of suppliers

_PRICES = f"SELECT p_partkey AS pk, {cents('p_retailprice')} AS price FROM part"
_SPANS = "SELECT s_suppkey AS sk, 88000 + s_suppkey * 300 AS low, 90000 + s_suppkey * 300 AS high FROM supplier"
INTERVAL = Workload(
    {"pt": Base(_PRICES, f"{_PRICES} WHERE p_partkey % 20 = 3", f"SELECT pk, price + 250 AS price FROM ({_PRICES}) AS x WHERE pk % 30 = 4"), "sp": Base(_SPANS, f"{_SPANS} WHERE s_suppkey % 9 = 2", f"SELECT sk, low + 100 AS low, high + 900 AS high FROM ({_SPANS}) AS y WHERE sk % 6 = 1")},
    lambda s: ir.project(["sk", "price"], ir.interval_join(s.bag("pt"), s.bag("sp"), "price", "low", "high", 2000)),
    "SELECT sk, price FROM {pt} AS p JOIN {sp} AS s ON price BETWEEN low AND high", ["sk", "price"],
)
register("interval_view", INTERVAL, "net")
register("interval_recursive", INTERVAL, "recursive", ("removed", "added"))

# --- events: windows, sessions, as-of

_EV = "SELECT event_id, user_id, event_type, ts FROM events"
_EVENTS = Base(_EV, f"{_EV} WHERE event_id % 40 = 3", "SELECT event_id + 1000000000 AS event_id, user_id, event_type, ts + INTERVAL 40 MINUTE AS ts FROM events WHERE event_id % 50 = 7")


def _windows(width: int, slide: int, sql: str) -> Workload:
    return Workload({"ev": _EVENTS}, lambda s: ir.project(["event_type", "window_start"], ir.windowed(s.bag("ev"), "ts", width, slide, "window_start")), sql, ["event_type", "window_start"])


TUMBLING = _windows(3600, 3600, "SELECT event_type, date_trunc('hour', ts) AS window_start FROM {ev}")
SLIDING = _windows(7200, 3600, "SELECT event_type, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS window_start FROM {ev}")
for _name, _w in (("tumbling", TUMBLING), ("sliding", SLIDING)):
    register(f"window_{_name}_view", _w, "net", ("old", "removed", "added"))


def _window_counts(w: Workload) -> Query:
    """Copies per window, carried along from the old counts by the change alone."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        t, e, pair = pair_by(w, "net", spark, sf_dir)
        g = agg.GroupedSums(("event_type", "window_start"), {})
        return g.advance(g.of(t.lowering(driven=False).bag(e)), pair).select("event_type", "window_start", F.col("__rows").cast("long").alias("n"))

    return run


for _name, _w in (("tumbling", TUMBLING), ("sliding", SLIDING)):
    add_query(f"window_{_name}_counts", _window_counts(_w), f"{_w._with('new')} SELECT event_type, window_start, COUNT(*) AS n FROM out GROUP BY event_type, window_start")


def _by_group(w: Workload, name: str, keys: list[str], view, case: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        t, _ = w.transaction(spark, sf_dir)
        old = bag.counted(t.state.frames[name])
        pair = relational.regroup(old, NetEngine(t).pair(t.state.bag(name)), keys, view)
        return output(refresh(bag.counted(view(bag.rows(old))), pair) if case == "new" else getattr(pair, case))

    return run


def _sessions(df: DataFrame) -> DataFrame:
    return feed.sessions(df, "user_id", "ts", "30 minutes").withColumnRenamed("rows", "n")


def _last_error(df: DataFrame) -> DataFrame:
    errors = df.where("event_type = 'error'").select("user_id", F.col("ts").alias("error_ts"), F.col("event_id").alias("error_id"))
    rest = df.where("event_type <> 'error'").select("event_id", "user_id", "ts")
    return relational.asof_join(rest, errors, ["user_id"], "ts", "error_ts", ["error_ts", "error_id"]).select("event_id", "user_id", "error_id")


SESSIONS = Workload({"ev": _EVENTS}, lambda s: s.bag("ev"), """WITH m AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM {ev} WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
g AS (SELECT user_id, ts, SUM(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM m)
SELECT user_id, MIN(ts) AS session_start, MAX(ts) + INTERVAL 30 MINUTE AS session_end, COUNT(*) AS n FROM g GROUP BY user_id, k""", ["user_id", "session_start", "session_end", "n"])  # fmt: skip
ASOF = Workload({"ev": _EVENTS}, lambda s: s.bag("ev"), """SELECT l.event_id, l.user_id, r.error_id FROM (SELECT * FROM {ev} WHERE event_type <> 'error') AS l
ASOF LEFT JOIN (SELECT user_id, ts, MAX(event_id) AS error_id FROM {ev} WHERE event_type = 'error' GROUP BY user_id, ts) AS r ON l.user_id = r.user_id AND l.ts >= r.ts""", ["event_id", "user_id", "error_id"])  # fmt: skip
for _case in ("removed", "added", "new"):
    add_query(f"sessions_view_{_case}", _by_group(SESSIONS, "ev", ["user_id"], _sessions, _case), SESSIONS.oracle(_case))
    add_query(f"asof_view_{_case}", _by_group(ASOF, "ev", ["user_id"], _last_error, _case), ASOF.oracle(_case))

# --- grouping sets

_LINES = "SELECT l_returnflag AS rf, l_linestatus AS ls, CAST(l_quantity AS BIGINT) AS q FROM lineitem"
CELLS = Workload({"li": Base(_LINES, f"{_LINES} WHERE l_orderkey % 30 = 3", f"{_LINES} WHERE l_orderkey % 70 = 4")}, lambda s: s.bag("li"), "SELECT * FROM {li}", ["rf", "ls", "q"])


def _sets(sets: tuple[tuple[str, ...], ...]) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        t, e, pair = pair_by(CELLS, "net", spark, sf_dir)
        g = agg.GroupingSets(sets, {"total": "q"})
        done = g.advance(g.of(t.lowering(driven=False).bag(e)), pair)
        return done.select("grouping_set", "rf", "ls", F.col("__rows").cast("long").alias("n"), F.col("total").cast("long").alias("total"))

    return run


def _sets_sql(sets: tuple[tuple[str, ...], ...]) -> str:
    one = lambda i, s: f"SELECT {i} AS grouping_set, {'rf' if 'rf' in s else 'NULL'} AS rf, {'ls' if 'ls' in s else 'NULL'} AS ls, COUNT(*) AS n, CAST(SUM(q) AS BIGINT) AS total FROM out{' GROUP BY ' + ', '.join(s) if s else ''}"
    return f"{CELLS._with('new')} {' UNION ALL '.join(one(i, s) for i, s in enumerate(sets))}"


for _name, _s in (("rollup", agg.rollup("rf", "ls")), ("cube", agg.cube("rf", "ls"))):
    add_query(f"{_name}_view_new", _sets(_s), _sets_sql(_s))

# --- cost measures


def _measured(spark: SparkSession, sf_dir: str, w: Workload):
    t, e = w.transaction(spark, sf_dir)
    copies = lambda df: df.agg(F.coalesce(F.sum(MULT), F.lit(0)).alias("n")).first()["n"]
    size, change = ({n: copies(bag.counted(df)) for n, df in frames.items()} for frames in (t.state.frames, t.frames))
    return t, e, cost.CostEnv(size, change)


def _ratios(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both cost ratios of the unpaid view (recomputation plain, and change-driven too) and both sizes of the change."""
    t, e, env = _measured(spark, sf_dir, UNPAID)
    ratios = {"ratio": cost.cost_ratio(t, e, env), "ratio_same": cost.cost_ratio_same(t, e, env), "relative": cost.relative_change(t, env), "total_relative": cost.total_relative_change(t, env)}
    return _one_row(spark, **{k: round(float(v), 9) for k, v in ratios.items()})


add_query("cost_ratios", _ratios, f"{_COUNTS} SELECT ROUND((LEAST(3 * i, a + b) + 3 * o) / CAST(a + b + c + o + i AS DOUBLE), 9) AS ratio, ROUND((LEAST(3 * i, a + b) + 3 * o) / CAST(3 * (a + b) AS DOUBLE), 9) AS ratio_same, ROUND((o + i) / CAST(c AS DOUBLE), 9) AS relative, ROUND((o + i) / CAST(LEAST(a, b, c) AS DOUBLE), 9) AS total_relative FROM k")


def _linear(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For the projection- and product-free view: both change expressions are steered by the change, their cost is within a
    constant times the change, and twice the change costs twice as much. The view itself is not steered, the unpaid view is outside the class."""
    t, e, env = _measured(spark, sf_dir, LINEAR)
    names = frozenset(t.frames)
    gone, new = propagate(t, e)
    once, env2 = cost.t_delta(gone, env) + cost.t_delta(new, env), cost.CostEnv(env.size, {n: 2 * c for n, c in env.change.items()})
    twice = cost.t_delta(gone, env2) + cost.t_delta(new, env2)
    facts = {"linear": cost.is_linear_class(e), "steered_removed": cost.is_change_steered(gone, names), "steered_added": cost.is_change_steered(new, names), "bound": cost.linear_bound_holds(t, e, env), "view_steered": cost.is_change_steered(e, names), "unpaid_linear": cost.is_linear_class(UNPAID.view(UNPAID.state(spark, sf_dir))), "growth": round(twice / once, 6)}
    return _one_row(spark, **{k: int(v) for k, v in facts.items()})


add_query("cost_linear_class", _linear, "SELECT " + ", ".join(f"CAST({v} AS BIGINT) AS {k}" for k, v in {"linear": 1, "steered_removed": 1, "steered_added": 1, "bound": 1, "view_steered": 0, "unpaid_linear": 0, "growth": 2}.items()))

# --- text bags

URLS = Workload({"pg": Base("SELECT url FROM pages", "SELECT url FROM pages WHERE page_id % 10 = 3", "SELECT url FROM pages WHERE page_id % 15 = 2")}, lambda s: s.bag("pg"), "SELECT url FROM {pg}", ["url"])
register("pages_urls", URLS, "net")
_LABEL, _DOC = "SELECT doc_id AS ld, quality, toxic FROM labels", "SELECT doc_id AS d, lang, source FROM documents"
LABELLED = Workload(
    {"lb": Base(_LABEL, f"{_LABEL} WHERE doc_id % 11 = 1", f"SELECT ld, 1 - quality AS quality, toxic FROM ({_LABEL}) AS x WHERE ld % 13 = 2"), "dc": Base(_DOC, f"{_DOC} WHERE doc_id % 20 = 3", f"{_DOC} WHERE doc_id % 17 = 1")},
    lambda s: ir.project(["lang", "source", "quality", "toxic"], ir.equi_join(s.bag("lb"), s.bag("dc"), [("ld", "d")])),
    "SELECT lang, source, quality, toxic FROM {lb} AS l JOIN {dc} AS x ON ld = d", ["lang", "source", "quality", "toxic"],
)
register("labels_documents", LABELLED, "net")


def _docs_new(spark: SparkSession, sf_dir: str) -> DataFrame:
    t, e = _docs_lines(spark, sf_dir)
    return output(refresh(t.lowering(driven=False).bag(e), NetEngine(t).pair(e)))


add_query("docs_lines_dedup_new", _docs_new, "SELECT line, CAST(1 AS BIGINT) AS copies FROM (SELECT DISTINCT unnest(string_split(text, chr(10))) AS line FROM documents WHERE doc_id % 50 <> 1) AS x")
