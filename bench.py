"""Times headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Stored bags and transactions are written before the clock starts, so that maintenance and recomputation are timed on
the same stored state. ``bench.py --only NAME...`` times some.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

from bagview import baselines, workloads
from bagview.operators import bag
from bagview.plans.net import NetEngine
from bagview.workloads import LINEAR, MINPROD, OPERATORS, UNPAID, UNPAID_ALL, UPLUS, Base, Workload, _paid, _ship

FRACTIONS = (10_000, 1_000, 100, 10, 1)


def drain(df) -> None:
    df.write.format("noop").mode("overwrite").save()


def cases(spark: SparkSession, sf_dir: str) -> dict:
    """name -> function that does the timed work."""
    out = {}
    for name, w in (("unpaid", UNPAID), ("unpaid_all", UNPAID_ALL), ("uplus", UPLUS), ("minprod", MINPROD), ("linear", LINEAR), ("project", OPERATORS["project"])):
        t, e = w.transaction(spark, sf_dir)

        def net(t=t, e=e):
            pair = NetEngine(t).pair(e)
            drain(pair.removed.unionByName(pair.added))

        def clauses(t=t, e=e, driven=True):
            pair = baselines.symbolic_pair(t, e, driven=driven)
            drain(pair.removed.unionByName(pair.added))

        out[f"{name}_recompute"] = lambda t=t, e=e: drain(bag.exact(baselines.recompute(t, e)))
        out[f"{name}_net"] = net
        out[f"{name}_clauses_driven"] = clauses
        out[f"{name}_clauses_plain"] = lambda t=t, e=e, f=clauses: f(t, e, False)
    for m in FRACTIONS:
        base = Base(_paid("1 = 1", "1 = 1"), _paid(f"okey % {m} = 0", f"p_partkey % {m} = 0"), _ship(f"rf = 'R' AND okey % {m} = {m // 2}", "pid, cost, CAST(src AS BIGINT) AS s"))
        w = Workload({**{k: v for k, v in UNPAID.bases.items() if k != "paid"}, "paid": base}, UNPAID.view, UNPAID.sql, UNPAID.columns)
        t, e = w.transaction(spark, sf_dir)
        out[f"sweep_net_1_in_{m}"] = lambda t=t, e=e: drain(NetEngine(t).pair(e).signed())
        slices = {n: Base(b.old, f"{b.old} AND l_orderkey % {m} = 0", "") for n, b in LINEAR.bases.items()}
        t, e = Workload(slices, LINEAR.view, LINEAR.sql, LINEAR.columns).transaction(spark, sf_dir)
        out[f"sweep_linear_1_in_{m}"] = lambda t=t, e=e: drain(NetEngine(t).pair(e).signed())
    out["owe_new_incremental"] = lambda: drain(workloads.QUERIES["owe_new_incremental"](spark, sf_dir))
    try:
        from bagview.llm.queries import QUERIES
    except ModuleNotFoundError as e:
        if not (e.name or "").startswith("bagview.llm"):
            raise
        QUERIES = {}
    for name, q in QUERIES.items():
        out[name] = lambda q=q: drain(q(spark, sf_dir))
    return out


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", str(os.cpu_count()))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bagview-bench").config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.adaptive.enabled", "true").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    only = sys.argv[sys.argv.index("--only") + 1 :] if "--only" in sys.argv else None
    seconds = {}
    for name, run in cases(spark, sf_dir).items():
        if only and name not in only:
            continue
        began = time.time()
        run()
        seconds[name] = round(time.time() - began, 3)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
