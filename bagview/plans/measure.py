"""Measured cost of one evaluation: wall seconds, rows read by scans, records and bytes shuffled."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame


def measure(df: DataFrame) -> dict[str, float]:
    """Evaluate ``df`` in full and read the metrics of the plan that ran."""
    qe, spark = df._jdf.queryExecution(), df.sparkSession
    as_list = lambda seq: list(spark._jvm.scala.jdk.javaapi.CollectionConverters.asJava(seq))
    began = time.time()
    qe.toRdd().count()
    out = {"seconds": time.time() - began, "rows_read": 0, "shuffle_records": 0, "shuffle_bytes": 0}

    def value(plan, name: str) -> int:
        found = plan.metrics().get(name)
        return found.get().value() if found.isDefined() else 0

    def walk(plan) -> None:
        kind = plan.nodeName()
        if kind.startswith("AdaptiveSparkPlan"):
            return walk(plan.executedPlan())
        if "QueryStage" in kind:
            return walk(plan.plan())
        if kind.startswith(("Scan", "FileScan", "BatchScan", "InMemoryTableScan")):
            out["rows_read"] += value(plan, "numOutputRows")
        if kind == "Exchange":
            out["shuffle_records"] += value(plan, "shuffleRecordsWritten")
            out["shuffle_bytes"] += value(plan, "shuffleBytesWritten")
        for k in as_list(plan.children()):
            walk(k)

    walk(qe.executedPlan())
    return out
