"""Connected components by contraction, without collecting links anywhere."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bagview.llm.common import durable


def components(edges: DataFrame) -> DataFrame:
    """node, label (the component's smallest reachable node) for every node of ``edges`` (a, b).

    Each round hooks every node to the smallest of itself and its neighbours, follows that
    pointer once more, and contracts. Only minima are aggregated, so a hub with any number of links
    takes part through partial sums; the number of rounds grows with the logarithm of the longest chain.
    """
    left = durable(edges.where(F.col("a") != F.col("b")).select("a", "b").distinct(), "edges")
    labels = None
    while left.take(1):
        both = left.unionByName(left.select(F.col("b").alias("a"), F.col("a").alias("b")))
        hooked = durable(both.groupBy("a").agg(F.least("a", F.min("b")).alias("p")), "hooked")
        again = hooked.select(F.col("a").alias("p"), F.col("p").alias("pp"))
        jumped = durable(hooked.join(again, "p").select("a", F.col("pp").alias("p")), "jumped")
        if labels is None:
            labels = jumped.select(F.col("a").alias("node"), F.col("p").alias("label"))
        else:
            moved = labels.join(jumped.select(F.col("a").alias("label"), F.col("p").alias("to")), "label", "left")
            labels = durable(moved.select("node", F.coalesce("to", "label").alias("label")), "labels")
        at_a = left.join(jumped, "a").select(F.col("p").alias("x"), "b")
        contracted = at_a.join(jumped.select(F.col("a").alias("b"), F.col("p").alias("y")), "b").where(F.col("x") != F.col("y"))
        left = durable(contracted.select(F.greatest("x", "y").alias("a"), F.least("x", "y").alias("b")).distinct(), "edges")
    if labels is None:
        return left.select(F.col("a").alias("node"), F.col("b").alias("label"))
    return labels
