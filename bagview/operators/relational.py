"""Operators around the algebra whose change is recomputed by group, and read-side operators.

``regroup`` is the shared upkeep: only the groups whose keys occur in the change are evaluated again, on the
old and on the new argument; their difference is the view's change.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bagview.change import ChangePair, refresh
from bagview.operators import bag
from bagview.operators.bag import quoted
from bagview.plans.ir import MULT
from bagview.plans.lower import semi


def regroup(old: DataFrame, pair: ChangePair, keys: list[str], view: Callable[[DataFrame], DataFrame]) -> ChangePair:
    """The strongly minimal change of ``view`` (rows in, rows out, group by group) under a change of its argument."""
    touched = pair.removed.select(*map(quoted, keys)).union(pair.added.select(*map(quoted, keys))).distinct()
    before = bag.exact(semi(bag.counted(old), touched))
    after = refresh(before, pair)
    s, t = (bag.counted(view(bag.rows(x))) for x in (before, after))
    return ChangePair(bag.compare("monus", s, t), bag.compare("monus", t, s))


def asof_join(left: DataFrame, right: DataFrame, on: list[str], left_ts: str, right_ts: str, values: list[str]) -> DataFrame:
    """For each left row the values of the latest right row with equal keys and no later time; nulls where none.

    Both sides are laid out on one time line per key and the last values are carried forward, one shuffle and no
    pairing of rows. Of right rows with equal keys and time the one with the largest values is taken.
    """
    held = F.struct(*[F.col(v) for v in values])
    rows = left.select(*map(quoted, on), quoted(left_ts).alias("__ts"), F.struct(*map(quoted, left.columns)).alias("__l"), F.lit(None).cast(right.select(held.alias("x")).schema["x"].dataType).alias("__r"), F.lit(1).alias("__side"))
    marks = right.groupBy(*map(quoted, on), quoted(right_ts).alias("__ts")).agg(F.max(held).alias("__r"))
    marks = marks.select(*map(quoted, on), "__ts", F.lit(None).cast(rows.schema["__l"].dataType).alias("__l"), "__r", F.lit(0).alias("__side"))
    line = Window.partitionBy(*map(quoted, on)).orderBy("__ts", "__side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    carried = marks.unionByName(rows).withColumn("__r", F.last("__r", True).over(line)).where("__side = 1")
    return carried.select("__l.*", *[F.col(f"__r.`{v}`").alias(v) for v in values])


def interval_join(points: DataFrame, spans: DataFrame, point: str, low: str, high: str, width: float) -> DataFrame:
    """Rows whose point lies in a span, by equality on buckets of ``width``: hashable, no nested loop."""
    bucket = lambda c: F.floor(c / width)
    wide = spans.withColumn("__bucket", F.explode(F.sequence(bucket(quoted(low)), bucket(quoted(high)))))
    near = points.withColumn("__pb", bucket(quoted(point)))
    return near.join(wide, F.col("__pb") == F.col("__bucket")).where(quoted(point).between(quoted(low), quoted(high))).drop("__pb", "__bucket")


def window_view(df: DataFrame, keys: list[str], order: list[str], columns: dict[str, str]) -> DataFrame:
    """``df`` with window expressions, e.g. {'rank': 'rank()', 'running': 'sum(v)'} over keys and order."""
    by = ", ".join(f"`{k}`" for k in keys)
    over = f"OVER (PARTITION BY {by} ORDER BY {', '.join(order)})"
    return df.select("*", *[F.expr(f"{e} {over}").alias(n) for n, e in columns.items()])


def frame_view(df: DataFrame, keys: list[str], order: list[str], name: str, expression: Callable[[], Column], rows: tuple[int, int] | None = None, span: tuple[int, int] | None = None) -> DataFrame:
    """One running value over a frame of rows or of a range."""
    w = Window.partitionBy(*map(quoted, keys)).orderBy(*map(bag.ordering, order))
    w = w.rowsBetween(*rows) if rows else w.rangeBetween(*span)
    return df.withColumn(name, expression().over(w))


def grouping_sets(df: DataFrame, sets: list[list[str]], values: dict[str, str]) -> DataFrame:
    """Sums for each grouping set, tagged with the set's number; keys outside a set are null."""
    keys = list(dict.fromkeys(k for s in sets for k in s))
    df = bag.counted(df)
    parts = []
    for i, s in enumerate(sets):
        sums = [F.sum(F.expr(v) * F.col(MULT)).alias(n) for n, v in values.items()]
        one = df.groupBy(*map(quoted, s)).agg(F.sum(MULT).alias("rows"), *sums) if s else df.agg(F.sum(MULT).alias("rows"), *sums)
        kinds = dict(df.dtypes)
        parts.append(one.select(F.lit(i).alias("grouping_set"), *[quoted(k) if k in s else F.lit(None).cast(kinds[k]).alias(k) for k in keys], "rows", *values))
    return reduce(DataFrame.unionByName, parts)


def read_sorted(df: DataFrame, order: list[str], limit: int | None = None, offset: int = 0) -> DataFrame:
    """The rows of a counted bag in an order; read-side only."""
    out = bag.rows(df).orderBy(*map(bag.ordering, order)).offset(offset)
    return out if limit is None else out.limit(limit)


def approx_distinct(df: DataFrame, column: str, rsd: float = 0.02) -> int:
    """Distinct values by sketch, for reports only (not maintained)."""
    return df.agg(F.approx_count_distinct(quoted(column), rsd).alias("n")).first()["n"]


def count_distinct(df: DataFrame, column: str) -> int:
    """Distinct values exactly: duplicate elimination of a projection, then a count."""
    return bag.dedup(bag.counted(df.select(quoted(column)))).where(quoted(column).isNotNull()).count()
