"""Bags as DataFrames.

A *counted* bag has its columns and ``__mult``, the number of copies. It is *loose* when a tuple may stand in
several rows whose copies add up, and *exact* when each tuple has one row. Selection, projection, additive
union and product work on loose bags without a shuffle; the operators that compare copies (monus, minimum,
maximum, duplicate elimination) sum copies per tuple in one shuffle with partial aggregation, which also
takes the skew of repeated tuples away. Tuples are compared null-safely; -0.0 equals 0.0 and NaN equals NaN.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bagview.plans.ir import MULT


def columns(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c != MULT]


def counted(df: DataFrame) -> DataFrame:
    """A row bag as a loose counted bag."""
    return df if MULT in df.columns else df.withColumn(MULT, F.lit(1).cast("long"))


def exact(df: DataFrame) -> DataFrame:
    cols = columns(df)
    if not cols:
        return df.agg(F.sum(MULT).alias(MULT)).where(F.col(MULT) > 0)
    return df.groupBy(*map(quoted, cols)).agg(F.sum(MULT).alias(MULT)).where(F.col(MULT) > 0)


def quoted(name: str) -> Column:
    return F.col(f"`{name}`")


def ordering(text: str) -> Column:
    """'expression [ASC|DESC]' as a sort column."""
    head, _, tail = text.rpartition(" ")
    if tail.upper() in ("ASC", "DESC"):
        return F.expr(head).desc() if tail.upper() == "DESC" else F.expr(head).asc()
    return F.expr(text)


def rows(df: DataFrame) -> DataFrame:
    """A counted bag as a row bag: each tuple as often as it has copies."""
    cols = [quoted(c) for c in columns(df)]
    if MULT not in df.columns:
        return df
    return df.select(*cols, F.explode(F.sequence(F.lit(1).cast("long"), F.col(MULT))).alias("__copy")).drop("__copy")


def paired(s: DataFrame, t: DataFrame, *more: DataFrame) -> DataFrame:
    """Copies of each tuple in several loose bags side by side: ``__0``, ``__1``, ..."""
    bags, cols = (s, t, *more), columns(s)
    tagged = [b.select(*map(quoted, cols), *[(F.col(MULT) if i == j else F.lit(0).cast("long")).alias(f"__{j}") for j in range(len(bags))]) for i, b in enumerate(bags)]
    union = tagged[0]
    for x in tagged[1:]:
        union = union.unionAll(x)
    sums = [F.sum(f"__{j}").alias(f"__{j}") for j in range(len(bags))]
    return union.groupBy(*map(quoted, cols)).agg(*sums) if cols else union.agg(*[F.coalesce(F.sum(f"__{j}"), F.lit(0)).alias(f"__{j}") for j in range(len(bags))])


def law(op: str, s: Column, t: Column) -> Column:
    """Copies in the result from copies in the arguments."""
    zero = F.lit(0).cast("long")
    return {"monus": lambda: F.greatest(s - t, zero), "min": lambda: F.least(s, t), "max": lambda: F.greatest(s, t), "dedup": lambda: F.when(s > 0, F.lit(1).cast("long")).otherwise(zero)}[op]()


def compare(op: str, s: DataFrame, t: DataFrame) -> DataFrame:
    """Monus, minimum intersection or maximum union, exact."""
    both = paired(s, t)
    return both.select(*map(quoted, columns(s)), law(op, F.col("__0"), F.col("__1")).alias(MULT)).where(F.col(MULT) > 0)


def dedup(s: DataFrame) -> DataFrame:
    return s.select(*map(quoted, columns(s))).distinct().withColumn(MULT, F.lit(1).cast("long"))


def times(s: Column, t: Column) -> Column:
    """Product of copies; an overflow is an error, not a wrapped number."""
    return F.coalesce(F.try_multiply(s, t), F.raise_error(F.lit("the number of copies exceeds 64 bits")).cast("long"))


def combine(s: DataFrame, t: DataFrame, condition: Column | None, hint: str = "") -> DataFrame:
    """Product, or join where there is a condition."""
    right = t.withColumnRenamed(MULT, "__t")
    right = right.hint(hint) if hint else right
    both = s.crossJoin(right) if condition is None else s.join(right, condition)
    return both.select(*map(quoted, columns(s)), *map(quoted, columns(t)), times(F.col(MULT), F.col("__t")).alias(MULT))


def signed_difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Tuples whose copies differ, with copies in ``a`` and in ``b``."""
    return paired(counted(a), counted(b)).where(F.col("__0") != F.col("__1"))


def bag_equal(a: DataFrame, b: DataFrame) -> bool:
    """Same copies of every tuple."""
    return not signed_difference(a, b).take(1)


def is_empty(a: DataFrame) -> bool:
    return not counted(a).where(F.col(MULT) > 0).take(1)


def multiplicity(a: DataFrame, tuple_: dict) -> int:
    """Copies of one tuple."""
    found = counted(a)
    for k, v in tuple_.items():
        found = found.where(quoted(k).eqNullSafe(F.lit(v)))
    return found.agg(F.coalesce(F.sum(MULT), F.lit(0)).alias("n")).first()["n"]


def mismatch_count(a: DataFrame, b: DataFrame) -> int:
    """Number of tuples whose copies differ; 0 for a maintained view that is right."""
    return signed_difference(a, b).count()
