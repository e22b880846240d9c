"""User functions in predicates and computed columns: deterministic ones, by name."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf


def register_pure(spark: SparkSession, name: str, fn: Callable, kind: T.DataType | str) -> str:
    """Register a deterministic vectorised function (pandas Series in and out) for use in the SQL text of ``select`` and ``extend``."""
    spark.udf.register(name, pandas_udf(fn, kind))
    return name
