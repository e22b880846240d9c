"""Stored bags from files, tables and rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from bagview.change import State
from bagview.operators import bag


def from_parquet(spark: SparkSession, folder: str, names: list[str]) -> State:
    return State({n: spark.read.parquet(f"{folder}/{n}.parquet") for n in names})


def from_files(spark: SparkSession, fmt: str, path: str, schema: T.StructType | str, **options) -> DataFrame:
    """CSV, JSON, ORC, Parquet or text with an explicit schema."""
    reader = spark.read.format(fmt).options(**options)
    return (reader if fmt == "text" else reader.schema(schema)).load(path)


def from_table(spark: SparkSession, name: str) -> DataFrame:
    return spark.table(name)


def from_rows(spark: SparkSession, rows: list[tuple], schema: T.StructType | str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def export_rows(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    """A counted bag as plain rows, each as often as it has copies."""
    bag.rows(df).write.format(fmt).save(path)
