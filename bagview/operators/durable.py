"""Intermediate bags on shared storage: lineage ends there, plans stay small, lost executors cost nothing."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession

_OWN: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; one of our own only where that is unset."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_intermediate"
    if not _OWN:
        _OWN.append(tempfile.mkdtemp(prefix="bagview-"))
        atexit.register(shutil.rmtree, _OWN[0], ignore_errors=True)
    return "file://" + _OWN[0]


def durable(df: DataFrame, name: str) -> DataFrame:
    """``df`` written once and read back."""
    path = f"{shared_dir(df.sparkSession)}/{name.replace('~', '_')}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def rows_written(df: DataFrame, most_files: int = 64) -> int:
    """Rows of a written table: from the footers of its files, by a job only where these are many."""
    files = df.inputFiles()
    if len(files) > most_files:
        return df.count()
    jvm, conf, n = df.sparkSession._jvm, df.sparkSession._jsparkSession.sessionState().newHadoopConf(), 0
    for name in files:
        path = jvm.org.apache.hadoop.fs.Path(jvm.java.net.URI(name))
        reader = jvm.org.apache.parquet.hadoop.ParquetFileReader.open(jvm.org.apache.parquet.hadoop.util.HadoopInputFile.fromPath(path, conf))
        try:
            n += reader.getRecordCount()
        finally:
            reader.close()
    return n


def together(spark: SparkSession, calls: list[Callable]) -> list:
    """The results of ``calls``, which submit small jobs of their own, at the same time."""
    if len(calls) < 2:
        return [c() for c in calls]
    inherit = inheritable_thread_target(spark)
    with ThreadPoolExecutor(len(calls)) as pool:
        return [f.result() for f in [pool.submit(inherit(c)) for c in calls]]
