"""What the operators of this subpackage share: durable intermediate tables and text batches."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN_DIR: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; one of our own only where that is unset."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_intermediate"
    if not _OWN_DIR:
        _OWN_DIR.append(tempfile.mkdtemp(prefix="bagview-"))
        atexit.register(shutil.rmtree, _OWN_DIR[0], ignore_errors=True)
    return "file://" + _OWN_DIR[0]


def durable(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends there, and a lost
    executor costs no recomputation of what stands before it."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


_TABLES: dict[str, Callable[[], object]] = {}


def keep_tables(owner: str, clear: Callable[[], object]) -> None:
    """A worker keeps the word tables of the operator that runs in it; those that others left are dropped."""
    for other in [k for k in _TABLES if k != owner]:
        _TABLES.pop(other)()
    _TABLES[owner] = clear


def texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns that text operators read, a null text as the empty one."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def rows_of(batch: pa.RecordBatch, most_bytes: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of a batch whose buffers hold about ``most_bytes`` or a single row."""
    if batch.num_rows < 2 or batch.nbytes <= most_bytes:
        yield batch
        return
    half = batch.num_rows // 2
    yield from rows_of(_own(batch.slice(0, half)), most_bytes)
    yield from rows_of(_own(batch.slice(half)), most_bytes)


def _own(batch: pa.RecordBatch) -> pa.RecordBatch:
    return batch.take(pa.array(range(batch.num_rows)))


#: A place before a blank between two ASCII letters: every tokenizer given here starts a new
#: pre-token there, so the two sides encode as they do together.
_SAFE = re.compile(r"(?<=[A-Za-z]) (?=[A-Za-z])")


def split_safely(text: str, most_chars: int) -> list[str]:
    """Pieces of about ``most_chars`` whose token sequences add up to the text's own."""
    if len(text) <= most_chars:
        return [text]
    pieces, start = [], 0
    while len(text) - start > most_chars:
        found = _SAFE.search(text, start + most_chars)
        if not found:
            break
        pieces.append(text[start : found.start()])
        start = found.start()
    pieces.append(text[start:])
    return pieces
