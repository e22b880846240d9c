"""A training-corpus pipeline: toxic documents go, one of each group of near copies stays, personal
data is replaced by its kind, and what is left is packed into sequences of 4096 tokens.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as the
next one's ``docs``; all but the last return the columns of ``documents``.
"""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from bagview import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bagview.llm import near_duplicates, packing, pii, toxicity
from bagview.llm.common import durable

#: SQL cannot express the trained model, the forest or the tokenizer.
ORACLE_SQL = None


@contextmanager
def _small_batches(spark: SparkSession) -> Iterator[None]:
    """Documents are long, so fewer of them go to a Python worker at once while a stage runs its own jobs; the caller's setting comes back."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, "2000")
    try:
        yield
    finally:
        spark.conf.set(name, before)


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity.keep_clean(docs, model)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    with _small_batches(spark):
        return near_duplicates.keep_one_of_each(docs)


def redact_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    clean = pii.redact(docs)
    return clean.withColumn("n_chars", F.when(F.col("n_chars").isNotNull(), F.length(F.coalesce("text", F.lit(""))).cast("long"))) if "n_chars" in docs.columns else clean


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    with _small_batches(spark):
        return packing.pack_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"), most_words=120_000)  # workers have run three stages before


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_copies),
    ("pii", redact_personal_data),
    ("packing", pack_sequences),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = durable(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
