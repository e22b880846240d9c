"""Streams of changes: one micro-batch is one transaction.

A feed row has the columns of the stored bag and ``__op`` ('+' or '-'). The store's manifest keeps the number of each feed's last
batch, which makes the application of a batch exactly-once; late rows and retractions are ordinary changes.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from bagview.change import Change, ChangePair, Transaction, normalize_transaction
from bagview.plans.ir import Node
from bagview.plans.net import NetEngine
from bagview.sources.store import CommitConflict, Files, Store


def read_changes(spark: SparkSession, path: str, schema: T.StructType | str, fmt: str = "parquet", files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.format(fmt).schema(schema).option("maxFilesPerTrigger", files_per_batch).load(path)


def transaction_of(store: Store, name: str, batch: DataFrame) -> Transaction:
    """One batch as one transaction; what is added and taken back inside the batch cancels."""
    sign = F.when(F.col("__op") == "+", 1).otherwise(-1).cast("long").alias("__net")
    net = batch.select(*[F.col(f"`{c}`") for c in batch.columns if c != "__op"], sign)
    net = net.groupBy(*[F.col(f"`{c}`") for c in net.columns if c != "__net"]).agg(F.sum("__net").alias("__net")).where("__net <> 0")
    pair = ChangePair.of_net(net)
    return normalize_transaction(Transaction(store.state(), {name: Change(pair.removed, pair.added)}))


def apply_batch(store: Store, name: str, views: dict[str, Node], batch: DataFrame, batch_id: tuple[str, int], on_change: Callable[[str, ChangePair], None] | None = None, tries: int = 5) -> bool:
    """Apply one batch (feed, number); False if it was applied before. When another commit comes first it is applied to the new state.

    ``on_change`` sees each view's pair (triggers, monitors) after the commit, so never for a change that did not happen and at most once.
    """
    if store.applied(batch_id):
        return False
    batch = batch.persist()
    try:
        for left in range(tries - 1, -1, -1):
            t = transaction_of(store, name, batch)
            engine = NetEngine(t)
            try:
                if store.commit(t, views, batch_id, engine) is None:
                    return False
                break
            except CommitConflict:
                if not left:
                    raise
        for view, e in views.items() if on_change else ():
            on_change(view, engine.pair(e))
        return True
    finally:
        batch.unpersist()


def feed_id(spark: SparkSession, checkpoint: str) -> str:
    """The lasting name of the feed of a checkpoint: made once, kept beside its other files."""
    files = Files(spark, checkpoint)
    files.fs.mkdirs(files.jvm.org.apache.hadoop.fs.Path(files.root))
    files.publish("feed-id", uuid.uuid4().hex)
    return files.read("feed-id")


def maintain(store: Store, name: str, views: dict[str, Node], feed: DataFrame, checkpoint: str, on_change=None, available_now: bool = True):
    """A streaming query that keeps ``views`` up to date. Every checkpoint is a feed of its own: its batches are applied once each."""
    ident = feed_id(store.spark, checkpoint)
    writer = feed.writeStream.option("checkpointLocation", checkpoint).foreachBatch(lambda df, i: apply_batch(store, name, views, df, (ident, i), on_change) and None)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def windowed(df: DataFrame, ts: str, width: str, slide: str | None = None) -> DataFrame:
    """``df`` with the start of its tumbling or sliding window, one row per window; zone-less times are read as UTC."""
    w = F.window(F.col(ts).cast("timestamp"), width, slide) if slide else F.window(F.col(ts).cast("timestamp"), width)
    return df.withColumn("window_start", w["start"].cast("timestamp_ntz")) if not slide else df.select("*", w.alias("__w")).select(*df.columns, F.col("__w.start").cast("timestamp_ntz").alias("window_start"))


def sessions(df: DataFrame, key: str, ts: str, gap: str) -> DataFrame:
    """Sessions per key: start, end and rows."""
    s = F.session_window(F.col(ts).cast("timestamp"), gap)
    out = df.groupBy(F.col(key), s.alias("s")).agg(F.count("*").alias("rows"))
    return out.select(key, F.col("s.start").cast("timestamp_ntz").alias("session_start"), F.col("s.end").cast("timestamp_ntz").alias("session_end"), "rows")


def watermarked(df: DataFrame, ts: str, delay: str) -> DataFrame:
    """``df`` with a watermark on a copy of its time as TIMESTAMP (zone-less times cannot carry one)."""
    return df.withColumn("__event_time", F.col(ts).cast("timestamp")).withWatermark("__event_time", delay)


def stateful_counts(feed: DataFrame, key: str) -> DataFrame:
    """Running copies per key across micro-batches, as keyed state of the stream itself."""

    def step(k: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        total = (state.get[0] if state.exists else 0) + sum(int((p["__op"] == "+").sum()) - int((p["__op"] == "-").sum()) for p in parts)
        state.update((total,))
        yield pd.DataFrame({key: [k[0]], "copies": [total]})

    kind = dict(feed.dtypes)[key]
    return feed.groupBy(key).applyInPandasWithState(step, f"`{key}` {kind}, copies long", "copies long", "update", "NoTimeout")
