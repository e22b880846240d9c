"""Vectors in blocks: what the two nearest-neighbour operators share.

A stated set of queries meets all rows in a grid of (query block, row block): each cell is one task's
work of bounded size, and returns at most k rows per query. Rows are dealt to blocks by a hash
of their id, so neither the number of rows nor a repeated vector makes a block large.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

ROWS_PER_BLOCK, QUERIES_PER_BLOCK = 16_384, 4_096


def usable(table: DataFrame, id_col: str, vec_col: str, allow_zero: bool = True) -> DataFrame:
    """vec_id, vec (array<double>) of the rows whose vector is whole and finite."""
    v = F.col("vec")
    rows = table.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast("array<double>").alias("vec"))
    good = v.isNotNull() & F.col("vec_id").isNotNull() & (F.size(v) > 0) & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return rows.where(good if allow_zero else good & F.exists(v, lambda x: x != 0))


FOUND = "query_id long, query_key long, vec_id long, score double"
NOTHING = pd.DataFrame({"query_id": np.zeros(0, "int64"), "query_key": np.zeros(0, "int64"), "vec_id": np.zeros(0, "int64"), "score": np.zeros(0)})


def grid(rows: DataFrame, queries: DataFrame, run: Callable[[pd.DataFrame, pd.DataFrame], pd.DataFrame]) -> DataFrame:
    """``run(queries, rows)`` on every cell; vectors of unlike length never share a cell. Equal query rows are one; ``query_key`` tells those of one id apart."""
    queries = queries.dropDuplicates(["vec_id", "vec"]).withColumn("query_key", F.xxhash64("vec"))
    n_rows, n_queries = rows.count(), queries.count()
    row_blocks, query_blocks = max(1, -(-n_rows // ROWS_PER_BLOCK)), max(1, -(-n_queries // QUERIES_PER_BLOCK))
    own = F.pmod(F.xxhash64("vec_id", "vec"), F.lit(row_blocks))  # rows of one id do not all meet in one block
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))
    q = queries.withColumn("dim", F.size("vec")).withColumn("qb", F.pmod(F.xxhash64("vec_id", "vec"), F.lit(query_blocks))).withColumn("rb", every(row_blocks))
    r = rows.withColumn("dim", F.size("vec")).withColumn("rb", own).withColumn("qb", every(query_blocks))
    return q.groupBy("dim", "qb", "rb").cogroup(r.groupBy("dim", "qb", "rb")).applyInPandas(lambda a, b: run(a, b), FOUND)


def ranked(found: DataFrame, k: int, score: str = "score") -> DataFrame:
    """The k best of each query over all blocks, ties to smaller vec_id."""
    w = Window.partitionBy("query_id", "query_key").orderBy(F.col(score).desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def matrix(column: pd.Series) -> np.ndarray:
    return np.stack(column.to_numpy()) if len(column) else np.zeros((0, 0))


def best(scores: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Column indices of the k best of each row of ``scores``, and their scores; ties to smaller id."""
    if scores.shape[1] > 4 * k:
        # all columns that reach the k-th score stay, so that ties are settled by id
        kth = np.partition(scores, scores.shape[1] - k, axis=1)[:, -k]
        keep = np.flatnonzero((scores >= kth[:, None]).any(axis=0))
        scores, place = scores[:, keep], keep
    else:
        place = np.arange(scores.shape[1])
    order = np.lexsort((np.broadcast_to(ids[place], scores.shape), -scores), axis=-1)[:, :k]
    return place[order], np.take_along_axis(scores, order, axis=1)


def batches(n: int, size: int) -> Iterator[slice]:
    for i in range(0, n, size):
        yield slice(i, min(n, i + size))
