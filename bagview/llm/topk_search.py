"""Exact top-k search by inner product over a pair of cover trees.

Rows and queries of a cell are both indexed. A node has a centre (one of its points), the covering
radius (distance from the centre to its farthest descendant) and children. The children's centres are taken farthest first
until every point lies within radius / ``BASE`` of one, so each child's covering radius is at most that of its parent / ``BASE``,
and centres of one node lie farther apart than that. Points that need more than ``FEW`` centres, and one for fewer than ``PER_CHILD`` of them, have no structure at this scale
(vectors of many dimensions without clusters: nearly every point would be a child); they stay together as one leaf, of any size. For a query node with centre q, radius a, and a row node with
centre r, radius b, no pair below them has an inner product above q.r + a|r| + b|q| + ab. The pair
is pruned when that is below the worst k-th score of the query group. Pairs are visited best bound first; leaves meet piece by piece.

Defined cases: vectors that are null, empty or hold null or non-finite components take no part; vectors of
unlike length are not compared; fewer than k candidates give all of them; ties go to the smaller id;
rows that repeat an id count as the query's own and are left out for it; equal query rows are one query, rows with one id and
different vectors are a query each; equal candidate rows are a candidate each; an empty table gives an empty table.
"""

from __future__ import annotations

import heapq
import itertools

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bagview.llm import vector_blocks as vb

BASE, LEAF, PIECE = 1.2, 128, 2048
#: A node with more than ``FEW`` children has at least ``PER_CHILD`` points for each; one that would need more has none.
FEW, PER_CHILD = 64, 32


class Node:
    __slots__ = ("centre", "children", "norm", "points", "radius", "worst")

    def __init__(self, centre: np.ndarray, radius: float, points: np.ndarray, children: list[Node]) -> None:
        self.centre, self.radius, self.points, self.children = centre, radius, points, children
        self.norm, self.worst = float(np.linalg.norm(centre)), -np.inf


def cover_tree(x: np.ndarray, points: np.ndarray, centre: int, leaf: int = LEAF, per_child: int = PER_CHILD) -> Node:
    """Tree over ``x[points]``; ``centre`` is one of them."""
    here = x[points]
    distance = np.linalg.norm(here - x[centre], axis=1)
    radius = float(distance.max())
    if len(points) <= leaf or radius == 0:
        return Node(x[centre], radius, points, [])
    reach, centres, near, owner = radius / BASE, [centre], distance.copy(), np.zeros(len(points), np.int64)
    squares = np.einsum("nd,nd->n", here, here)
    while near.max() > reach:
        if len(centres) >= max(FEW, len(points) // per_child):
            return Node(x[centre], radius, points, [])
        at = int(near.argmax())
        d = np.sqrt(np.maximum(squares + squares[at] - 2 * (here @ here[at]), 0))
        d[at] = 0
        closer = d < near
        near[closer], owner[closer] = d[closer], len(centres)
        centres.append(int(points[at]))
    parts = [points[owner == i] for i in range(len(centres))]
    # a part that holds all points cannot occur, as the farthest point is its own centre
    return Node(x[centre], radius, points, [cover_tree(x, p, c, leaf, per_child) for p, c in zip(parts, centres, strict=True)])


def dual_tree_search(queries: np.ndarray, query_ids: np.ndarray, rows: np.ndarray, row_ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, dict]:
    """(ids, scores) of each query's k best rows (id -1 where there are fewer), and counts of the work."""
    n = len(queries)
    top_ids, top = np.full((n, k), -1, np.int64), np.full((n, k), -np.inf)
    work = {"leaf_pairs": 0, "pruned": 0, "products": 0}
    if not n or not len(rows):
        return top_ids, top, work
    q_root = cover_tree(queries, np.arange(n), 0, 16, 4)  # queries are fewer, and a group of unlike ones prunes little
    r_root = cover_tree(rows, np.arange(len(rows)), 0)
    slack = 1e-9 * (1 + q_root.norm + q_root.radius) * (1 + r_root.norm + r_root.radius)

    def bound(q: Node, r: Node) -> float:
        return float(q.centre @ r.centre) + q.radius * r.norm + r.radius * q.norm + q.radius * r.radius + slack

    def worst(q: Node) -> float:
        return q.worst if not q.children else min(map(worst, q.children))

    def meet(at: np.ndarray, others: np.ndarray) -> None:
        scores, ids = queries[at] @ rows[others].T, row_ids[others]
        scores[query_ids[at][:, None] == ids[None, :]] = -np.inf
        hit = np.flatnonzero((scores >= top[at, -1:]).any(axis=1))
        if len(hit):
            at = at[hit]
            found, value = vb.best(scores[hit], ids, min(k, scores.shape[1]))
            all_ids = np.concatenate([top_ids[at], ids[found]], axis=1)
            all_top = np.concatenate([top[at], value], axis=1)
            all_ids[all_top == -np.inf] = -1
            order = np.lexsort((np.where(all_ids < 0, np.iinfo(np.int64).max, all_ids), -all_top), axis=-1)[:, :k]
            top_ids[at], top[at] = np.take_along_axis(all_ids, order, axis=1), np.take_along_axis(all_top, order, axis=1)

    count = itertools.count()
    heap = [(-bound(q_root, r_root), next(count), q_root, r_root)]
    while heap:
        minus, _, q, r = heapq.heappop(heap)
        q.worst = max(q.worst, worst(q))
        if -minus < q.worst:
            work["pruned"] += 1
            continue
        if not q.children and not r.children:
            work["leaf_pairs"] += 1
            work["products"] += len(q.points) * len(r.points)
            for i, j in itertools.product(vb.batches(len(q.points), PIECE // 2), vb.batches(len(r.points), PIECE)):
                meet(q.points[i], r.points[j])
            q.worst = float(top[q.points, -1].min())
            continue
        split_q = q.children and (not r.children or q.radius > r.radius)
        for a, b in ((c, r) for c in q.children) if split_q else ((q, c) for c in r.children):
            limit = bound(a, b)
            if limit < a.worst:
                work["pruned"] += 1
            else:
                heapq.heappush(heap, (-limit, next(count), a, b))
    return top_ids, top, work


def top_k(rows: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """query_id, rank, vec_id, score (double) of each query's k best rows other than itself."""

    def run(q: pd.DataFrame, r: pd.DataFrame) -> pd.DataFrame:
        if not len(q) or not len(r):
            return vb.NOTHING
        ids, scores, _ = dual_tree_search(vb.matrix(q["vec"]), q["vec_id"].to_numpy(), vb.matrix(r["vec"]), r["vec_id"].to_numpy(), k)
        kept = ids >= 0
        return pd.DataFrame({"query_id": np.repeat(q["vec_id"].to_numpy(), k)[kept.ravel()], "query_key": np.repeat(q["query_key"].to_numpy(), k)[kept.ravel()], "vec_id": ids[kept], "score": scores[kept]})

    return vb.ranked(vb.grid(rows, queries, run), k)


def op2_exact_topk(spark: SparkSession, sf_dir: str, k: int = 5, every: int = 50) -> DataFrame:
    table = vb.usable(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), "vec_id", "embedding")
    rows = table.select("vec_id", F.transform("vec", lambda x: F.floor(x * 256).cast("double")).alias("vec"))
    found = top_k(rows, rows.where(F.col("vec_id") % every == 0), k)
    return found.select("query_id", "rank", "vec_id", F.col("score").cast("long").alias("score"))


def _oracle(k: int = 5, every: int = 50) -> str:
    return f"""
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::DOUBLE) AS vec FROM embeddings),
q AS (SELECT DISTINCT vec_id, vec FROM v WHERE vec_id % {every} = 0),
s AS (SELECT q.vec_id AS query_id, q.vec AS query_vec, r.vec_id, list_inner_product(q.vec, r.vec)::BIGINT AS score FROM q JOIN v r ON q.vec_id <> r.vec_id)
SELECT query_id, row_number() OVER (PARTITION BY query_id, query_vec ORDER BY score DESC, vec_id)::INTEGER AS rank, vec_id, score
FROM s QUALIFY rank <= {k}"""


ORACLE = _oracle()
