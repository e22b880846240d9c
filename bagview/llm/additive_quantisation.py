"""Approximate nearest neighbours by additive quantisation.

A vector is coded as one word from each of M full-dimensional codebooks; its reconstruction is
their sum. Codebooks are trained one after the other on residuals, then refitted together by
least squares. Encoding is a beam search over the codebooks. A query scores all codes by one table lookup
per codebook (inner products with the words); stored squared norms of the reconstructions serve the
Euclidean measure. The best candidates of each block are reranked by the exact inner product.

Training uses a bounded sample (``sample`` rows, parameter); every row is encoded and searched. Recall against
brute force is measured in the tests and by ``recall``.

Defined cases: vectors that are null, empty, zero or hold null or non-finite components take no part; vectors
of unlike length are not compared; vectors of another length than the codebooks (the commonest one) have no code and are searched
exactly; fewer than k candidates give all; ties go to the smaller id; rows that repeat an id count as the query's own; equal query rows
are one query, rows with one id and different vectors a query each; equal candidate rows are a candidate each; an empty table
gives an empty table.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bagview.llm import vector_blocks as vb

SAMPLE_ROWS = 8_192


@dataclass
class Codebooks:
    words: np.ndarray  # (M, K, dim)

    def __post_init__(self) -> None:
        m, k, dim = self.words.shape
        self.flat = self.words.reshape(m * k, dim)
        self.norms = np.einsum("mkd,mkd->mk", self.words, self.words)

    def encode(self, x: np.ndarray, beam: int = 4) -> np.ndarray:
        """Codes (n, M) by beam search on the squared error of the reconstruction."""
        m, k, _ = self.words.shape
        out = np.zeros((len(x), m), np.uint8)
        for s in vb.batches(len(x), 2048):
            out[s] = self._encode(x[s], beam)
        return out

    def _encode(self, x: np.ndarray, beam: int) -> np.ndarray:
        n, (m, k, dim) = len(x), self.words.shape
        codes, rest = np.zeros((n, 1, 0), np.int64), x[:, None, :]
        error = np.einsum("nbd,nbd->nb", rest, rest)
        for i in range(m):
            # |rest - word|^2 for every beam entry and word
            cost = error[:, :, None] + self.norms[i] - 2 * (rest.reshape(-1, dim) @ self.words[i].T).reshape(n, -1, k)
            flat = cost.reshape(n, -1)
            keep = min(beam, flat.shape[1])
            best = np.argpartition(flat, keep - 1, axis=1)[:, :keep]
            at, word = best // k, best % k
            codes = np.concatenate([np.take_along_axis(codes, at[:, :, None], axis=1), word[:, :, None]], axis=2)
            rest = np.take_along_axis(rest, at[:, :, None], axis=1) - self.words[i][word]
            error = np.take_along_axis(flat, best, axis=1)
        return codes[np.arange(n), error.argmin(axis=1)].astype(np.uint8)

    def decode(self, codes: np.ndarray) -> np.ndarray:
        return sum(self.words[i][codes[:, i]] for i in range(len(self.words)))

    def tables(self, queries: np.ndarray) -> np.ndarray:
        """Inner products of queries and words: (queries, M * K)."""
        return queries @ self.flat.T


def train(x: np.ndarray, books: int = 16, words: int = 256, rounds: int = 2, seed: int = 7) -> Codebooks:
    """Residual k-means for a start, then alternating beam encoding and joint least squares."""
    rnd = np.random.default_rng(seed)
    rest, all_words = x.copy(), []
    for _ in range(books):
        centres = rest[rnd.permutation(len(rest))[:words]]
        if len(centres) < words:
            centres = np.concatenate([centres, np.zeros((words - len(centres), x.shape[1]))])
        for _ in range(6):
            owner = ((centres**2).sum(1) - 2 * rest @ centres.T).argmin(1)
            total = np.zeros_like(centres)
            np.add.at(total, owner, rest)
            n = np.bincount(owner, minlength=words)
            centres = np.where(n[:, None] > 0, total / np.maximum(n, 1)[:, None], centres)
        owner = ((centres**2).sum(1) - 2 * rest @ centres.T).argmin(1)
        rest = rest - centres[owner]
        all_words.append(centres)
    made = Codebooks(np.stack(all_words))
    for _ in range(rounds):
        codes = made.encode(x).astype(np.int64) + np.arange(books) * words
        gram, right = np.zeros((books * words, books * words)), np.zeros((books * words, x.shape[1]))
        for i in range(books):
            np.add.at(right, codes[:, i], x)
            for j in range(books):
                np.add.at(gram, (codes[:, i], codes[:, j]), 1.0)
        gram[np.diag_indices_from(gram)] += 1e-3
        made = Codebooks(np.linalg.solve(gram, right).reshape(books, words, -1))
    return made


def sample(rows: DataFrame, most: int = SAMPLE_ROWS) -> np.ndarray:
    """At most ``most`` vectors of the commonest length, by the order of a hash of their id."""
    dims = rows.groupBy(F.size("vec").alias("d")).count().orderBy(F.desc("count"), "d").limit(1).collect()
    if not dims:
        return np.zeros((0, 0))
    got = rows.where(F.size("vec") == dims[0]["d"]).orderBy(F.xxhash64("vec_id"), "vec_id").limit(most).collect()
    return np.array([r["vec"] for r in got])


def encode_table(rows: DataFrame, books: Codebooks, beam: int = 4) -> DataFrame:
    """The index: vec_id, vec, code (binary) and squared norm of the reconstruction, both null for another length than the codebooks'."""
    dim = books.words.shape[2]

    def run(parts):
        for p in parts:
            fits = p["vec"].map(len) == dim
            other, p = p[~fits], p[fits]
            if len(other):
                yield pd.DataFrame({"vec_id": other["vec_id"], "vec": other["vec"], "code": None, "norm2": np.nan})
            if len(p):
                x = vb.matrix(p["vec"])
                codes = books.encode(x, beam)
                y = books.decode(codes)
                yield pd.DataFrame({"vec_id": p["vec_id"], "vec": p["vec"], "code": [c.tobytes() for c in codes], "norm2": (y * y).sum(1)})

    return rows.mapInPandas(run, "vec_id long, vec array<double>, code binary, norm2 double")


def search(rows: DataFrame, queries: DataFrame, k: int, books: Codebooks, rerank: int, beam: int = 4, measure: str = "inner") -> DataFrame:
    """query_id, rank, vec_id, score (exact inner product) of the k nearest found of each query."""
    index = encode_table(rows, books, beam)
    m, words, _ = books.words.shape

    def run(q: pd.DataFrame, r: pd.DataFrame) -> pd.DataFrame:
        if not len(q) or not len(r):
            return vb.NOTHING
        x, ids, norm2 = vb.matrix(r["vec"]), r["vec_id"].to_numpy(), r["norm2"].to_numpy()
        coded = x.shape[1] == books.words.shape[2]
        if coded:
            codes = np.frombuffer(b"".join(r["code"]), np.uint8).reshape(len(r), m).astype(np.int64) + np.arange(m) * words
        out = []
        for s in vb.batches(len(q), 256):
            y, own, key = vb.matrix(q["vec"].iloc[s]), q["vec_id"].to_numpy()[s], q["query_key"].to_numpy()[s]
            if coded:
                table = np.ascontiguousarray(books.tables(y).astype(np.float32).T)  # (M * K, queries)
                rough = table[codes[:, 0]]
                for i in range(1, m):
                    rough += table[codes[:, i]]
                if measure == "euclid":
                    rough = 2 * rough - norm2[:, None]
                rough = np.where(ids[:, None] == own, np.float32(-np.inf), rough).T  # rows with the query's id take no place
                keep = min(rerank, rough.shape[1])
                near = np.argpartition(-rough, keep - 1, axis=1)[:, :keep]
            else:
                near = np.broadcast_to(np.arange(len(ids)), (len(y), len(ids)))
            for row, cand in enumerate(near):
                cand = cand[ids[cand] != own[row]]
                score = np.einsum("nd,d->n", x[cand], y[row]) if measure == "inner" else -((x[cand] - y[row]) ** 2).sum(1)
                order = np.lexsort((ids[cand], -score))[:k]
                out.append(pd.DataFrame({"query_id": own[row], "query_key": key[row], "vec_id": ids[cand][order], "score": score[order]}))
        return pd.concat(out)

    return vb.ranked(vb.grid(index, queries, run), k)


def op8_additive_quantisation(spark: SparkSession, sf_dir: str, k: int = 20, every: int = 20) -> DataFrame:
    rows = vb.usable(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), "vec_id", "embedding", allow_zero=False)
    x = sample(rows)
    queries = rows.where(F.col("vec_id") % every == 0)
    if not len(x):
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    return search(rows, queries, k, train(x), rerank=400).select("query_id", "rank", "vec_id", "score")
