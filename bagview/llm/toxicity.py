"""Toxicity: cumulative-link ordinal regression on sparse text features.

Grades: 0 for rows labelled clean; rows labelled toxic are split into ``1`` and ``2`` at the median share of
their words that are marked, i.e. that hold a feature far commoner in toxic than in clean rows. One weight
vector serves all thresholds: P(grade >= j | x) = sigmoid(w.x - threshold_j), thresholds increasing. Scoring
gives the expected severity (sum of these) and rejects a text whose P(grade >= 1) is over ``cut``.

Features are words and word beginnings of 3 to 8 bytes (A-Z in lower case, ASCII marks and digits as blanks);
those that separate the grades best are kept, ``most_features`` at most. A feature's value is
log(1 + 100 * its share of the text's words).

The model is fitted on a bounded sample: at most ``most_rows`` labelled rows of at most ``most_chars``
characters, in the order of a hash of their id, one per distinct text. Scoring covers every row and whole texts.

Defined cases: null and empty texts have no features and get the severity of an empty text, and are kept
(no words: not toxic); repeated rows are scored each; no usable labels (none, or one kind only) give severity 0; an
empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bagview.llm.common import keep_tables, rows_of, texts

#: Bytes for word splitting: A-Z in lower case, other ASCII but letters as blanks.
_LETTERS = bytes(b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or b > 127 else 32 for b in range(256))


def words_of(text: bytes) -> list[bytes]:
    return text.translate(_LETTERS).split()


def features_of(word: bytes) -> list[bytes]:
    """The word itself (as ``=word``) and its beginnings."""
    return [b"=" + word, *(word[:n] for n in range(3, min(8, len(word)) + 1))]


def fit_ordinal(x: np.ndarray, grade: np.ndarray, grades: int, penalty: float = 0.3, rounds: int = 400) -> tuple[np.ndarray, np.ndarray]:
    """(weights, increasing thresholds) of the cumulative-link logistic model by Adam on the penalised mean loss."""
    n, f = x.shape
    share = np.array([(grade >= j).mean() for j in range(1, grades)]).clip(1e-3, 1 - 1e-3)
    start = -np.log(share / (1 - share))
    # the first threshold and the logarithms of the gaps, so that thresholds stay in order
    p = np.concatenate([np.zeros(f), start[:1], np.log(np.maximum(np.diff(start), 1e-2))])
    m, v = np.zeros_like(p), np.zeros_like(p)
    rows = np.arange(n)
    for t in range(1, rounds + 1):
        gaps = np.exp(p[f + 1 :])
        cuts = np.concatenate([[p[f]], p[f] + np.cumsum(gaps)])
        z = x @ p[:f]
        above = _sigmoid(z[:, None] - cuts)  # P(grade >= j)
        full = np.concatenate([np.ones((n, 1)), above, np.zeros((n, 1))], axis=1)
        likely = np.maximum(full[rows, grade] - full[rows, grade + 1], 1e-9)
        slope = full * (1 - full)
        d_cuts = np.zeros((n, grades + 1))
        d_cuts[rows, grade] += slope[rows, grade] / likely
        d_cuts[rows, grade + 1] -= slope[rows, grade + 1] / likely
        d_z = -d_cuts.sum(1) / n
        d_cut = d_cuts[:, 1:grades].sum(0) / n
        g = np.concatenate([x.T @ d_z + penalty * p[:f] / n, [d_cut.sum()], np.array([d_cut[j:].sum() for j in range(1, grades - 1)]) * gaps])
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        p = p - 0.2 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    gaps = np.exp(p[f + 1 :])
    return p[:f], np.concatenate([[p[f]], p[f] + np.cumsum(gaps)])


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 0.5 * (np.tanh(0.5 * z) + 1)


@dataclass
class Model:
    features: dict[bytes, int]
    weights: np.ndarray
    thresholds: np.ndarray

    def __post_init__(self) -> None:
        self.of_word: dict[bytes, int] = {}
        self.lists: list[list[int]] = [[]]

    def forget(self) -> None:
        self.of_word.clear()
        del self.lists[1:]

    def values(self, text: bytes) -> tuple[np.ndarray, np.ndarray]:
        """(feature numbers, values) of a text."""
        words = words_of(text)
        known = self.of_word
        got = list(map(known.get, words))
        if None in got:
            if len(known) > 100_000:
                self.forget()
                got = [None] * len(words)
            for i, k in enumerate(got):
                if k is None:
                    k = known.get(words[i])
                    if k is None:
                        held = [self.features[f] for f in features_of(words[i]) if f in self.features]
                        k = known[words[i]] = len(self.lists) if held else 0
                        if held:
                            self.lists.append(held)
                    got[i] = k
        times = Counter(got)
        times.pop(0, None)
        if not times:
            return np.zeros(0, np.int64), np.zeros(0)
        total: dict[int, int] = {}
        for k, n in times.items():
            for f in self.lists[k]:
                total[f] = total.get(f, 0) + n
        return np.fromiter(total, np.int64, len(total)), np.log1p(100.0 / len(words) * np.fromiter(total.values(), np.float64, len(total)))

    def grades(self, text: bytes) -> np.ndarray:
        """P(grade >= j) for j = 1, 2, ..."""
        if not len(self.features):
            return np.zeros(len(self.thresholds))
        at, x = self.values(text)
        return _sigmoid(self.weights[at] @ x - self.thresholds)


def fit(labelled: list[tuple[bytes, int]], most_features: int = 1500, least_rows: int = 8) -> Model:
    """``labelled``: (text, toxic 0 or 1)."""
    kind = np.array([t for _, t in labelled], np.int64)
    n = np.bincount(kind, minlength=2)
    if not n.min():
        return Model({}, np.zeros(0), np.zeros(2))
    held: list[Counter] = [Counter(), Counter()]
    for text, toxic in labelled:
        held[toxic].update({f for w in set(words_of(text)) for f in features_of(w)})
    score = {}
    for f in set(held[0]) | set(held[1]):
        a, b = held[1][f], held[0][f]
        if a + b >= least_rows:
            p, q = (a + 0.5) / (n[1] + 1), (b + 0.5) / (n[0] + 1)
            score[f] = (p - q) / np.sqrt(p * (1 - p) / n[1] + q * (1 - q) / n[0])
    chosen = sorted(score, key=lambda f: (-abs(score[f]), f))[:most_features]
    marked = {f for f in chosen if score[f] > 3 and held[1][f] / n[1] > 5 * held[0][f] / n[0]}
    model = Model({f: i for i, f in enumerate(chosen)}, np.zeros(len(chosen)), np.zeros(2))
    x, share = np.zeros((len(labelled), len(chosen)), np.float32), np.zeros(len(labelled))
    for i, (text, _) in enumerate(labelled):
        at, value = model.values(text)
        x[i, at] = value
        words = words_of(text)
        share[i] = sum(any(f in marked for f in features_of(w)) for w in words) / max(1, len(words))
    grade = np.where(kind == 0, 0, np.where(share > np.median(share[kind == 1]), 2, 1))
    grades = 3 if (grade == 2).any() else 2
    weights, thresholds = fit_ordinal(x.astype(np.float64), grade, grades)
    return Model(model.features, weights, thresholds)


def labelled_sample(docs: DataFrame, labels: DataFrame, most_rows: int, most_chars: int) -> list[tuple[bytes, int]]:
    """Labelled texts of documents that are there. An id, or a text, with contradicting labels counts as toxic."""
    named = labels.select(F.col("doc_id").cast("long").alias("l_id"), F.col("toxic").cast("int").alias("toxic")).where("l_id IS NOT NULL AND toxic IN (0, 1)").groupBy("l_id").agg(F.max("toxic").alias("toxic"))
    there = texts(docs).select(F.col("doc_id").alias("t_id"))
    chosen = named.join(there, F.col("l_id") == F.col("t_id"), "left_semi").orderBy(F.xxhash64("l_id"), "l_id").limit(2 * most_rows)
    rows = texts(docs).join(F.broadcast(chosen), F.col("doc_id") == F.col("l_id")).where(F.length("text").between(1, most_chars))  # at most 2 * most_rows narrow rows are broadcast
    rows = rows.orderBy(F.xxhash64("doc_id"), "doc_id", F.xxhash64("text")).limit(most_rows).select("text", "toxic").collect()
    return list({r["text"].encode(): r["toxic"] for r in sorted(rows, key=lambda r: (r["text"], r["toxic"]))}.items())


def score_documents(docs: DataFrame, model: Model, cut: float = 0.5) -> DataFrame:
    """doc_id, severity, p_toxic, toxic of every row."""
    known = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep_tables("toxicity", known.value.forget)
        for whole in batches:
            for batch in rows_of(whole):
                found = [known.value.grades(v.as_py()) for v in batch.column(1)]
                first = [float(g[0]) for g in found]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([float(g.sum()) for g in found], pa.float64()), pa.array(first, pa.float64()), pa.array([p > cut for p in first], pa.bool_())], names=["doc_id", "severity", "p_toxic", "toxic"])

    return texts(docs).select("doc_id", F.col("text").cast("binary").alias("text")).mapInArrow(run, "doc_id long, severity double, p_toxic double, toxic boolean")


def train(docs: DataFrame, labels: DataFrame, most_rows: int = 4000, most_chars: int = 20_000) -> Model:
    return fit(labelled_sample(docs, labels, most_rows, most_chars))


def keep_clean(docs: DataFrame, model: Model, cut: float = 0.5) -> DataFrame:
    """The rows of ``docs`` that are not rejected, columns as before."""
    known, at = docs.sparkSession.sparkContext.broadcast(model), docs.columns.index("text")
    plain = docs.toDF(*[f"c{i}" for i in range(len(docs.columns))])  # names may hold dots

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep_tables("toxicity", known.value.forget)
        for batch in batches:
            found = [known.value.grades((v.as_py() or "").encode())[0] <= cut for v in batch.column(at)]
            yield batch.filter(pa.array(found, pa.bool_()))

    return plain.mapInArrow(run, plain.schema).toDF(*docs.columns)


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return score_documents(docs, train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
