"""Quality classifier: naive Bayes support vectors.

Indicators of word and word-shape unigrams and bigrams are scaled by the log ratio of
their smoothed counts in the two classes; a linear model with hinge loss is fitted to
the scaled, length-normalised indicators by dual coordinate descent. A logistic
curve, fitted on a part of the sample that the machine has not seen, turns margins
into scores. The ratios come from all labelled training documents but that part, the
machine from a bounded sample; bins that the sample lacks get its mean weight
(by squared ratio). The model has a fixed size (2**20 bins).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded, fold, give_back, table
from .features import DIM, FOLDS, WordTable, ngram_bins, training_rows, training_sample, word_and_shape

#: Training documents of each class: the documented bound of the labelled sample.
PER_CLASS = 3000
THRESHOLD = 0.3


@dataclass
class Model:
    weights: np.ndarray  # float32, per bin: ratio x svm weight
    bias: float
    slope: float
    shift: float

    def score(self, bins: np.ndarray) -> float:
        margin = self.bias
        if len(bins):
            margin += float(self.weights[bins].sum()) / np.sqrt(len(bins))
        return float(1 / (1 + np.exp(-np.clip(self.slope * margin + self.shift, -30, 30))))


def class_counts(rows: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    """(2, DIM): rows of each class that hold a bin."""
    counts = np.zeros((2, DIM))
    for bins, c in zip(rows, y, strict=True):
        counts[int(c)][bins] += 1
    return counts


def log_ratios(counts: np.ndarray, alpha: float = 1.0) -> np.ndarray:
    """Per bin the log of its share in class 1 over its share in class 0."""
    counts = counts + alpha
    seen = counts[0] + counts[1] - 2 * alpha
    ratio = np.log(counts[1] / counts[1].sum()) - np.log(counts[0] / counts[0].sum())
    return np.where(seen >= 2, ratio, 0.0).astype(np.float32)


def dual_coordinate_descent(rows: list[np.ndarray], values: list[np.ndarray], y: np.ndarray, cost: np.ndarray, epochs: int = 15, seed: int = 0) -> tuple[np.ndarray, float]:
    """L2-regularised hinge loss; returns the weights and the bias (a constant feature)."""
    sign = np.where(y > 0, 1.0, -1.0)
    w, bias = np.zeros(DIM, np.float32), 0.0
    alpha = np.zeros(len(rows))
    norm = np.array([float(v @ v) + 1.0 for v in values])
    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        worst = 0.0
        for i in rng.permutation(len(rows)):
            gradient = sign[i] * (float(w[rows[i]] @ values[i]) + bias) - 1
            new = min(max(alpha[i] - gradient / norm[i], 0.0), cost[i])
            step = (new - alpha[i]) * sign[i]
            if step:
                alpha[i] = new
                w[rows[i]] += np.float32(step) * values[i]
                bias += step
                worst = max(worst, abs(step))
        if worst < 1e-3:
            break
    return w, bias


def logistic_curve(margins: np.ndarray, y: np.ndarray, weight: np.ndarray) -> tuple[float, float]:
    """Weighted logistic fit of y to the margins, by Newton's method with a small ridge."""
    a, b = 1.0, 0.0
    x = np.stack([margins, np.ones_like(margins)], 1)
    weight = weight / weight.sum() * len(weight)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ [a, b], -30, 30)))
        grad = x.T @ (weight * (p - y)) + 0.1 * np.array([a - 1, b])
        hess = (x * (weight * p * (1 - p))[:, None]).T @ x + 0.1 * np.eye(2)
        da, db = np.linalg.solve(hess, grad)
        a, b = a - da, b - db
        if abs(da) + abs(db) < 1e-8:
            break
    return max(a, 1e-3), b


def train(rows: list[np.ndarray], y: np.ndarray, weight: np.ndarray, counts: np.ndarray | None = None) -> Model:
    """`counts` are those of all training rows, `rows` among them (none: of `rows` only).
    Without documents of both classes the score is the share of class 1 (0.5 for none)."""
    if len(set(y.tolist())) < 2:
        share = 0.5 if not len(y) else float(np.clip(y.mean(), 0.01, 0.99))
        return Model(np.zeros(DIM, np.float32), 0.0, 1.0, float(np.log(share / (1 - share))))
    held = np.arange(len(y)) % 4 == 0 if min((y == 0).sum(), (y == 1).sum()) >= 40 else np.zeros(len(y), bool)

    def fit(pick: np.ndarray) -> Model:
        some = [rows[i] for i in pick]
        inside = class_counts(some, y[pick])
        rest = np.flatnonzero(held)
        ratio = log_ratios(inside if counts is None else counts - class_counts([rows[i] for i in rest], y[rest]))
        values = [ratio[b] / np.sqrt(max(1, len(b))) for b in some]
        share = np.array([(y[pick] == c).mean() for c in (0, 1)])
        w, bias = dual_coordinate_descent(some, values, y[pick], 0.5 / share[y[pick].astype(int)])
        seen = inside.sum(0) > 0
        size = float(ratio[seen] @ ratio[seen])
        w = np.where(seen, w, max(0.0, float(w[seen] @ ratio[seen] ** 2) / size) if size else 0.0)
        return Model((w * ratio).astype(np.float32), bias, 1.0, 0.0)

    def margins(m: Model, pick) -> np.ndarray:
        return np.array([m.bias + float(m.weights[rows[i]].sum()) / np.sqrt(max(1, len(rows[i]))) for i in pick])

    fitted, rest = np.flatnonzero(~held), np.flatnonzero(held) if held.any() else np.arange(len(y))
    model = fit(fitted)
    slope, shift = logistic_curve(margins(model, rest), y[rest], weight[rest])
    return Model(model.weights, model.bias, slope, shift)


def _bins(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    words = WordTable(word_and_shape)
    for batch in batches:
        texts = batch.column(1).to_pylist()
        rows = pa.array([ngram_bins((t or "").split(), words) for t in texts], pa.list_(pa.int32()))
        yield pa.RecordBatch.from_arrays([batch.column(0), rows, batch.column(2), batch.column(3)], names=["doc_id", "bins", "label", "weight"])


def _class_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(bin, documents of class 0, of class 1): one row for each bin of a task."""
    words = WordTable(word_and_shape)
    seen = np.zeros((2, DIM), np.int64)
    for batch in batches:
        for t, c in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            seen[c][ngram_bins((t or "").split(), words)] += 1
    bins = np.flatnonzero(seen.sum(0))
    yield pa.RecordBatch.from_arrays([pa.array(bins), pa.array(seen[0][bins]), pa.array(seen[1][bins])], names=["bin", "n0", "n1"])


def all_counts(docs: DataFrame, labels: DataFrame, label: str) -> np.ndarray:
    """Counts of all labelled training rows: DIM rows at most reach the driver."""
    per = training_rows(docs, labels, label).mapInArrow(_class_counts, "bin long, n0 long, n1 long")
    got = per.groupBy("bin").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1")).toArrow()
    counts = np.zeros((2, DIM))
    bins = got.column("bin").to_numpy()
    counts[0][bins], counts[1][bins] = got.column("n0").to_numpy(), got.column("n1").to_numpy()
    return counts


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", per_class: int = PER_CLASS) -> Model:
    """Ratios from all labelled training rows; the machine is trained on a sample of them
    that is bounded by `per_class` (about)."""
    sample = training_sample(docs, labels, label, per_class).select(F.col("doc_id").cast("long"), "text", "label", "weight")
    got = sample.mapInArrow(_bins, "doc_id long, bins array<int>, label int, weight double").toArrow().sort_by([("doc_id", "ascending"), ("label", "ascending")])
    lists = got.column("bins").combine_chunks()  # rows are views of one array
    values, ends = lists.values.to_numpy(), lists.offsets.to_numpy()
    rows = [values[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]
    model = train(rows, got.column("label").to_numpy().astype(float), got.column("weight").to_numpy(), all_counts(docs, labels, label))
    del got, lists, values, rows
    give_back()
    return model


def score(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, text) -> (doc_id, held_out, score, predicted), one row per document.

    Null and empty texts get the score of a text without features. Null ids are in
    fold 0 (held out). Repeated rows are scored each. Texts of any length are scored
    whole. Extra columns are not read.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = WordTable(word_and_shape)
        for batch in batches:
            scores = [held.value.score(ngram_bins((t or "").split(), words)) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], names=["doc_id", "score"])

    scored = bounded(docs).selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, "doc_id long, score double")
    return scored.select("doc_id", (fold(F.col("doc_id"), FOLDS) == 0).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def op5_nb_svm_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs, fit(docs, table(spark, sf_dir, "labels")))


def accepted(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of `docs`, all columns, whose text scores `threshold` or more."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = WordTable(word_and_shape)
        for batch in batches:
            keep = [held.value.score(ngram_bins((t or "").split(), words)) >= threshold for t in batch.column(at).to_pylist()]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return bounded(docs).mapInArrow(run, docs.schema)
