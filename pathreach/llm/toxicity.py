"""Toxicity by multiple-instance learning.

Only documents are labelled. Every sentence gets a probability from a logistic model
of its words; the document's is the noisy-or of its sentences. The likelihood of the
document labels trains the weights, which then point at the sentences at fault.

A word's features are its letters and their prefixes, so a stem is learned from all
words that it begins. Features are chosen by how surely they tell the classes apart,
counted over all labelled training documents by Spark; weights are fitted on a bounded
sample. A feature that fewer than RARE of its documents of class 1 hold gets the mean
weight for its log odds ratio. The model has a fixed size.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded, fold, staged, table
from .features import BITS, FOLDS, MEMORY, _known, training_rows, training_sample

#: Training documents of each class: the documented bound of the labelled sample.
PER_CLASS = 4000
#: Features of the model, and the least z score of a log odds ratio to be one.
FEATURES, LEAST_Z = 4096, 3.0
RARE = 3
THRESHOLD = 0.5
PREFIXES = range(3, 9)
_NOT_LETTER = re.compile(r"[\W\d_]+")
_LINE = "\x01"
_ENDS = frozenset(".!?\u2026")
_WORD = re.compile(r"\n|\S+")


def word_bins(word: str) -> list[int]:
    """Bins of a word's letters (in lower case) and of their prefixes."""
    letters = _NOT_LETTER.sub("", word.lower())
    if not letters:
        return []
    parts = ["=" + letters, *(letters[:n] for n in PREFIXES if n <= len(letters))]
    return [zlib.crc32(p.encode("utf-8", "replace")) >> (32 - BITS) for p in parts]


def ends_sentence(word: str) -> bool:
    """A sentence ends at a line feed or behind a word that a stop ends."""
    return word in ("\n", _LINE) or word.rstrip("\"')]*#$%&\u00bb")[-1:] in _ENDS


def sentence_spans(text: str) -> list[tuple[int, int]]:
    """(start, end) of the sentences that `SentenceWords.sentences` numbers, in its order;
    a line feed on its own is a sentence of no characters."""
    out, start, end = [], -1, 0
    for hit in _WORD.finditer(text):
        if hit.group() != "\n":
            start, end = hit.start() if start < 0 else start, hit.end()
        if ends_sentence(hit.group()):
            out.append((start, end) if start >= 0 else (hit.start(), hit.start()))
            start = -1
    return [*out, (start, end)] if start >= 0 else out


class SentenceWords(dict):
    """word -> slot << 1 | ends a sentence; `values[slot]` is what `code` makes of its bins."""

    def __init__(self, code: Callable[[list[int]], object]):
        super().__init__()
        self.code, self.values = code, []

    def __missing__(self, word: str) -> int:
        self[word] = out = len(self.values) << 1 | ends_sentence(word)
        self.values.append(self.code([] if word == _LINE else word_bins(word)))
        return out

    def sentences(self, text: str) -> tuple[np.ndarray, np.ndarray, int]:
        """(sentence, slot) of every distinct word of a sentence, and the number of sentences."""
        if len(self) > MEMORY:
            self.clear()
            self.values.clear()
        found = text.replace("\n", f" {_LINE} ").split()
        codes = np.fromiter(map(self.__getitem__, found), np.int64, len(found))
        if not len(codes):
            return codes, codes, 0
        number = np.concatenate(([0], np.cumsum(codes & 1)[:-1]))
        pairs = np.unique(number << 32 | codes >> 1)
        return pairs >> 32, pairs & 0xFFFFFFFF, int(number[-1]) + 1


@dataclass
class Model:
    weights: dict[int, float]  # by bin
    bias: float
    empty: float  # score of a text without words

    def word(self, bins: list[int]) -> float:
        return sum(self.weights.get(b, 0.0) for b in bins)

    def sentences(self, words: SentenceWords, text: str) -> np.ndarray:
        """Probability of every sentence; `words` was made with `self.word`."""
        at, slots, n = words.sentences(text)
        if not n:
            return np.zeros(0)
        values = words.values
        z = np.bincount(at, np.fromiter((values[i] for i in slots.tolist()), float, len(slots)), minlength=n) + self.bias
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))

    def score(self, p: np.ndarray) -> float:
        return float(-np.expm1(np.log1p(-np.minimum(p, 1 - 1e-12)).sum())) if len(p) and self.weights else self.empty


def train(docs: list[tuple[np.ndarray, np.ndarray, int]], y: np.ndarray, weight: np.ndarray, start: np.ndarray, rounds: int = 300, ridge: float = 0.3, rate: float = 0.1) -> tuple[np.ndarray, float]:
    """Adagrad on the weighted likelihood of the document labels.

    docs: (sentence, feature number) pairs and the number of sentences of each.
    """
    base, sent, col, owner = 0, [], [], []
    for d, (at, features, n) in enumerate(docs):
        sent.append(at + base)
        col.append(features)
        owner.append(np.full(n, d))
        base += n
    sent, col, owner = (np.concatenate(x).astype(np.int64) for x in (sent, col, owner))
    k, size = len(start), len(docs)
    w, b = start.copy(), -6.0
    gw, gb = np.full(k, 1e-2), 1e-2
    weight = weight / weight.mean()
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(np.bincount(sent, w[col], minlength=base) + b, -30, 30)))
        miss = np.bincount(owner, np.log1p(-np.minimum(p, 1 - 1e-12)), minlength=size)
        hit = np.maximum(-np.expm1(miss), 1e-12)
        # d loss / d z of a sentence: p where the document is clean, -p (1 - P) / P where not
        pull = np.where(y == 1, -np.exp(miss) / hit, 1.0) * weight
        gz = p * pull[owner]
        grad, grad_b = np.bincount(col, gz[sent], minlength=k) + ridge * w, float(gz.sum())
        gw += grad**2
        gb += grad_b**2
        w -= rate * grad / np.sqrt(gw)
        b -= rate * grad_b / np.sqrt(gb)
    return w, b


def fill_rare(w: np.ndarray, lift: np.ndarray, docs: list[tuple[np.ndarray, np.ndarray, int]], y: np.ndarray) -> np.ndarray:
    """Weights where features that the sample hardly holds follow their log odds ratio,
    by the scale of the others (the sample alone would draw them to 0)."""
    held = np.zeros(len(w), np.int64)
    for (_, features, _), c in zip(docs, y, strict=True):
        if c == 1:
            held[np.unique(features)] += 1
    known = held >= RARE
    scale = max(0.0, float(w[known] @ lift[known]) / float(lift[known] @ lift[known])) if known.any() else 1.0
    return np.where(known, w, scale * lift)


class _Bins(dict):
    """word -> its bins."""

    def __missing__(self, word: str) -> list[int]:
        if len(self) > MEMORY:
            self.clear()
        self[word] = out = word_bins(word)
        return out


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(bin, documents of class 0, of class 1): one row for each bin of a task."""
    words = _Bins()
    seen = np.zeros((2, 1 << BITS), np.int64)
    for batch in batches:
        for t, c in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            own: set[int] = set()
            for w in set((t or "").split()):
                own.update(words[w])
            seen[c][np.fromiter(own, np.int64, len(own))] += 1
    bins = np.flatnonzero(seen.sum(0))
    yield pa.RecordBatch.from_arrays([pa.array(bins), pa.array(seen[0][bins]), pa.array(seen[1][bins])], names=["bin", "n0", "n1"])


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", per_class: int = PER_CLASS) -> Model:
    """Train on a sample of labelled rows that is bounded by `per_class` (about). Without
    both classes in it every text scores the share of class 1 (no labels: 0)."""
    sample = staged(training_sample(docs, labels, label, per_class).select(F.col("doc_id").cast("long"), "text", "label", "weight"), "mil-sample")
    size = {r["label"]: r["n"] for r in sample.groupBy("label").agg(F.count(F.lit(1)).alias("n")).collect()}
    if len(size) < 2:
        share = float(1 in size)
        return Model({}, 30.0 if share else -30.0, share)
    every = training_rows(docs, labels, label)
    size = {r["label"]: r["n"] for r in _known(labels, label).groupBy("label").agg(F.count(F.lit(1)).alias("n")).collect()}
    counts = every.mapInArrow(_counts, "bin long, n0 long, n1 long").groupBy("bin").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))
    a, b = F.col("n1") + 0.5, F.col("n0") + 0.5
    lift = F.log(a / (size[1] + 1.0)) - F.log(b / (size[0] + 1.0))
    z = lift / F.sqrt(1 / a + 1 / b)
    top = counts.filter("n1 >= 3").select("bin", lift.alias("lift"), z.alias("z")).filter(F.col("z") >= LEAST_Z)
    chosen = top.orderBy(F.desc("z"), "bin").limit(FEATURES).collect()
    number = {r["bin"]: i for i, r in enumerate(chosen)}

    def instances(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = SentenceWords(lambda bins: [number[b] for b in bins if b in number])
        for batch in batches:
            ats, cols, ns = [], [], []
            for t in batch.column(1).to_pylist():
                at, slots, n = words.sentences(t or "")
                pairs = [(s, f) for s, i in zip(at.tolist(), slots.tolist(), strict=True) for f in words.values[i]]
                ats.append([s for s, _ in pairs])
                cols.append([f for _, f in pairs])
                ns.append(n)
            kind = pa.list_(pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ats, kind), pa.array(cols, kind), pa.array(ns, pa.int32()), batch.column(2), batch.column(3)], names=["doc_id", "at", "features", "n", "label", "weight"])

    got = sample.mapInArrow(instances, "doc_id long, at array<int>, features array<int>, n int, label int, weight double").toArrow().sort_by([("doc_id", "ascending"), ("n", "ascending"), ("label", "ascending")])
    rows = [(np.array(at, np.int64), np.array(f, np.int64), n) for at, f, n in zip(got.column("at").to_pylist(), got.column("features").to_pylist(), got.column("n").to_pylist(), strict=True)]
    start = np.array([min(1.0, 0.3 * r["lift"]) for r in chosen])
    w, bias = train(rows, got.column("label").to_numpy().astype(float), got.column("weight").to_numpy(), start)
    w = fill_rare(w, np.array([r["lift"] for r in chosen]), rows, got.column("label").to_numpy())
    return Model({b: float(w[i]) for b, i in number.items()}, float(bias), 0.0)


def score(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, text) -> (doc_id, held_out, score, predicted, n_sentences, worst_sentence,
    worst_score), one row per document; the worst sentence is the first of the highest
    score (-1: none).

    Null texts and texts without words score 0. Null ids are in fold 0 (held out).
    Repeated rows are scored each. Texts of any length are scored whole, sentences of any
    length too. Extra columns are not read.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        words = SentenceWords(m.word)
        for batch in batches:
            scores, counts, worst, high = [], [], [], []
            for t in batch.column(1).to_pylist():
                p = m.sentences(words, t or "")
                scores.append(m.score(p))
                counts.append(len(p))
                worst.append(int(p.argmax()) if len(p) else -1)
                high.append(float(p.max()) if len(p) else 0.0)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64()), pa.array(counts, pa.int32()), pa.array(worst, pa.int32()), pa.array(high, pa.float64())], names=["doc_id", "score", "n_sentences", "worst_sentence", "worst_score"])

    scored = bounded(docs).selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, "doc_id long, score double, n_sentences int, worst_sentence int, worst_score double")
    return scored.select("doc_id", (fold(F.col("doc_id"), FOLDS) == 0).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"), "n_sentences", "worst_sentence", "worst_score")


def locate(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, sentence_no, start, end, score, sentence): the character spans of the
    sentences, numbered as in `score`, whose own probability reaches the threshold.

    Texts without such a span (null and empty ones among them) give no row; repeated
    rows give theirs each. Extra columns are not read.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        words = SentenceWords(m.word)
        for batch in batches:
            cols: list[list] = [[], [], [], [], [], []]
            for doc_id, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                p = m.sentences(words, t or "")
                hits = np.flatnonzero(p >= threshold).tolist()
                spans = sentence_spans(t) if hits else []
                for i in hits:
                    a, b = spans[i]
                    for col, x in zip(cols, (doc_id, i, a, b, float(p[i]), t[a:b]), strict=True):
                        col.append(x)
            kinds = [pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.float64(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["doc_id", "sentence_no", "start", "end", "score", "sentence"])

    return bounded(docs).selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, "doc_id long, sentence_no int, start int, end int, score double, sentence string")


def op3_mil_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs, fit(docs, table(spark, sf_dir, "labels")))
