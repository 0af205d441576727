"""Language-model scoring with Brown classes.

Words are assigned to classes by exchange: a word moves to the class that raises the
likelihood of the class bigrams most. P(word | previous word) is then
P(class | previous class) x P(word | class).

Every word of the training documents has a class of its own choice. Words with at least
the share SHARE of all tokens (at most 1 / SHARE of them) are exchanged one by one, in
PASSES turns, beside ENDINGS groups that stand for the others. Then each other word is
exchanged, in a distributed pass over its own neighbours, against the class table that the
turns have left; its ending counts as PRIOR neighbours more. Only a word that training
has never seen takes the class of its ending. What is broadcast is bounded whatever the
corpus; counts and classes of all words stay in distributed tables.

Texts are read twice: to count words, and to write them as numbers, in chunks of bounded
text, each with a dictionary of its rarer words. Later passes read the numbers. Classes of
the rarer words reach the chunks by a join on the word and a regrouping by chunk; bigrams
of the final classes are counted on what comes out, and scored.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LARGE_ROWS, bounded, discard, fold, staged, table
from .tokens import text_slices

FOLDS, HELD = 7, 2
CLASSES = 48
#: Words of this share of the tokens are items of their own: at most 1 / SHARE words.
SHARE = 2.0**-17
ENDINGS = 4096
PASSES = 4
#: Neighbours that a rarer word has by its ending, beside its own.
PRIOR = 4.0
#: Items of one row in the statistics, and distinct words a task counts before it hands them on.
ROW_ITEMS, FLUSH = 512, 400_000
END = 0  # item 0: the end of a text, which is also what stands before the first word


def ending(word: bytes) -> int:
    """The group of a rarer word: its last letters, and its first if it is not a letter."""
    head = b"" if word[:1].isalpha() or word[0] > 127 else word[:1]
    return zlib.crc32(word[-3:] + b"|" + head) % ENDINGS


def tokens(text: str | None) -> list[bytes]:
    """A-Z in lower case, cut at the six ASCII white-space characters: what bytes do."""
    return (text or "").encode("utf-8", "replace").lower().split()


class _Chunk(dict):
    """word -> number: of a frequent word its own, else the next one of this chunk."""

    def __init__(self, frequent: dict[bytes, int]):
        super().__init__(frequent)
        self.first, self.rare = len(frequent) + 1, []

    def __missing__(self, word: bytes) -> int:
        self[word] = out = self.first + len(self.rare)
        self.rare.append(word)
        return out


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    counts: Counter = Counter()

    def rows() -> pa.RecordBatch:
        out = pa.RecordBatch.from_arrays([pa.array(list(counts), pa.binary()), pa.array(list(counts.values()), pa.int64())], names=["word", "n"])
        counts.clear()
        return out

    for batch in batches:
        for t in batch.column(1).to_pylist():
            counts.update(tokens(t))
            if len(counts) > FLUSH:
                yield rows()
    yield rows()


@dataclass
class Model:
    frequent: dict[bytes, int]
    n: int  # training tokens, ends included
    v: int  # distinct training tokens, the end included
    count: np.ndarray  # per item: tokens; items are the end, frequent words, endings
    cls: np.ndarray  # per item; that of an ending serves words never seen
    mass: np.ndarray  # per class: tokens and words, one of them for what was never seen
    bigram: np.ndarray  # (class, next class)

    def steps(self) -> np.ndarray:
        """log10 of P(class | class before), smoothed by the classes' own shares."""
        c = self.bigram.astype(float)
        own = (c.sum(0) + 0.5) / (c.sum() + 0.5 * len(c))
        return np.log10((c + 5.0 * own) / (c.sum(1, keepdims=True) + 5.0))


ENCODED = "chunk long, doc_id array<long>, train array<boolean>, size array<int>, seq binary, words array<binary>, ends binary"


def _encode(frequent: dict[bytes, int]):
    """One row a slice of the input: its texts as numbers (int32, an END behind each), its
    rarer words, and their endings (int16)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        chunk = TaskContext.get().partitionId() << 32
        for batch in text_slices(batches):
            numbers, seqs = _Chunk(frequent), []
            for t in batch.column(1).to_pylist():
                found = tokens(t)
                seq = np.zeros(len(found) + 1, np.int32)
                seq[:-1] = np.fromiter(map(numbers.__getitem__, found), np.int32, len(found))
                seqs.append(seq)
            if seqs:
                row = [chunk, batch.column(0).to_pylist(), batch.column(2).to_pylist(), [len(q) for q in seqs], np.concatenate(seqs).tobytes(), numbers.rare, np.array([ending(w) for w in numbers.rare], np.int16).tobytes()]
                kinds = [pa.int64(), pa.list_(pa.int64()), pa.list_(pa.bool_()), pa.list_(pa.int32()), pa.binary(), pa.list_(pa.binary()), pa.binary()]
                yield pa.RecordBatch.from_arrays([pa.array([x], k) for x, k in zip(row, kinds, strict=True)], names=[f.split()[0] for f in ENCODED.split(", ")])
                chunk += 1

    return run


def _training(batch: pa.RecordBatch, first: int) -> Iterator[tuple[np.ndarray, np.ndarray, int]]:
    """(numbers, items, row) of the training texts of each chunk of a batch."""
    train, size, seq, ends = (batch.column(batch.schema.get_field_index(c)) for c in ("train", "size", "seq", "ends"))
    for i in range(batch.num_rows):
        keep = np.repeat(np.array(train[i].as_py(), bool), np.array(size[i].as_py()))
        numbers = np.frombuffer(seq[i].as_py(), np.int32)[keep].astype(np.int64)
        if len(numbers):
            items = np.concatenate((np.arange(first), first + np.frombuffer(ends[i].as_py(), np.int16).astype(np.int64)))
            yield numbers, items[numbers], i


def _statistics(first: int, cls: np.ndarray, n_classes: int):
    """Per task: how often each class stands before and after each item."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        k = n_classes
        both = np.zeros((2, len(cls) * k), np.int64)
        for batch in batches:
            for _, seq, _ in _training(batch, first):
                before = np.concatenate(([END], seq[:-1]))
                np.add.at(both[0], seq * k + cls[before], 1)
                np.add.at(both[1], before * k + cls[seq], 1)
        both = both.reshape(2, len(cls), k)
        salt = TaskContext.get().partitionId() % 64
        for a in range(0, len(cls), ROW_ITEMS):
            part = both[:, a : a + ROW_ITEMS]
            if part.any():
                data = zlib.compress(np.ascontiguousarray(part).tobytes(), 1)
                yield pa.RecordBatch.from_arrays([pa.array([a], pa.int32()), pa.array([salt], pa.int32()), pa.array([data], pa.binary())], names=["item", "salt", "data"])

    return run


def _add_up(tables: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sum of the rows of one (item, salt); the iterator holds one batch at a time."""
    total, key = None, (0, 0)
    for batch in tables:
        for a, salt, data in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            part = np.frombuffer(zlib.decompress(data), np.int64)
            total, key = part.copy() if total is None else total + part, (a, salt)
    if total is not None:
        yield pa.RecordBatch.from_arrays([pa.array([key[0]], pa.int32()), pa.array([key[1]], pa.int32()), pa.array([zlib.compress(total.tobytes(), 1)], pa.binary())], names=["item", "salt", "data"])


def neighbours(encoded: DataFrame, first: int, cls: np.ndarray, n_classes: int) -> tuple[np.ndarray, np.ndarray]:
    """(item, class before) and (item, class after) counts over all training texts: at
    most (1 / SHARE + ENDINGS) x classes numbers, merged by a tree."""
    schema = "item int, salt int, data binary"
    parts = encoded.select("train", "size", "seq", "ends").mapInArrow(_statistics(first, cls, n_classes), schema)
    by_salt = parts.groupBy("item", "salt").applyInArrow(_add_up, schema)
    merged = by_salt.withColumn("salt", F.lit(0)).groupBy("item", "salt").applyInArrow(_add_up, schema)
    out = np.zeros((2, len(cls), n_classes), np.int64)
    for row in merged.toLocalIterator():
        part = np.frombuffer(zlib.decompress(bytes(row["data"])), np.int64).reshape(2, -1, n_classes)
        out[:, row["item"] : row["item"] + part.shape[1]] += part
    return out[0], out[1]


def _xlogx(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1e-300))


def likelihood(bigram: np.ndarray) -> float:
    """What the classes add to the log likelihood: their mutual information, times N."""
    b = bigram.astype(float)
    return float(_xlogx(b).sum() - _xlogx(b.sum(0)).sum() - _xlogx(b.sum(1)).sum())


def exchange(cls: np.ndarray, before: np.ndarray, after: np.ndarray, bigram: np.ndarray) -> np.ndarray:
    """Move every item, from frequent to rare, to the class that raises the likelihood
    most, the neighbours' counts taken as they were at the start of the pass.

    Class 0 is the end's alone.
    """
    cls, b = cls.copy(), bigram.astype(float)
    k = len(b)
    row, col = b.sum(1), b.sum(0)
    for w in np.argsort(-before.sum(1), kind="stable"):
        if w == END or not before[w].any():
            continue
        g, left, right = cls[w], before[w].astype(float), after[w].astype(float)
        n_left, n_right = left.sum(), right.sum()
        b[:, g] -= left
        b[g, :] -= right
        np.maximum(b, 0.0, out=b)
        row[g] -= n_right
        col[g] -= n_left
        # gain of adding the item to each class: its column and its row in the table
        columns = (_xlogx(b + left[:, None]) - _xlogx(b)).sum(0)
        rows = (_xlogx(b + right[None, :]) - _xlogx(b)).sum(1)
        gain = columns + rows - (_xlogx(col + n_left) - _xlogx(col)) - (_xlogx(row + n_right) - _xlogx(row))
        gain[0] = -np.inf
        g = int(np.argmax(gain))
        cls[w] = g
        b[:, g] += left
        b[g, :] += right
        row[g] += n_right
        col[g] += n_left
    return cls


def _contexts(first: int, cls: np.ndarray, n_classes: int):
    """Per chunk and rarer word: the classes before and after each place it stands at."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            words = batch.column(batch.schema.get_field_index("words"))
            for numbers, items, i in _training(batch, first):
                c = np.append(cls[items], cls[END])
                at = np.flatnonzero(numbers >= first)
                order = np.argsort(numbers[at], kind="stable")
                at = at[order]
                own, starts = np.unique(numbers[at] - first, return_index=True)
                codes = (c[at - 1] * n_classes + c[at + 1]).astype(np.int16)  # at 0: the last one, which is the end
                lists = pa.BinaryArray.from_buffers(pa.binary(), len(own), [None, pa.py_buffer(np.append(starts, len(at)).astype(np.int32) * 2), pa.py_buffer(codes.tobytes())])
                yield pa.RecordBatch.from_arrays([words[i].values.take(pa.array(own)), lists], names=["word", "codes"])

    return run


def _choose(gain: np.ndarray, prior: np.ndarray, n_classes: int):
    """Rows sorted by word -> (word, n, cls): the class of highest gain, as far as the
    likelihood moves in proportion to the word's counts. gain: (class before, class) and
    prior: (ending, class)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        k, rest = n_classes, None  # rest: the last word, which may go on, and its counts

        def rows(words: list[bytes], left: np.ndarray, right: np.ndarray) -> pa.RecordBatch:
            worth = left @ gain + right @ gain.T + prior[[ending(w) for w in words]]
            worth[:, 0] = -np.inf
            return pa.RecordBatch.from_arrays([pa.array(words, pa.binary()), pa.array(left.sum(1).astype(np.int64)), pa.array(worth.argmax(1).astype(np.int32), pa.int32())], names=["word", "n", "cls"])

        for batch in batches:
            if not batch.num_rows:
                continue
            names = batch.column(0).to_pylist()
            run_no = np.cumsum([a != b for a, b in zip(names, [None, *names[:-1]], strict=True)]) - 1
            blobs = batch.column(1).to_pylist()
            codes = np.frombuffer(b"".join(blobs), np.int16).astype(np.int64)
            row = np.repeat(run_no, [len(x) // 2 for x in blobs])
            n = int(run_no[-1]) + 1
            left, right = (np.bincount(row * k + c, minlength=n * k).reshape(n, k).astype(float) for c in (codes // k, codes % k))
            words = [names[i] for i in np.flatnonzero(np.diff(run_no, prepend=-1))]
            if rest is not None and rest[0] == words[0]:
                left[0] += rest[1]
                right[0] += rest[2]
            elif rest is not None:
                yield rows([rest[0]], rest[1][None], rest[2][None])
            if n > 1:
                yield rows(words[:-1], left[:-1], right[:-1])
            rest = (words[-1], left[-1], right[-1])
        if rest is not None:
            yield rows([rest[0]], rest[1][None], rest[2][None])

    return run


def choose_classes(encoded: DataFrame, first: int, cls: np.ndarray, before: np.ndarray, after: np.ndarray, bigram: np.ndarray, prior: float = PRIOR) -> DataFrame:
    """(word, n, cls) of every rarer word of the training texts. No such word has a share
    of SHARE of the tokens, so none fills a task."""
    k = len(bigram)
    c = bigram + 5.0 * np.outer(bigram.sum(1) + 0.5, bigram.sum(0) + 0.5) / (bigram.sum() + 0.5 * k) / (bigram.sum(1, keepdims=True) + 0.5)
    gain = np.log(c / np.outer(c.sum(1), c.sum(0)) * c.sum())
    left, right = before[first:].astype(float), after[first:].astype(float)
    ends = (left @ gain + right @ gain.T) * (prior / np.maximum(left.sum(1, keepdims=True), 1))
    ends[np.arange(len(ends)), cls[first:]] += 1e-6  # without neighbours: the ending's class
    met = encoded.select("train", "size", "seq", "words", "ends").mapInArrow(_contexts(first, cls, k), "word binary, codes binary")
    return met.repartition("word").sortWithinPartitions("word").mapInArrow(_choose(gain, ends, k), "word binary, n long, cls int")


CLASSED = "doc_id long, train boolean, n_tokens long, n_known long, base double, item double, classes binary"


def _classify(first: int, count: np.ndarray, cls: np.ndarray, mass: np.ndarray):
    """A chunk and what is known of its rarer words -> one row a document."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        log_mass = np.log10(mass)
        out = None
        for i in range(left.num_rows):  # one
            pick = lambda name: left.column(name)[i].as_py()  # noqa: B023, E731
            ends = np.frombuffer(pick("ends"), np.int16).astype(np.int64)
            n, own = np.zeros(len(ends)), cls[first + ends]
            at = right.column("i").to_numpy()
            n[at], own[at] = right.column("n").to_numpy(), right.column("cls").to_numpy()
            n, own = np.concatenate((count[:first], n)), np.concatenate((cls[:first], own))
            seq, size = np.frombuffer(pick("seq"), np.int32), np.array(pick("size"), np.int64)
            starts, classes = np.cumsum(size) - size, own[seq]
            base = np.log10(n + 1.0)
            item = base - log_mass[own]
            data = classes.astype(np.uint8).tobytes()
            cols = [pick("doc_id"), pick("train"), size, np.add.reduceat((n > 0)[seq].astype(np.int64), starts), np.add.reduceat(base[seq], starts), np.add.reduceat(item[seq], starts), [data[a : a + s] for a, s in zip(starts.tolist(), size.tolist(), strict=True)]]
            kinds = [pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.binary()]
            out = pa.table([pa.array(x, k) for x, k in zip(cols, kinds, strict=True)], names=[f.split()[0] for f in CLASSED.split(", ")])
        return out if out is not None else pa.schema([("doc_id", pa.int64()), ("train", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("base", pa.float64()), ("item", pa.float64()), ("classes", pa.binary())]).empty_table()

    return run


def _classed(encoded: DataFrame, words: DataFrame, first: int, count: np.ndarray, cls: np.ndarray, mass: np.ndarray) -> DataFrame:
    """The documents of all chunks with the class of each token, a byte each."""
    known = encoded.select("chunk", F.posexplode("words").alias("i", "word")).join(words, "word").select(F.col("chunk").alias("of"), "i", "n", "cls")
    both = encoded.select("chunk", "doc_id", "train", "size", "seq", "ends").groupBy("chunk").cogroup(known.groupBy("of"))
    return staged(both.applyInArrow(_classify(first, count, cls, mass), CLASSED), "lm-classes")


def _bigrams(n_classes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(n_classes**2, np.int64)
        for batch in batches:
            seq = np.frombuffer(b"".join(batch.column(0).to_pylist()), np.uint8).astype(np.int64)
            if len(seq):
                total += np.bincount(np.concatenate(([0], seq[:-1])) * n_classes + seq, minlength=len(total))
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], names=["code", "n"])

    return run


@dataclass
class Fitted:
    model: Model
    words: DataFrame  # word, n, cls of the rarer words
    texts: DataFrame  # the documents given to `fit`, with their classes


def _encoded(docs: DataFrame, train, frequent: dict[bytes, int]) -> DataFrame:
    slim = bounded(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.coalesce(train, F.lit(False)).alias("train"))
    return staged(slim.mapInArrow(_encode(frequent), ENCODED), "lm-numbers", LARGE_ROWS)


def fit(docs: DataFrame, train=None, *, classes: int = CLASSES, passes: int = PASSES, prior: float = PRIOR) -> Fitted:
    """Counts and classes of the words of those documents for which `train` holds (none
    given: of all). Ties go to the lower class; repeated rows count each."""
    train = F.lit(True) if train is None else train
    learned = bounded(docs).filter(train)
    counts = staged(learned.select("doc_id", "text").mapInArrow(_count, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n")), "lm-counts")
    ends = learned.count()
    total = counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count(F.lit(1)).alias("v")).first()
    n, v = int(total["n"]) + ends, int(total["v"]) + int(ends > 0)
    least = max(2, int(np.ceil(SHARE * n)))
    top = counts.filter(F.col("n") >= least).toArrow().sort_by([("n", "descending"), ("word", "ascending")])
    discard(counts)
    frequent = {w: i + 1 for i, w in enumerate(top.column("word").to_pylist())}
    first = len(frequent) + 1
    size = first + ENDINGS
    encoded = _encoded(docs, train, frequent)

    cls = np.zeros(size, np.int64)
    cls[1:] = 1 + np.arange(size - 1) % max(1, classes - 1)
    best = None
    for i in range(passes):
        before, after = neighbours(encoded, first, cls, classes)
        bigram = np.zeros((classes, classes), np.int64)
        np.add.at(bigram, cls, after)
        worth = likelihood(bigram)
        if best is None or worth > best[0]:
            best = (worth, cls, before, after, bigram)
        if i + 1 < passes:
            cls = exchange(cls, before, after, bigram)
    _, cls, before, after, bigram = best

    words = staged(choose_classes(encoded, first, cls, before, after, bigram, prior), "lm-words")
    count = np.zeros(size)
    count[END], count[1:first] = ends, top.column("n").to_numpy()
    mass = np.bincount(cls[:first], count[:first] + 1.0, minlength=classes) + 1.0
    for r in words.groupBy("cls").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("v")).collect():  # a row a class
        mass[r["cls"]] += r["n"] + r["v"]
    texts = _classed(encoded, words, first, count, cls, mass)
    bigram = np.zeros(classes * classes, np.int64)
    for r in texts.filter("train").select("classes").mapInArrow(_bigrams(classes), "code long, n long").groupBy("code").agg(F.sum("n").alias("n")).collect():
        bigram[r["code"]] = r["n"]  # classes x classes rows
    return Fitted(Model(frequent, n, v, count, cls, mass, bigram.reshape(classes, classes)), words, texts)


def score(fitted: Fitted, docs: DataFrame | None = None) -> DataFrame:
    """(doc_id, text) -> (doc_id, n_tokens, n_known, train_tokens, base_score, score) of
    `docs`, or of the documents that `fit` was given.

    Null text is empty: its one token is the end. Null ids and repeated rows are scored
    each, texts of any length whole. Extra columns are not read. An empty table gives an
    empty result.
    """
    m = fitted.model
    texts = fitted.texts if docs is None else _classed(_encoded(docs, F.lit(False), m.frequent), fitted.words, len(m.frequent) + 1, m.count, m.cls, m.mass)
    step, per_token = m.steps(), np.log10(float(m.n + m.v + 1))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            seq = np.frombuffer(b"".join(batch.column(5).to_pylist()), np.uint8)
            size = batch.column(1).to_numpy()
            starts = np.cumsum(size) - size
            steps = step[np.concatenate(([0], seq[:-1])), seq]
            base = batch.column(3).to_numpy() - size * per_token
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(base), pa.array(batch.column(4).to_numpy() + np.add.reduceat(steps, starts))], names=["doc_id", "n_tokens", "n_known", "base_score", "score"])

    cols = texts.select("doc_id", "n_tokens", "n_known", "base", "item", "classes")
    out = cols.mapInArrow(run, "doc_id long, n_tokens long, n_known long, base_score double, score double")
    return out.withColumn("train_tokens", F.lit(m.n).cast("long"))


def op9_brown_class_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    held_out = fold(F.col("doc_id"), FOLDS) == HELD
    scored = score(fit(docs, ~held_out)).withColumn("held_out", held_out)
    return scored.select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score")
