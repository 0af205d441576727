"""Hashed word features and bounded training samples for the text classifiers."""

from __future__ import annotations

import re
import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded, fold

BITS = 20
DIM = 1 << BITS
#: Words that a worker remembers; the table is emptied beyond, results do not depend on it.
MEMORY = 400_000
FOLDS = 5
#: Bits of the table of labelled ids: 8 MB, however many there are.
LOOKUP = 1 << 26


def mix32(x: np.ndarray, salt: int) -> np.ndarray:
    """A bin in [0, DIM) for 64-bit numbers."""
    y = (x + np.uint64(salt)) * np.uint64(0x9E3779B97F4A7C15)
    y ^= y >> np.uint64(29)
    y *= np.uint64(0xBF58476D1CE4E5B9)
    return (y >> np.uint64(64 - BITS)).astype(np.int32)


class WordTable(dict):
    """word -> number, computed once per word by `code`."""

    def __init__(self, code):
        super().__init__()
        self.code = code

    def __missing__(self, word):
        if len(self) > MEMORY:
            self.clear()
        self[word] = value = self.code(word)
        return value

    def numbers(self, words: list[str]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


_UPPER, _LOWER, _DIGIT, _RUN = re.compile(r"[A-ZÀ-ÖØ-Þ]"), re.compile(r"[^\W\d_A-ZÀ-ÖØ-Þ]"), re.compile(r"\d"), re.compile(r"(.)\1+", re.S)


def shape(word: str) -> str:
    """Letters and digits by kind, runs of one kind once: 'Thnd***' gives 'Xx*'."""
    return _RUN.sub(r"\1", _DIGIT.sub("9", _LOWER.sub("x", _UPPER.sub("X", word))))


def word_and_shape(word: str) -> int:
    """High half: hash of the word; low half: hash of its shape."""
    return zlib.crc32(word.encode("utf-8", "replace")) << 32 | zlib.crc32(shape(word).encode("utf-8", "replace"))


def ngram_bins(words: list[str], table: WordTable) -> np.ndarray:
    """Distinct bins of a text's word and shape unigrams and bigrams; a repeated word
    is a bigram of its own kind."""
    if not words:
        return np.zeros(0, np.int32)
    both = table.numbers(words)
    half = np.uint64(32)
    word, form = both >> half, both & np.uint64(0xFFFFFFFF)
    bins = [mix32(word, 1), mix32(form, 2)]
    if len(words) > 1:
        same = word[1:] == word[:-1]
        bins.append(mix32((word[:-1] << half) | word[1:], 3))
        bins.append(mix32((form[:-1] << half) | form[1:], 4))
        bins.append(mix32(same.astype(np.uint64), 5)[:: max(1, len(same))] if not same.any() else mix32(np.unique(same).astype(np.uint64), 5))
    return np.unique(np.concatenate(bins))


def _known(labels: DataFrame, label: str) -> DataFrame:
    return labels.filter(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull() & (fold(F.col("doc_id"), FOLDS) != 0)).select("doc_id", F.col(label).cast("int").alias("label"))


def _marked(ids: DataFrame) -> DataFrame:
    """(bucket, bitmap): LOOKUP bits, one set for the hash of each id. Its size is fixed,
    so it may be broadcast whatever the number of ids."""
    at = F.pmod(F.xxhash64("doc_id"), F.lit(LOOKUP)).alias("at")
    return ids.select(at).groupBy(F.bitmap_bucket_number("at").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("at")).alias("bitmap"))


def training_rows(docs: DataFrame, labels: DataFrame, label: str) -> DataFrame:
    """(doc_id, text, label): all labelled documents whose fold is not 0.

    Texts without a label are left out before the join, all but a few by a bitmap of
    hashed ids, so they are not shuffled. The join is by sort and merge at every size.
    """
    known = _known(labels, label)
    at = F.pmod(F.xxhash64("doc_id"), F.lit(LOOKUP))
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").withColumn("bucket", F.bitmap_bucket_number(at))
    near = own.join(F.broadcast(_marked(known.select(F.col("doc_id").cast("long").alias("doc_id")))), "bucket")
    place = F.bitmap_bit_position(at)
    byte = F.conv(F.hex(F.substring("bitmap", (F.floor(place / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    near = near.filter(F.getbit(byte, F.pmod(place, F.lit(8)).cast("int")) == 1)
    return near.select("doc_id", "text").join(known.hint("merge"), "doc_id")


def training_sample(docs: DataFrame, labels: DataFrame, label: str, per_class: int) -> DataFrame:
    """(doc_id, text, label, weight): about `per_class` labelled training documents of
    each class, drawn by hash. `weight` makes up for the draw, so that the weighted
    sample has the classes' true shares. Only rows whose fold is not 0 are seen."""
    known = _known(labels, label)
    counts = {r["label"]: r["n"] for r in known.groupBy("label").agg(F.count(F.lit(1)).alias("n")).collect()}
    share = {c: min(1.0, per_class / n) for c, n in counts.items()}
    ppm = F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(1_000_000))
    keep = F.lit(False)
    weight = F.lit(1.0)
    for c, s in share.items():
        keep = keep | ((F.col("label") == c) & (ppm < int(round(s * 1_000_000))))
        weight = F.when(F.col("label") == c, F.lit(1 / s)).otherwise(weight)
    sample = known.filter(keep).withColumn("weight", weight)
    # about 2 x per_class rows whatever the size of the corpus: safe to broadcast
    return bounded(docs).select("doc_id", "text").join(F.broadcast(sample), "doc_id")
