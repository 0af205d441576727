"""Near-duplicate documents by Order MinHash.

A document is the sequence of its word 5-shingles. For sketches and bins each is labelled
with how many times it has occurred before; alignment takes them without labels, since
an edit in one of several like lines renumbers the later ones. A sketch takes the ELL
shingles of smallest hash and keeps them in text order, so two documents agree in it if
they share these shingles and their order. Bands of BAND sketches make buckets; a pair
that meets in a bucket and agrees in enough sketches is verified by a banded alignment of
the shingle sequences: similarity is the longest common subsequence over the length of
the union.

Equal texts (up to case and white space) are one from the start. Beside its sketches a
row carries how many of its shingles fall in each of BINS bins: the sum of the lesser
counts bounds from above what two rows share, so pairs below it need no alignment and
none of similarity 0.8 is lost. The first round verifies the best spanning forest of
each bucket (in blocks), so its pairs grow with the rows and not with their square.
What it joins is not compared again; rows still apart meet in a second round, by blocks,
so a link between unlike texts that the sketches find is not lost. There the largest
component of a bucket meets the rows outside it, but not itself.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..components import weak_components
from .common import bounded, staged, table
from .features import WordTable
from .itq import _runs

SHINGLE, SIMILAR = 5, 0.8
ELL, BAND, BANDS = 2, 2, 14
SKETCHES = BAND * BANDS
#: Sketches two documents must agree in to be verified. At similarity 0.8 about 0.64 of
#: the 28 agree; fewer than 7 have a chance below 1e-4.
AGREE = 7
#: Bins of the shingle counts; a row with a fuller bin than FULL has no bound.
BINS, FULL = 512, 254
#: Rows of a block: first round; second round, rows outside the largest component and in it.
FOREST, BLOCK, WIDE = 64, 256, 4096


_MULT = np.uint64(0x9E3779B97F4A7C15)


def plain_shingles(text: str, words: WordTable) -> np.ndarray:
    """64-bit hashes of the 5-shingles. Fewer than five words: none."""
    h = words.numbers(text.lower().split())
    n = len(h) - SHINGLE + 1
    if n < 1:
        return np.zeros(0, np.uint64)
    s = np.zeros(n, np.uint64)
    for i in range(SHINGLE):
        s = (s ^ h[i : i + n]) * _MULT
        s ^= s >> np.uint64(31)
    return s


def shingles(text: str, words: WordTable) -> np.ndarray:
    """The plain shingles, labelled by occurrence."""
    s = plain_shingles(text, words)
    n = len(s)
    if not n:
        return s
    order = np.argsort(s, kind="stable")
    same = np.concatenate(([False], s[order][1:] == s[order][:-1]))
    if same.any():
        starts = np.where(same, 0, np.arange(n))
        times = np.arange(n) - np.maximum.accumulate(starts)
        label = np.empty(n, np.uint64)
        label[order] = times.astype(np.uint64)
        s = (s + label * np.uint64(0xD6E8FEB86659FD93)) * _MULT
        s ^= s >> np.uint64(32)
    return s


_SALTS = np.random.default_rng(11).integers(1, 2**63, SKETCHES, dtype=np.uint64) | np.uint64(1)


def sketches(s: np.ndarray) -> np.ndarray:
    """One 32-bit number for each of the SKETCHES ordered samples."""
    picked = np.zeros((ELL, SKETCHES), np.uint64)
    for i, salt in enumerate(_SALTS):
        h = s * salt
        h ^= h >> np.uint64(32)
        low = np.sort(np.argpartition(h, ELL)[:ELL]) if len(h) > ELL else np.arange(len(h))
        picked[: len(low), i] = h[low]  # in text order
    out = np.arange(1, SKETCHES + 1, dtype=np.uint64)
    for row in picked:
        out = (out ^ row) * np.uint64(0xBF58476D1CE4E5B9)
        out ^= out >> np.uint64(29)
    return (out >> np.uint64(32)).astype(np.uint32).view(np.int32)


def bins(s: np.ndarray) -> bytes:
    """Shingles in each bin, one byte a bin; all 255 if a bin holds more than FULL."""
    counts = np.bincount((s >> np.uint64(55)).astype(np.int64), minlength=BINS)
    return (counts if counts.max() <= FULL else np.full(BINS, 255)).astype(np.uint8).tobytes()


def shared(a: np.ndarray, b: np.ndarray) -> int:
    """Size of the multisets' intersection: no common subsequence is longer."""
    (x, n), (y, m) = (np.unique(s, return_counts=True) for s in (a, b))
    _, i, j = np.intersect1d(x, y, assume_unique=True, return_indices=True)
    return int(np.minimum(n[i], m[j]).sum())


def aligned(a: np.ndarray, b: np.ndarray, least: float = SIMILAR) -> float:
    """Longest common subsequence of two shingle sequences over the length of their
    union, found in the band that any pair of similarity `least` stays in; 0.0 if that
    cannot be reached.

    The table's columns are bits of one integer: a row costs a few word operations for
    each 64 shingles.
    """
    n, m = len(a), len(b)
    if not n or not m:
        return 0.0
    need = least / (1 + least) * (n + m)
    if min(n, m) < need or shared(a, b) < need:
        return 0.0
    band = int(n + m - 2 * need) + 1
    places: dict[int, int] = {}
    for j, x in enumerate(b.tolist()):
        places[x] = places.get(x, 0) | 1 << j
    window, full, v = (1 << (2 * band + 1)) - 1, (1 << m) - 1, (1 << m) - 1
    for i, x in enumerate(a.tolist()):
        hit = places.get(x, 0)
        if hit:
            shift = i - band
            hit &= window << shift if shift >= 0 else window >> -shift
            u = v & hit
            if u:
                v = ((v + u) | (v - u)) & full
    common = m - v.bit_count()
    return common / (n + m - common)


def _word_hash(word: str) -> int:
    data = word.encode("utf-8", "replace")
    return zlib.crc32(data) << 32 | zlib.adler32(data[::-1]) ^ len(data) << 20


def _sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    words = WordTable(_word_hash)
    for batch in batches:
        digest, length, rows, held = [], [], [], []
        for t in batch.column(1).to_pylist():
            t = t or ""
            s = shingles(t, words)
            digest.append(hashlib.blake2b(" ".join(t.lower().split()).encode("utf-8", "replace"), digest_size=16).digest())
            length.append(len(s))
            rows.append(sketches(s) if len(s) else [])
            held.append(bins(s) if len(s) else b"")
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(digest, pa.binary()), pa.array(length, pa.int32()), pa.array(rows, pa.list_(pa.int32())), pa.array(held, pa.binary())], names=["doc_id", "row", "digest", "n", "sketch", "bins"])


def _band_key() -> F.Column:
    """Array of the bands' keys, from the sketch array."""
    return F.transform(F.sequence(F.lit(0), F.lit(BANDS - 1)), lambda b: F.xxhash64(b, *[F.get("sketch", b * BAND + i) for i in range(BAND)]))


class _Rows:
    """The rows of some buckets, with the tests that a pair must pass before alignment."""

    def __init__(self, part: pa.Table, least: float):
        self.ids, self.n = part.column("id").to_numpy(), part.column("n").to_numpy().astype(np.int64)
        self.sketch = part.column("sketch").combine_chunks().flatten().to_numpy().reshape(len(self.ids), SKETCHES)
        self.bins = np.frombuffer(b"".join(part.column("bins").to_pylist()), np.uint8).reshape(len(self.ids), BINS)
        self.unbounded, self.least = self.bins.max(1) > FULL, least

    def alike(self, p: int, rest: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows of `rest` that may link with row p, and the bound of their similarity."""
        rest = rest[np.minimum(self.n[rest], self.n[p]) >= self.least * np.maximum(self.n[rest], self.n[p])]
        rest = rest[(self.sketch[rest] == self.sketch[p]).sum(1) >= AGREE]
        shared = np.minimum(self.bins[rest], self.bins[p]).sum(1, dtype=np.int64)
        total = self.n[rest] + self.n[p]
        score = np.where(self.unbounded[rest] | self.unbounded[p], 1.0, shared / np.maximum(total - shared, 1))
        ok = score >= self.least - 1e-9
        return rest[ok], score[ok]

    def forest(self, a: int, b: int) -> Iterator[tuple[int, int]]:
        """Edges of a spanning forest of rows a to b, those of highest bound first."""
        best, parent, todo = np.full(b - a, -1.0), np.zeros(b - a, np.int64), np.ones(b - a, bool)
        for _ in range(b - a):
            left = np.flatnonzero(todo)
            p = left[np.argmax(best[left])]
            todo[p] = False
            if best[p] >= 0:
                yield int(parent[p]), int(a + p)
            if len(left) > 1:
                near, score = self.alike(a + p, a + left[left != p])
                near -= a
                up = score > best[near]
                best[near[up]], parent[near[up]] = score[up], a + p


def _candidates(second: bool, least: float):
    """Per run of a bucket: pairs to verify. First round: a spanning forest. Second:
    pairs of different components; two blocks meet, or a block meets itself."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = ["key", "one", "two"]
        for part in _runs(batches, keys):
            part = part.combine_chunks()
            rows = _Rows(part, least)
            ids, comp, block, one = rows.ids, part.column("comp").to_numpy(), part.column("block").to_numpy(), part.column("one").to_numpy()
            two = part.column("two").to_numpy()
            change = np.concatenate(([True], np.zeros(len(ids) - 1, bool)))
            for k in keys:
                col = part.column(k).to_numpy()
                change[1:] |= col[1:] != col[:-1]
            starts = np.append(np.flatnonzero(change), len(ids))
            out_a, out_b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            for a, b in zip(starts[:-1], starts[1:], strict=True):
                if not second:
                    for p, q in rows.forest(a, b):
                        out_a.append(ids[p : p + 1])
                        out_b.append(ids[q : q + 1])
                    continue
                # rows come block by block: those of the first meet those of the second
                split = b if one[a] == two[a] else a + int(np.searchsorted(block[a:b], two[a]))
                for p in range(a, split):
                    rest = np.arange(p + 1 if split == b else split, b)
                    found, _ = rows.alike(p, rest[comp[rest] != comp[p]])
                    out_a.append(np.full(len(found), ids[p]))
                    out_b.append(ids[found])
            x, y = np.concatenate(out_a), np.concatenate(out_b)
            pairs = np.unique(np.stack([np.minimum(x, y), np.maximum(x, y)], 1).reshape(-1, 2), axis=0)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], names=["a", "b"])

    return run


def _verify(least: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = WordTable(_word_hash)
        last: tuple = (None, None)
        for batch in batches:
            a, b, ta, tb = (c.to_pylist() for c in batch.columns)
            good = []
            for i in range(len(a)):
                if last[0] != a[i]:
                    last = (a[i], plain_shingles(ta[i] or "", words))
                good.append(aligned(last[1], plain_shingles(tb[i] or "", words), least) >= least)
            keep = pa.array(good, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(keep), batch.column(1).filter(keep)], names=["a", "b"])

    return run


def near_duplicates(docs: DataFrame, least: float = SIMILAR) -> DataFrame:
    """(doc_id, text) -> (doc_id, row, class_id, kept), one row per document.

    class_id is the smallest id of the documents joined by equal texts (up to case and
    white space) and by links of similarity `least` or more; kept marks one document
    of each class. Texts of fewer than five words link with equal texts only; null,
    empty and blank texts link with nothing. Rows without id are kept, without a
    class. Of rows that repeat an id and a text one is kept. Extra columns are not read.
    """
    numbered = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.monotonically_increasing_id().alias("row"))
    return _classes(staged(numbered, "omh-rows"), least)


def _classes(slim: DataFrame, least: float) -> DataFrame:
    """slim: (doc_id, text, row), read from a written table, so that numbers stay put."""
    sketched = staged(bounded(slim).mapInArrow(_sketch, "doc_id long, row long, digest binary, n int, sketch array<int>, bins binary"), "omh-sketch")
    blank = hashlib.blake2b(b"", digest_size=16).digest()
    real = sketched.filter(F.col("doc_id").isNotNull() & (F.col("digest") != F.lit(blank)))
    reps = staged(real.groupBy("digest").agg(F.min(F.struct("doc_id", "row")).alias("r"), F.first("n").alias("n"), F.first("sketch").alias("sketch"), F.first("bins").alias("bins")).select("digest", F.col("r.row").alias("id"), F.col("r.doc_id").alias("doc_id"), "n", "sketch", "bins"), "omh-reps")
    usable = reps.filter("n > 0").select("id", "n", "sketch", "bins")
    slots = usable.select("id", F.explode(_band_key()).alias("key"))
    sizes = slots.groupBy("key").agg(F.count(F.lit(1)).alias("size")).filter("size > 1")
    met = staged(slots.join(sizes, "key"), "omh-buckets")

    texts = slim.select(F.col("row").alias("id"), "text")

    def verified(pairs: DataFrame) -> DataFrame:
        """A long text travels once for each pair that it is in."""
        left = pairs.join(texts.select(F.col("id").alias("a"), F.col("text").alias("ta")), "a")
        both = left.join(texts.select(F.col("id").alias("b"), F.col("text").alias("tb")), "b").select("a", "b", "ta", "tb")
        return both.mapInArrow(_verify(least), "a long, b long")

    def pairs_of(rows: DataFrame, second: bool) -> DataFrame:
        keys = ["key", "one", "two"]
        full = rows.join(usable, "id").select("key", "one", "two", "block", "id", "comp", "n", "sketch", "bins")
        runs = full.repartition(*keys).sortWithinPartitions(*keys, "block", F.desc("n"), "id")
        return runs.mapInArrow(_candidates(second, least), "a long, b long").distinct()

    # first round: blocks on their own, dealt anew for each bucket
    block = F.when(F.col("size") > FOREST, F.pmod(F.xxhash64("id", "key"), F.ceil(F.col("size") / FOREST))).otherwise(0).cast("int")
    once = met.select("key", block.alias("one"), block.alias("two"), block.alias("block"), "id", F.col("id").alias("comp"))
    first = staged(verified(staged(pairs_of(once, False), "omh-pairs")), "omh-links")
    parts = staged(weak_components(first, "a", "b"), "omh-parts")

    # second round: buckets that still hold several components; blocks of the rows
    # outside a bucket's largest component come first, then those of that component
    now = met.join(parts, met["id"] == parts["node"], "left").select("key", "id", F.coalesce("component", "id").alias("comp"))
    held = now.groupBy("key", "comp").agg(F.count(F.lit(1)).alias("rows"))
    mixed = held.groupBy("key").agg(F.max(F.struct("rows", "comp")).alias("top"), F.sum("rows").alias("size")).filter("size > top.rows")
    sides = mixed.select("key", F.col("top.comp").alias("largest"), F.ceil((F.col("size") - F.col("top.rows")) / BLOCK).cast("int").alias("outer"), F.ceil(F.col("top.rows") / WIDE).cast("int").alias("inner"))
    inside = F.col("comp") == F.col("largest")
    dealt = F.when(inside, F.col("outer") + F.pmod(F.xxhash64("id"), F.col("inner"))).otherwise(F.pmod(F.xxhash64("id"), F.col("outer"))).cast("int")
    open_rows = now.join(sides, "key").withColumn("block", dealt)
    last = F.when(inside, F.col("outer") - 1).otherwise(F.col("outer") + F.col("inner") - 1)
    spread = open_rows.withColumn("other", F.explode(F.sequence(F.lit(0), last)))
    spread = spread.select("key", F.least("block", "other").alias("one"), F.greatest("block", "other").alias("two"), "block", "id", "comp")
    second = staged(verified(staged(pairs_of(spread, True), "omh-pairs")), "omh-links")

    links = first.unionByName(second)
    final = weak_components(links, "a", "b").join(reps.select(F.col("id").alias("node"), "doc_id", "digest"), "node")
    least_id = final.groupBy("component").agg(F.min(F.struct("doc_id", "node")).alias("m"))
    classes = final.join(least_id, "component").select("digest", F.col("m.doc_id").alias("class_id"), F.col("m.node").alias("keeper"))
    # equal texts of one class: the digest carries the class to every row
    of_text = reps.select("digest", "doc_id", "id").join(classes, "digest", "left").select("digest", F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("keeper", "id").alias("keeper"))
    mine = real.select("doc_id", "row", "digest").join(of_text, "digest").select("doc_id", "row", "class_id", (F.col("row") == F.col("keeper")).alias("kept"))
    rest = sketched.filter(F.col("doc_id").isNull() | (F.col("digest") == F.lit(blank))).select("doc_id", "row", F.col("doc_id").alias("class_id"), F.lit(True).alias("kept"))
    return mine.unionByName(rest)


def op7_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents")).select("doc_id", "class_id", "kept")


def drop_near_duplicates(docs: DataFrame, least: float = SIMILAR) -> DataFrame:
    """The documents that stay: all columns (whatever their names), one row of each class."""
    tagged = staged(docs.select(F.struct("*").alias("d"), F.monotonically_increasing_id().alias("row")), "omh-rows")
    slim = tagged.select(F.col("d.doc_id").cast("long").alias("doc_id"), F.col("d.text").alias("text"), "row")
    keep = _classes(slim, least).filter("kept").select("row")
    return tagged.join(keep, "row", "left_semi").select("d.*")
