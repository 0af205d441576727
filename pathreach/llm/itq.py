"""Near-duplicate vectors by iterative quantisation and multi-index Hamming tables.

A rotation of the principal components is learned on a bounded sample so that signs
give balanced codes with little error; several rotations give longer codes. A code is
cut into substrings, one for each table. Two vectors that agree in a substring are
candidates and are compared with the original vectors in double precision.

Substrings have about log2(rows of the largest label) bits, and there are as many
tables as it takes to find a pair at the threshold with probability RECALL, taken
that signs flip independently, each with the chance angle / pi. Codes are taken about
the mean, where vectors that share a direction lie closer and a pair's angle is wider:
the angle is that of the centred vectors, averaged over the sample. Where that takes more
than MOST_TABLES, substrings get shorter; without bits all rows of a label are compared.

Identical vectors are compared once. Buckets are cut into blocks, and blocks are
compared in pairs, so no task holds a whole bucket; from a block leave one sum of
links per vector and a spanning forest, never the pairs.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..components import weak_components
from .common import staged, table

#: Rows that the rotations are learned on (about): the documented bound of the sample.
SAMPLE = 20_000
RECALL = 0.9995
MOST_TABLES = 128
ROUNDS = 30


@dataclass
class Codes:
    """Rotations by dimension, and how the bits are dealt to tables."""

    bits: int  # of a substring
    tables: int
    models: dict[int, tuple[np.ndarray, np.ndarray]] = field(default_factory=dict)

    def rotation(self, dim: int) -> tuple[np.ndarray, np.ndarray]:
        """Mean and projection; dimensions that the sample lacks get random rotations."""
        if dim not in self.models:
            rng = np.random.default_rng(dim)
            need = max(1, -(-self.bits * self.tables // dim))
            blocks = [np.linalg.qr(rng.standard_normal((dim, dim)))[0] for _ in range(need)]
            self.models[dim] = (np.zeros(dim), np.concatenate(blocks, 1))
        return self.models[dim]

    def keys(self, unit: np.ndarray) -> np.ndarray:
        """(rows, tables) substrings of unit vectors."""
        mean, projection = self.rotation(unit.shape[1])
        signs = (unit - mean) @ projection > 0
        order = np.random.default_rng(7).permutation(projection.shape[1])[: self.bits * self.tables]
        signs = signs[:, order].reshape(len(unit), self.tables, self.bits)
        return signs @ (1 << np.arange(self.bits))


def tables_needed(bits: int, threshold: float, recall: float = RECALL) -> int:
    same = (1 - math.acos(threshold) / math.pi) ** bits
    return max(1, math.ceil(math.log(1 - recall) / math.log(1 - same)))


def flips(norms: np.ndarray, threshold: float) -> np.ndarray:
    """Chance that a bit parts two unit vectors at the threshold, by their distance from
    the mean."""
    half = math.sqrt((1 - threshold) / 2)
    return 2 / math.pi * np.arcsin(np.minimum(1.0, half / np.maximum(norms, 1e-9)))


def layout(bits: int, groups: list[np.ndarray], threshold: float, recall: float = RECALL) -> tuple[int, int]:
    """(bits, tables) that reach the recall on average over each group's norms."""
    parts = [flips(norms, threshold) for norms in groups]
    for b in range(bits, 0, -1):
        same, need = [(1 - p) ** b for p in parts], 0
        for one in same:
            low, high = 1, MOST_TABLES + 1
            while low < high:
                mid = (low + high) // 2
                if ((1 - one) ** mid).mean() <= 1 - recall:
                    high = mid
                else:
                    low = mid + 1
            need = max(need, low)
        if need <= MOST_TABLES:
            return b, need
    return 0, 1


def learn_rotation(unit: np.ndarray, rotations: int, rounds: int = ROUNDS, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Principal components of unit vectors, then `rotations` rotations found by turns:
    codes from the rotation, the rotation from the codes (orthogonal Procrustes)."""
    mean = unit.mean(0)
    centred = unit - mean
    axes = np.linalg.svd(centred, full_matrices=False)[2].T
    v = centred @ axes
    rng = np.random.default_rng(seed)
    out = []
    for _ in range(rotations):
        r = np.linalg.qr(rng.standard_normal((v.shape[1], v.shape[1])))[0]
        for _ in range(rounds):
            left, _, right = np.linalg.svd(np.where(v @ r > 0, 1.0, -1.0).T @ v)
            r = (left @ right).T
        out.append(axes @ r)
    return mean, np.concatenate(out, 1)


def fit(vectors: DataFrame, threshold: float, sample: int = SAMPLE) -> Codes:
    """vectors: (id, label, v) of usable rows."""
    largest = vectors.groupBy("label").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n"), F.sum("n")).first()
    most, rows = int(largest[0] or 1), int(largest[1] or 1)
    bits = min(30, max(8, math.ceil(math.log2(most + 1))))
    ppm = int(min(1.0, sample / rows) * 1_000_000) + 1
    got = vectors.filter(F.pmod(F.xxhash64("id", F.lit(3)), F.lit(1_000_000)) < ppm).select("id", "v").toArrow().sort_by("id")
    lists = got.column("v").combine_chunks()
    sizes = np.diff(lists.offsets.to_numpy()) if len(lists) else np.zeros(0, int)
    flat = lists.flatten().to_numpy(zero_copy_only=False).astype(float) if len(lists) else np.zeros(0)
    starts = np.concatenate(([0], np.cumsum(sizes)))[:-1].astype(int) if len(sizes) else np.zeros(0, int)
    units = {}
    for dim in np.unique(sizes):
        pick = np.flatnonzero(sizes == dim)
        if len(pick) >= 4 * dim:
            x = flat[starts[pick][:, None] + np.arange(dim)]
            units[int(dim)] = x / np.linalg.norm(x, axis=1, keepdims=True)
    # other dimensions are not centred: their vectors have norm 1
    codes = Codes(*layout(bits, [np.ones(1), *(np.linalg.norm(u - u.mean(0), axis=1) for u in units.values())], threshold))
    for dim, unit in units.items():
        codes.models[dim] = learn_rotation(unit, max(1, -(-codes.bits * codes.tables // dim)))
    return codes


def _units(lists: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row numbers, unit vectors) for each dimension of a list column."""
    sizes = np.diff(lists.offsets.to_numpy())
    flat = lists.flatten().to_numpy(zero_copy_only=False).astype(float)
    starts = np.concatenate(([0], np.cumsum(sizes)))[:-1]
    for dim in np.unique(sizes):
        pick = np.flatnonzero(sizes == dim)
        x = flat[starts[pick][:, None] + np.arange(dim)]
        x = x / np.abs(x).max(1, keepdims=True)
        yield pick, x / np.linalg.norm(x, axis=1, keepdims=True)


def _keys(codes):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = np.zeros((batch.num_rows, codes.value.tables), np.int32)
            for pick, unit in _units(batch.column(3)):
                keys[pick] = codes.value.keys(unit)
            lists = pa.ListArray.from_arrays(np.arange(0, keys.size + 1, keys.shape[1], dtype=np.int32), pa.array(keys.ravel()))
            yield pa.RecordBatch.from_arrays([*batch.columns, lists], names=["id", "label", "copies", "v", "keys"])

    return run


def _runs(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Batches of sorted rows, recut so that no run of equal keys is parted."""
    rest: pa.Table | None = None
    for batch in batches:
        now = pa.Table.from_batches([batch]) if rest is None else pa.concat_tables([rest, pa.Table.from_batches([batch])])
        if not now.num_rows:
            continue
        change = np.zeros(now.num_rows, bool)
        for k in keys:
            col = now.column(k).to_numpy()
            change[1:] |= col[1:] != col[:-1]
        cuts = np.flatnonzero(change)
        if len(cuts):
            yield now.slice(0, int(cuts[-1]))
            rest = now.slice(int(cuts[-1]))
        else:
            rest = now
    if rest is not None and rest.num_rows:
        yield rest


_RUN = ["label", "t", "key", "one", "two"]


def _compare(threshold: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in _runs(batches, _RUN):
            part = part.combine_chunks()
            ids, copies, block = (part.column(c).to_numpy() for c in ("id", "copies", "block"))
            table_no = part.column("t").to_numpy()
            one, two = part.column("one").to_numpy(), part.column("two").to_numpy()
            key_lists = part.column("keys").combine_chunks()
            keys = key_lists.flatten().to_numpy().reshape(len(ids), -1)
            change = np.ones(len(ids), bool)
            change[1:] = False
            for k in _RUN:
                col = part.column(k).to_numpy()
                change[1:] |= col[1:] != col[:-1]
            run_no = np.cumsum(change)
            links = np.zeros(len(ids), np.int64)
            edges_a, edges_b = [], []
            for pick, unit in _units(part.column("v").combine_chunks()):
                at = run_no[pick]
                for d in range(1, len(pick)):
                    same = np.flatnonzero(at[d:] == at[:-d])
                    if not len(same):
                        break
                    a, b = pick[same], pick[same + d]
                    # a pair of unlike blocks meets here only; of one block in the run of that block
                    keep = (one[a] == two[a]) | (block[a] != block[b])
                    first = (keys[a] == keys[b]).argmax(1)  # counted in the first table that finds it
                    keep &= first == table_no[a]
                    same, a, b = same[keep], a[keep], b[keep]
                    close = np.einsum("ij,ij->i", unit[same], unit[same + d]) >= threshold
                    a, b = a[close], b[close]
                    np.add.at(links, a, copies[b])
                    np.add.at(links, b, copies[a])
                    edges_a.append(a)
                    edges_b.append(b)
            a, b = (np.concatenate(x) if x else np.zeros(0, int) for x in (edges_a, edges_b))
            low = ids.copy()
            while True:
                new = low.copy()
                np.minimum.at(new, a, low[b])
                np.minimum.at(new, b, low[a])
                if (new == low).all():
                    break
                low = new
            hit = np.flatnonzero(links > 0)
            yield pa.RecordBatch.from_arrays([pa.array(ids[hit]), pa.array(links[hit]), pa.array(low[hit])], names=["id", "links", "root"])

    return run


def _usable(vector: str) -> F.Column:
    col = F.col(vector)
    bad = F.exists(col, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return col.isNotNull() & F.coalesce(~bad & F.exists(col, lambda x: x != 0), F.lit(False))


def near_duplicates(vectors: DataFrame, threshold: float = 0.98, sample: int = SAMPLE) -> DataFrame:
    """(vec_id, embedding, label) -> (vec_id, n_links, component_id, kept), one row each.

    Vectors of equal label link at a cosine of `threshold` or more. Null labels and
    vectors that are null, empty, zero or hold null or non-finite components link
    with nothing; vectors of unlike dimension do not link. A row without id links
    with nothing, has no component and is kept. Rows that repeat an id count as
    vectors of their own and share the row's component. Extra columns are not read.
    """
    spark = vectors.sparkSession
    slim = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").alias("v"), F.col("label"))
    usable = slim.filter(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & _usable("v"))
    # identical vectors are one from here on; -0.0 counts as 0.0
    reps = usable.groupBy("label", "v").agg(F.min("vec_id").alias("id"), F.count(F.lit(1)).alias("copies"))
    coded = staged(reps.select("id", F.col("label").cast("long").alias("label"), "copies", "v"), "itq-reps")
    codes = spark.sparkContext.broadcast(fit(coded, threshold, sample))
    keyed = staged(coded.mapInArrow(_keys(codes), "id long, label long, copies long, v array<float>, keys array<int>"), "itq-codes")

    slots = keyed.select("id", "label", F.posexplode("keys").alias("t", "key"))
    sizes = slots.groupBy("label", "t", "key").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
    # blocks of 4 sqrt(n) rows, from 128 to 4096: rows of a bucket and tasks stay in proportion
    width = F.least(F.greatest(F.pow(2.0, F.ceil(F.log2(4 * F.sqrt("n")))), F.lit(128.0)), F.lit(4096.0))
    buckets = sizes.select("label", "t", "key", F.ceil(F.col("n") / width).cast("int").alias("blocks"))
    placed = slots.join(buckets, ["label", "t", "key"]).withColumn("block", F.pmod(F.xxhash64("id", "t"), F.col("blocks")).cast("int"))
    pairs = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    pairs = pairs.select("id", "t", "key", "block", F.least("block", "other").alias("one"), F.greatest("block", "other").alias("two"))
    rows = pairs.join(keyed, "id").select("label", "t", "key", "one", "two", "block", "id", "copies", "v", "keys")
    runs = rows.repartition(*_RUN).sortWithinPartitions(*_RUN)
    found = staged(runs.mapInArrow(_compare(threshold), "id long, links long, root long"), "itq-found")

    links = found.groupBy("id").agg(F.sum("links").alias("links"))
    parts = weak_components(found.select("id", "root"), "id", "root")
    per_rep = coded.select("id", "label", "copies", "v").join(links, "id", "left").join(parts.withColumnRenamed("node", "id"), "id", "left")
    per_rep = per_rep.select(
        "label", "v", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "id").alias("component_id")
    )
    same = usable.withColumn("label", F.col("label").cast("long")).join(per_rep, ["label", "v"], "left").select("vec_id", "n_links", "component_id")
    other = slim.filter(~F.coalesce(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & _usable("v"), F.lit(False)))
    out = same.unionByName(other.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id")))
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def op4_itq_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


OP4_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, list_transform(embedding, lambda x: x::DOUBLE) AS e
  FROM embeddings
  WHERE vec_id IS NOT NULL AND label IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), link AS (
  SELECT a.vec_id AS a, b.vec_id AS b
  FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_cosine_similarity(a.e, b.e) >= 0.98
), reach(a, b) AS (
  SELECT vec_id, vec_id FROM embeddings WHERE vec_id IS NOT NULL
  UNION
  SELECT r.a, l.b FROM reach r JOIN link l ON l.a = r.b
), part AS (
  SELECT a AS vec_id, min(b) AS component_id FROM reach GROUP BY a
), degree AS (
  SELECT a AS vec_id, count(*) AS n FROM link GROUP BY a
)
SELECT e.vec_id, CAST(coalesce(d.n, 0) AS BIGINT) AS n_links, p.component_id,
       coalesce(e.vec_id = p.component_id, true) AS kept
FROM embeddings e LEFT JOIN part p USING (vec_id) LEFT JOIN degree d USING (vec_id)
"""
