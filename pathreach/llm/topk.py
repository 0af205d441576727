"""Exact top-k search by tiled matrix products.

Queries are cut into tiles of a bounded number of rows; a tile is broadcast and
multiplied with every shard of the candidates, block by block. Each block gives a
partial selection per query, blocks of a partition are merged in the worker, and
partitions are merged by a tree of array aggregates of MERGE_FAN lists a node. One tile
is held at a time: its lists are written before the next is read, and its broadcast ends.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import staged, table

QUERY_TILE = 4096  # queries of one broadcast: 4096 x dim x 8 bytes
BLOCK = 2048  # candidates of one product
MERGE_FAN, LEVELS = 16, 3
_LEAST, _MOST = -(2**63), 2**63 - 1  # no score; the highest one


def _usable(vector: str) -> F.Column:
    """Vectors without null or non-finite components, of one dimension or more."""
    col = F.col(vector)
    bad = F.exists(col, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return col.isNotNull() & (F.size(col) > 0) & ~F.coalesce(bad, F.lit(True))


def integer_vectors(vectors: DataFrame, scale: int = 256) -> DataFrame:
    """(vec_id, embedding) -> (vec_id, v array<bigint>) with floor(scale * x) components."""
    ints = F.transform("embedding", lambda x: F.floor(F.lit(float(scale)) * x.cast("double")).cast("long"))
    return vectors.filter(F.col("vec_id").isNotNull() & _usable("embedding")).select("vec_id", ints.alias("v"))


def _best(ids: np.ndarray, scores: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Per row the k best of whole-number scores, ties to the smaller id. Rows are cut to a
    superset first."""
    n = scores.shape[1]
    if n > 4 * k:
        cut = np.partition(scores, n - k, axis=1)[:, n - k : n - k + 1]
        keep = (scores >= cut).any(axis=0)
        ids, scores = ids[:, keep], scores[:, keep]
    order = np.lexsort((ids, ~scores), axis=1)[:, :k]
    return np.take_along_axis(ids, order, 1), np.take_along_axis(scores, order, 1)


def products(q: np.ndarray, m: np.ndarray) -> np.ndarray:
    """Exact inner products of whole-number rows; beyond 64 bits they stop at the ends."""
    most = float(np.abs(m.astype(float)).max(initial=0)) * float(np.abs(q.astype(float)).max(initial=0)) * q.shape[1]
    if most < 2**53:  # exact in double precision, and fast
        return (q.astype(np.float64) @ m.T.astype(np.float64)).astype(np.int64)
    if most < 2**62:
        return q @ m.T
    wide = q.astype(object) @ m.T.astype(object)
    return np.clip(wide, _LEAST + 1, _MOST).astype(np.int64)


def _searcher(queries, k: int):
    """queries: broadcast of {dim: (ids, matrix)}."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tops: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for batch in batches:
            ids, lists = batch.column(0).to_numpy(), batch.column(1)
            for dim, rows, m in _by_dim(lists):
                if dim not in queries.value:
                    continue
                qids, q = queries.value[dim]
                for a in range(0, len(rows), BLOCK):
                    own = ids[rows[a : a + BLOCK]]
                    scores = products(q, m[a : a + BLOCK])
                    scores[qids[:, None] == own[None, :]] = _LEAST
                    cand = np.broadcast_to(own, scores.shape)
                    if dim in tops:
                        cand = np.concatenate((tops[dim][0], cand), 1)
                        scores = np.concatenate((tops[dim][1], scores), 1)
                    tops[dim] = _best(cand, scores, k)
        for dim, (ids, scores) in tops.items():
            qids = queries.value[dim][0]
            ok = scores > _LEAST
            n = ok.sum(1)
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.repeat(qids, n), pa.int64()), pa.array(ids[ok].astype(np.int64)), pa.array(scores[ok], pa.int64())],
                names=["query_id", "vec_id", "score"],
            )

    return run


def _by_dim(lists: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(dimension, row numbers, matrix) for each dimension of a list column."""
    sizes, flat = np.diff(lists.offsets.to_numpy()), lists.flatten().to_numpy(zero_copy_only=False)
    starts = np.concatenate(([0], np.cumsum(sizes)))
    for dim in np.unique(sizes).tolist():
        rows = np.flatnonzero(sizes == dim)
        yield dim, rows, flat[starts[rows][:, None] + np.arange(dim)]


def top_k(vectors: DataFrame, is_query, k: int = 5, scale: int = 256, tile: int = QUERY_TILE) -> DataFrame:
    """(vec_id, embedding) -> (query_id, rank, vec_id, score): each query's k best rows
    by the integer inner product of floor(scale * x), its own id left out, ties to the
    smaller id.

    `is_query` is a condition on vec_id. Rows with a null id, a null or empty
    vector, or null or non-finite components take no part; vectors of different
    dimension are not compared. Rows that repeat an id are candidates each, and
    one query. Scores beyond 64 bits stop at the ends of their range. No queries or no
    candidates give an empty result. Extra columns are not read.
    """
    spark = vectors.sparkSession
    ints = staged(integer_vectors(vectors, scale), "topk-vectors")
    queries = staged(ints.filter(is_query).dropDuplicates(["vec_id"]), "topk-queries")
    tiles = max(1, -(-queries.count() // tile))
    out = None
    for t in range(tiles):
        # a tile holds about `tile` queries: the bound of what the driver and a worker hold
        own = queries.filter(F.pmod(F.xxhash64("vec_id"), F.lit(tiles)) == t).toArrow()
        ids = own.column("vec_id").to_numpy()
        by_dim = {dim: (ids[rows], m) for dim, rows, m in _by_dim(own.column("v").combine_chunks())} if own.num_rows else {}
        held = spark.sparkContext.broadcast(by_dim)
        found = ints.mapInArrow(_searcher(held, k), "query_id long, vec_id long, score long")
        found = found.withColumn("salt", F.pmod(F.spark_partition_id(), F.lit(MERGE_FAN**LEVELS)))
        for _ in range(LEVELS):
            found = _merge(found.withColumn("salt", F.floor(F.col("salt") / MERGE_FAN)), ["query_id", "salt"], k)
        found = staged(found.drop("salt"), "topk-found")
        held.unpersist()
        out = found if out is None else out.unionByName(found)
    ranked = out.withColumn("rank", F.row_number().over(_by_query()).cast("int"))
    return ranked.select("query_id", "rank", "vec_id", "score")


def _by_query():
    from pyspark.sql import Window

    return Window.partitionBy("query_id").orderBy(F.desc("score"), F.asc("vec_id"))


def _merge(lists: DataFrame, keys: list[str], k: int) -> DataFrame:
    """One level of the tree: the k best of each key's rows."""
    best = F.slice(F.sort_array(F.collect_list(F.struct(F.bitwise_not("score").alias("s"), F.col("vec_id").alias("i")))), 1, k)
    return lists.groupBy(*keys).agg(best.alias("b")).select(*keys, F.explode("b").alias("b")).select(*keys, F.col("b.i").alias("vec_id"), F.bitwise_not("b.s").alias("score"))


def op10_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


OP10_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS v
  FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0
), scored AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.v, c.v) AS BIGINT) AS score
  FROM v q JOIN v c ON c.vec_id <> q.vec_id AND len(c.v) = len(q.v)
  WHERE q.vec_id % 50 = 0
), ranked AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS r FROM scored
)
SELECT query_id, CAST(r AS INTEGER) AS rank, vec_id, score FROM ranked WHERE r <= 5
"""
