"""Token-id files: Parquet list columns that allow selective reads.

Documents are range-partitioned and sorted by id, encoded, and written with
 * dictionary encoding for the token lists (ids repeat; 16-bit indices),
 * delta encoding for the sorted or small integer columns (v2 pages),
 * row groups and pages of set sizes, with the column and offset indexes that the
   writer adds, so that a reader of some documents skips the pages of the others
   and a reader of counts never touches the token pages.

A file stores each document's start within its part; the starts over the whole
corpus are these plus the sums of the parts before, one number per written part.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import bounded, fresh_path, table
from .tokens import text_slices, worker_encoder

END_ID = 2
SCHEMA = "doc_id long, part int, start_in_part long, n_tokens int, tokens array<int>"
_ARROW = pa.schema([("doc_id", pa.int64()), ("part", pa.int32()), ("start_in_part", pa.int64()), ("n_tokens", pa.int32()), ("tokens", pa.list_(pa.int32()))])


def _encoder(path: str | None, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, done, encoder = TaskContext.get().partitionId(), 0, None
        for batch in text_slices(batches):
            encoder = encoder or worker_encoder(path)
            ids, offsets = encoder.encode(batch.column(1))
            sizes = np.diff(offsets) + 1
            ends = np.cumsum(sizes)
            tokens = np.full(int(ends[-1]), end_id, np.int32)
            keep = np.ones(len(tokens), bool)
            keep[ends - 1] = False
            tokens[keep] = ids
            lists = pa.ListArray.from_arrays(np.concatenate(([0], ends)).astype(np.int32), pa.array(tokens))
            n = batch.num_rows
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(np.full(n, part, np.int32)), pa.array(done + ends - sizes), pa.array(sizes.astype(np.int32)), lists], schema=_ARROW
            )
            done += int(ends[-1])

    return run


def write_tokens(
    docs: DataFrame, path: str, *, tokenizer: str | None = None, end_id: int = END_ID, row_group_bytes: int = 32 << 20, page_bytes: int = 256 << 10, page_rows: int = 1000
) -> None:
    """Encode (doc_id, text) and write token files to `path` in ascending order of id.

    Null text counts as empty: its list holds the end id only. Null ids come last.
    Rows that repeat an id stay, ordered by a hash of their text; the ranges may part
    them, and equal rows too, so no id is bound to one task. Extra columns are not read.
    An empty table writes files without rows. A task holds about BATCH_BYTES of text
    at once; a longer text is held whole.
    """
    slim = bounded(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("h"), F.monotonically_increasing_id().alias("tie"))
    order = [F.asc_nulls_last("doc_id"), F.asc("h"), F.asc("tie")]
    ordered = slim.repartitionByRange(*order).sortWithinPartitions(*order).select("doc_id", "text")
    writer = ordered.mapInArrow(_encoder(tokenizer, end_id), SCHEMA).write
    options = {
        "compression": "zstd",
        "parquet.writer.version": "PARQUET_2_0",
        "parquet.enable.dictionary": "false",
        "parquet.enable.dictionary#tokens.list.element": "true",
        "parquet.dictionary.page.size": str(1 << 20),
        "parquet.block.size": str(row_group_bytes),
        "parquet.page.size": str(page_bytes),
        "parquet.page.row.count.limit": str(page_rows),
    }
    writer.options(**options).parquet(path)


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, tokens); columns that are not asked for are not read."""
    files = spark.read.schema(SCHEMA).parquet(path)
    parts = files.groupBy("part").agg(F.sum("n_tokens").alias("n"))
    before = F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    starts = parts.select("part", F.coalesce(before, F.lit(0)).alias("part_start"))
    # one row per written part: the number of write tasks bounds the broadcast
    return files.join(F.broadcast(starts), "part").select("doc_id", (F.col("part_start") + F.col("start_in_part")).alias("start"), F.col("n_tokens").cast("long"), "tokens")


def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        lists = batch.column(3)
        offsets, view = lists.offsets.to_numpy(), memoryview(lists.values.to_numpy().view("<u4"))
        sums = [zlib.crc32(view[a:b]) for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), pa.array(sums, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])


def op6_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh_path(spark, "tokens")
    write_tokens(table(spark, sf_dir, "documents"), path)
    return bounded(read_tokens(spark, path)).mapInArrow(_digest, "doc_id long, start long, n_tokens long, ids_crc32 long")
