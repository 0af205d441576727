"""What the corpus operators share: staged tables, table reads, word counts, folds."""

from __future__ import annotations

import ctypes
import gc

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..components import LARGE_ROWS, discard, fresh_path, shared_dir, staged  # noqa: F401

#: The white space of the contracts: space and U+0009 to U+000D.
WORD = r"[^\x20\x09-\x0D]+"


#: Bytes of an Arrow batch that goes to a Python worker: what a task holds does not follow
#: the number of rows.
BATCH_BYTES = 6 << 20


def bounded(df: DataFrame) -> DataFrame:
    """`df`, whose session now cuts Arrow batches by bytes (a row is never cut)."""
    df.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    return df


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def give_back(spark: SparkSession | None = None) -> None:
    """Return to the system what the driver's Python, and the session's JVM, hold without
    need: allocators keep what was freed for the next use. No result depends on it."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass
    if spark is not None:
        spark.sparkContext._jvm.System.gc()


def words(text) -> "F.Column":
    """Number of words of a text column; null counts 0."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def fold(doc_id, n: int):
    """The contract's fold of a document: crc32 of its id as text, modulo n (null id: 0)."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % n, F.lit(0))
