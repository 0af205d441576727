"""Experiment workloads: query pairs, parameter sweeps, update splits, a generator."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..components import staged
from ..model import build_steps
from ..sources.tables import load_table

#: Settings of each sweep, in the order of the reports.
SWEEPS = {"paths": [1, 2, 10], "length": [1, 3, 7], "nodes": [10, 4, 2, 1], "zipf": [0.0, 0.3, 0.6, 0.8]}
UPDATE_PERCENT = (1, 5, 10)


def query_pairs(steps: DataFrame, n: int) -> DataFrame:
    """(qid, s, t): fixed pseudo-random pairs of node ranks."""
    spark = steps.sparkSession
    # ranks by range partitions: one offset per partition, no single-task sort of all nodes
    nodes = steps.select("node").distinct()
    count = nodes.count()
    pairs = spark.range(n).select(F.col("id").alias("qid"), F.pmod(F.col("id") * 7919 + 13, F.lit(max(1, count))).alias("rs"), F.pmod(F.col("id") * 104729 + 7, F.lit(max(1, count))).alias("rt"))
    placed = nodes.repartitionByRange("node").sortWithinPartitions("node").select("node", F.monotonically_increasing_id().alias("m"))
    part, place = F.shiftright("m", 33), F.col("m").bitwiseAND(F.lit((1 << 33) - 1))
    placed = placed.select("node", part.alias("part"), place.alias("place"))
    sizes = placed.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    starts = sizes.select("part", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("start"))
    ranked = placed.join(F.broadcast(starts), "part").select("node", (F.col("start") + F.col("place")).alias("rank"))  # one row a partition
    s = ranked.select(F.col("rank").alias("rs"), F.col("node").alias("s"))
    t = ranked.select(F.col("rank").alias("rt"), F.col("node").alias("t"))
    return pairs.join(s, "rs").join(t, "rt").select("qid", "s", "t")


def pairs_of(spark: SparkSession, names: pa.Array, n: int) -> DataFrame:
    """The pairs of `query_pairs`, from the sorted nodes of a snapshot."""
    count, qid = len(names), np.arange(n if len(names) else 0)
    s, t = (names.take(pa.array((qid * a + b) % max(1, count))) for a, b in ((7919, 13), (104729, 7)))
    return spark.createDataFrame(pa.table({"qid": qid, "s": s, "t": t}))


def skewed_node(part: str, supp: str, line: str, n: int, z: float):
    """A node number whose frequency follows an inverse power law of order z (z < 1)."""
    u = (F.pmod(F.col(part) * 2654435761 + F.col(supp) * 40503 + F.col(line) * 97, F.lit(1 << 32)) + 1) / float(1 << 32)
    return F.ceil(F.lit(float(n)) * F.pow(u, F.lit(1 / (1 - z)))).cast("long")


def sweep(axis: str, spark: SparkSession, sf_dir: str) -> list[tuple[float, DataFrame]]:
    """[(setting, steps)] of one parameter, the others as they are."""
    lines = load_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_shipdate"])
    order = ["l_linenumber", "l_shipdate", "l_partkey", "l_suppkey"]
    out = []
    if axis == "paths":  # the steps are built once
        most = build_steps(lines.filter(F.col("l_orderkey") % 10 < max(SWEEPS[axis])), "l_orderkey", "l_partkey", order)
        most = staged(most, "sweep")
        return [(x, most.filter(F.col("path_id") % 10 < x)) for x in SWEEPS[axis]]
    n_parts = load_table(spark, sf_dir, "part", ["p_partkey"]).count() if axis in ("nodes", "zipf") else 0
    for x in SWEEPS[axis]:
        rows, key, node, by = lines, "l_orderkey", "l_partkey", order
        if axis == "length":
            rows, key, by = lines.withColumn("g", F.floor(F.col("l_orderkey") / x)), "g", ["l_orderkey", *order]
        elif axis == "nodes":
            rows, node = lines.withColumn("n", F.col("l_partkey") % max(1, n_parts // x)), "n"
        else:
            rows, node = lines.withColumn("n", skewed_node("l_partkey", "l_suppkey", "l_linenumber", n_parts, x)), "n"
        # dealt by path once: neither the aggregate nor the window nor a sort by path moves rows again
        out.append((x, build_steps(rows.select(key, node, *by).repartitionByRange(F.col(key).asc_nulls_last()), key, node, by)))
    return out


def sample_paths(steps: DataFrame, share: float) -> DataFrame:
    """Whole paths, drawn by a hash of their id (about `share` of them)."""
    return steps.filter(F.pmod(F.col("path_id") * 2654435761, F.lit(1 << 32)) < int(share * (1 << 32)))


def update_split(steps: DataFrame, percent: int) -> tuple[DataFrame, DataFrame]:
    """(base, new): paths by their id modulo 100."""
    mod = F.pmod(F.col("path_id"), F.lit(100))
    return steps.filter(mod >= percent), steps.filter(mod < percent)


def generate_paths(spark: SparkSession, n_paths: int = 100_000, avg_len: int = 10, n_nodes: int = 100_000, zipf: float = 0.6, seed: int = 1) -> DataFrame:
    """Synthetic steps: lengths uniform from 1 to 2 avg_len - 1, node frequencies by a power law."""
    h = lambda *c: F.pmod(F.xxhash64(F.lit(seed), *c), F.lit(1 << 32))
    lengths = spark.range(n_paths).select(F.col("id").alias("path_id"), (1 + h(F.col("id"), F.lit(-1)) % (2 * avg_len - 1)).cast("int").alias("n"))
    # over-drawn by half, so that dropping repeats leaves enough
    drawn = lengths.select("path_id", "n", F.explode(F.sequence(F.lit(1), (F.col("n") * 1.5 + 2).cast("int"))).alias("o"))
    u = (h(F.col("path_id"), F.col("o")) + 1) / float(1 << 32)
    rows = drawn.select("path_id", "n", "o", F.ceil(F.lit(float(n_nodes)) * F.pow(u, F.lit(1 / (1 - zipf)))).cast("long").alias("node"))
    once = rows.groupBy("path_id", "node").agg(F.min("o").alias("o"), F.first("n").alias("n"))
    ranked = once.withColumn("r", F.row_number().over(Window.partitionBy("path_id").orderBy("o"))).filter("r <= n")
    return build_steps(ranked, "path_id", "node", ["o"])
