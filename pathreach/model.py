"""The data model: paths as rows, steps as rows, and the policies for repeated nodes.

A path is an ordered list of distinct nodes with positions from 1. Steps
(path_id, pos, node, len) are the working form: joinable and splittable, so a long
path or a node on very many paths is never one row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

POLICIES = ("first", "split", "erase", "reject")


def build_steps(rows: DataFrame, path_key: str, node_key: str, order_by: list[str], on_repeat: str = "first") -> DataFrame:
    """Raw occurrences -> (path_id, pos, node, len).

    on_repeat: "first" keeps a node's first occurrence; "split" starts a new path at
    the node before a repeat, so that exactly the raw transitions remain; "erase" cuts
    the loop between two occurrences; "reject" fails if a node repeats. Rows without
    a node are dropped first.
    """
    if on_repeat not in POLICIES:
        raise ValueError(f"on_repeat is one of {POLICIES}")
    named = rows.select(F.col(path_key).cast("long").alias("path_id"), F.col(node_key).alias("node"), F.struct(*order_by).alias("ord")).filter(F.col("node").isNotNull())
    if on_repeat == "first":
        once = named.groupBy("path_id", "node").agg(F.min("ord").alias("ord"))
        return _numbered(once)
    if on_repeat == "reject":
        bad = named.groupBy("path_id", "node").count().filter("count > 1").select("path_id").distinct().limit(5).collect()
        if bad:
            raise ValueError(f"repeated nodes in paths {[r[0] for r in bad]}")
        return _numbered(named)
    lists = named.groupBy("path_id").agg(F.transform(F.sort_array(F.collect_list(F.struct("ord", "node"))), lambda x: x["node"]).alias("nodes"))
    if on_repeat == "erase":
        from .functions.paths import erase_loops

        return steps_of(lists.select("path_id", erase_loops("nodes").alias("nodes")))
    pieces = lists.select("path_id", _split_at_repeats("nodes").alias("pieces"))
    numbered = pieces.select("path_id", F.posexplode("pieces").alias("i", "nodes"))
    return steps_of(numbered.select((F.col("path_id") * 1000 + F.col("i")).alias("path_id"), "nodes"))


def _split_at_repeats(col: str):
    """Array of pieces without repeats; each begins with the last node of the one before."""
    node = F.col(col)
    start = F.struct(F.slice(node, 1, 0).alias("now"), F.array(F.slice(node, 1, 0)).alias("done"))

    def step(acc, x):
        now, done = acc["now"], acc["done"]
        same = (F.size(now) > 0) & (F.element_at(now, -1) == x)
        again = F.array_contains(now, x)
        cut = F.struct(F.array(F.element_at(now, -1), x).alias("now"), F.concat(done, F.array(now)).alias("done"))
        grow = F.struct(F.concat(now, F.array(x)).alias("now"), done.alias("done"))
        return F.when(F.coalesce(same, F.lit(False)), acc).when(again, cut).otherwise(grow)

    return F.aggregate(node, start, step, lambda acc: F.filter(F.concat(acc["done"], F.array(acc["now"])), lambda p: F.size(p) > 0))


def _numbered(rows: DataFrame) -> DataFrame:
    of_path = Window.partitionBy("path_id")
    return rows.select("path_id", F.row_number().over(of_path.orderBy("ord")).alias("pos"), "node", F.count(F.lit(1)).over(of_path).cast("int").alias("len"))


def paths_of(steps: DataFrame) -> DataFrame:
    """Steps -> (path_id, nodes, len)."""
    return steps.groupBy("path_id").agg(F.transform(F.sort_array(F.collect_list(F.struct("pos", "node"))), lambda x: x["node"]).alias("nodes"), F.first("len").alias("len"))


def steps_of(paths: DataFrame) -> DataFrame:
    """(path_id, nodes) -> steps."""
    return paths.select("path_id", F.posexplode("nodes").alias("p", "node"), F.size("nodes").alias("len")).select(F.col("path_id").cast("long").alias("path_id"), (F.col("p") + 1).alias("pos"), "node", "len")


def validate_steps(steps: DataFrame) -> DataFrame:
    """(path_id, problem) of paths that break the model; empty if all is well."""
    per = steps.groupBy("path_id").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("node").alias("d"), F.max("pos").alias("hi"), F.min("pos").alias("lo"), F.max("len").alias("len"))
    problem = F.when(F.col("d") < F.col("n"), "repeated node").when((F.col("lo") != 1) | (F.col("hi") != F.col("n")), "gap in positions").when(F.col("len") != F.col("n"), "wrong length")
    return per.withColumn("problem", problem).filter("problem IS NOT NULL").select("path_id", "problem")


def collection_stats(steps: DataFrame) -> DataFrame:
    """Paths, nodes, occurrences, longest path, most frequent node's count."""
    df = steps.groupBy("node").agg(F.count(F.lit(1)).alias("df")).agg(F.count(F.lit(1)).alias("nodes"), F.max("df").alias("max_df"))
    # lengths sit on every step: first steps stand for paths
    paths = steps.agg(F.sum((F.col("pos") == 1).cast("long")).alias("paths"), F.count(F.lit(1)).alias("occurrences"), F.max("len").alias("max_len"))
    return paths.join(F.broadcast(df)).select("paths", "nodes", "occurrences", "max_len", "max_df")  # one row each
