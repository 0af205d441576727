"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.paths import hops, is_simple
from ..operators.index import build_postings, estimate_links, transition_edges
from ..operators.sequential import ENTRY_BYTES, KEY_BYTES


def index_sizes(steps: DataFrame) -> DataFrame:
    """(index, entries, logical_bytes) of the three indexes; links are counted, not built."""
    edges = transition_edges(steps)
    rows = [
        ("adjacency", edges.agg(F.count(F.lit(1)).alias("entries"), F.countDistinct("u").alias("keys"))),
        ("posting", steps.agg(F.count(F.lit(1)).alias("entries"), F.countDistinct("node").alias("keys"))),
        ("link", estimate_links(build_postings(steps)).join(steps.filter("len > 1").agg(F.countDistinct("path_id").alias("keys")))),  # one row each
    ]
    out = None
    for name, df in rows:
        one = df.select(F.lit(name).alias("index"), F.col("entries").cast("long").alias("entries"), (F.col("entries") * ENTRY_BYTES[name] + F.col("keys") * KEY_BYTES).cast("long").alias("logical_bytes"))
        out = one if out is None else out.unionByName(one)
    return out


def timed(action: Callable[[], object], label: str) -> dict:
    start = time.perf_counter()
    action()
    return {"label": label, "seconds": time.perf_counter() - start}


def path_validity(answers: DataFrame, steps: DataFrame) -> DataFrame:
    """(qid, reachable, valid): the walk starts at s, ends at t, repeats no node and takes
    stored transitions only. Answers without a walk are valid if not reachable."""
    edges = transition_edges(steps)
    taken = answers.filter("path IS NOT NULL").select("qid", F.explode(hops("path")).alias("h")).select("qid", "h.u", "h.v")
    wrong = taken.join(edges, ["u", "v"], "left_anti").select("qid").distinct().withColumn("wrong", F.lit(True))
    shape = (F.get("path", F.lit(0)) == F.col("s")) & (F.element_at("path", -1) == F.col("t")) & is_simple("path")
    valid = F.when(F.col("path").isNull(), ~F.col("reachable")).otherwise(F.col("reachable") & shape & F.col("wrong").isNull())
    return answers.join(wrong, "qid", "left").select("qid", "reachable", F.coalesce(valid, F.lit(False)).alias("valid"))


def agreement(runs: dict[str, DataFrame]) -> DataFrame:
    """(qid, methods, agree) over (qid, reachable) tables."""
    rows = None
    for name, df in runs.items():
        one = df.select("qid", F.lit(name).alias("method"), "reachable")
        rows = one if rows is None else rows.unionByName(one)
    return rows.groupBy("qid").agg(F.count(F.lit(1)).alias("methods"), (F.min(F.col("reachable").cast("int")) == F.max(F.col("reachable").cast("int"))).alias("agree"))


def answer_quality(answers: DataFrame, bfs_tree: DataFrame) -> DataFrame:
    """(qid, hops, shortest): hops of the walk beside the least number."""
    least = bfs_tree.select("qid", F.col("node").alias("t"), F.col("round").alias("shortest"))
    return answers.filter("reachable").join(least, ["qid", "t"]).select("qid", "hops", "shortest")


def query_times(run: Callable[[], DataFrame], n: int) -> dict:
    got = timed(lambda: run().count(), "batch")
    return {"seconds": got["seconds"], "ms_per_query": 1000 * got["seconds"] / max(1, n)}


def check_equivalence(queries: DataFrame, steps: DataFrame) -> DataFrame:
    """(qid, by_paths, by_edges): verdicts over the collection and over its transitions."""
    from ..operators.frontier import reach

    a = reach(queries, steps, "suffix").select("qid", F.col("reachable").alias("by_paths"))
    return a.join(reach(queries, steps, "edge_bfs").select("qid", F.col("reachable").alias("by_edges")), "qid")
