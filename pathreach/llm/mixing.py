"""Mixing sources to target weights by Pareto order sampling.

Every source gets a target in words. A document's expected number of copies is
its source's target over its size (scaled by an importance, if one is given). The
integer part is certain; the rest, lambda, is an inclusion probability. Documents
are ranked by random odds over inclusion odds, and the smallest ranks are taken
as long as they fit in the words of the source's fractional part; one more document,
of the size nearest to the gap that is left, closes it. So the sample has a fixed
size in words and not one that varies by chance.

Only DataFrame functions are used. The prefix of the ranking is found by radix
selection (two rounds of 4096 bins per source, then a window over one bin), so a
source that holds a third of all rows never meets in one task.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import staged, table, words

BINS = 4096
#: Sources up to here are broadcast; beyond, the join is left to the planner.
BROADCAST_SOURCES = 50_000


def source_targets(sizes: DataFrame, weights: Sequence[float], total_share: float, max_repeat: float) -> DataFrame:
    """(source, source_size) -> with weight, target.

    Sources in code-point order (null last) take the weights in turn. The total
    is `total_share` of all words; a target stops at `max_repeat` times its
    source's size and what is left is shared again by weight. The fixed point is
    found in closed form: sources saturate in the order of cap over weight.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    by_fill = Window.orderBy("fill", F.col("source").asc_nulls_last())
    before = by_fill.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    names = F.array(*[F.lit(float(w)) for w in weights])
    ranked = (
        sizes.withColumn("weight", F.get(names, (F.row_number().over(by_name) - 1) % len(weights)))
        .withColumn("cap", max_repeat * F.col("source_size"))
        .withColumn("fill", F.col("cap") / F.col("weight"))
        .withColumn("total", total_share * F.sum("source_size").over(everything))
        .withColumn("all_weight", F.sum("weight").over(everything))
        .withColumn("left", F.col("total") - F.coalesce(F.sum("cap").over(before), F.lit(0.0)))
        .withColumn("left_weight", F.col("all_weight") - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
        .withColumn("level", F.col("left") / F.col("left_weight"))
        .withColumn("full", F.col("level") >= F.col("fill"))
        .withColumn("water", F.max(F.when(~F.col("full"), F.col("level"))).over(everything))
    )
    target = F.when(F.col("full") | F.col("water").isNull(), F.col("cap")).otherwise(F.col("weight") * F.col("water"))
    return ranked.select("source", "source_size", "weight", F.least(target, F.col("cap")).alias("target"))


def _with_sources(rows: DataFrame, sources: DataFrame, small: bool) -> DataFrame:
    right = sources.withColumnRenamed("source", "_source")
    return rows.join(F.broadcast(right) if small else right, F.col("source").eqNullSafe(F.col("_source")), "left").drop("_source")


def _crossing(rows: DataFrame, bin_name: str, need: str) -> DataFrame:
    """Per source: the bin in which the running words reach `need`, and what is needed in it."""
    running = Window.partitionBy("source").orderBy(bin_name)
    cells = rows.groupBy("source", bin_name).agg(F.sum("size").alias("w"), F.first(need).alias("need"))
    cum = cells.withColumn("cum", F.sum("w").over(running))
    hit = cum.filter(F.col("cum") >= F.col("need")).groupBy("source").agg(F.min_by(F.struct(bin_name, (F.col("need") - F.col("cum") + F.col("w")).alias("rest")), bin_name).alias("x"))
    return hit.select("source", F.col(f"x.{bin_name}").alias(f"{bin_name}_x"), F.col("x.rest").alias(f"{bin_name}_need"))


def mix(
    docs: DataFrame,
    *,
    weights: Sequence[float] = (5, 2, 1),
    total_share: float = 1.0,
    max_repeat: float = 3.0,
    seed: int = 17,
    importance: Column | None = None,
) -> DataFrame:
    """Documents -> (doc_id, size, source_size, target, taken, source, copies), one row each.

    `copies` whole copies of a document are taken, `taken = copies * size`. No
    document gets more than ceil(max_repeat) copies. Draws depend on doc_id, size
    and seed; equal ones are told apart by the row's place in the input, so reruns agree. With `importance` (a positive number per
    document) expected copies are proportional to it; what the cap cuts off is not
    shared again.

    Null text or a text without words has size 0 and takes 0 words. A null source
    is a source of its own, last in order. Null ids and repeated rows are
    documents like others; equal ranks are ordered by id and size. Extra columns
    are not read. An empty table gives an empty result.
    """
    weight = F.lit(1.0) if importance is None else F.greatest(F.coalesce(importance.cast("double"), F.lit(0.0)), F.lit(0.0))
    slim = staged(docs.select("doc_id", "source", words(F.col("text")).alias("size"), weight.alias("imp"), F.monotonically_increasing_id().alias("row")), "mix")
    return _mix(slim, weights, total_share, max_repeat, seed).select("doc_id", "size", "source_size", "target", "taken", "source", "copies")


def _mix(slim: DataFrame, weights: Sequence[float], total_share: float, max_repeat: float, seed: int) -> DataFrame:
    sizes = slim.groupBy("source").agg(F.sum("size").alias("source_size"), F.sum(F.col("size") * F.col("imp")).alias("mass"))
    targets = source_targets(sizes.drop("mass"), weights, total_share, max_repeat)
    per_source = staged(
        targets.join(sizes.select(F.col("source").alias("_s"), "mass"), F.col("source").eqNullSafe(F.col("_s"))).drop("_s"), "mix-sources"
    )
    small = per_source.count() <= BROADCAST_SOURCES

    u = (F.shiftrightunsigned(F.xxhash64(F.lit(seed), "doc_id", "size"), 12).cast("double") + 0.5) / float(2**52)
    expected = F.least(F.lit(float(max_repeat)), F.when(F.col("mass") > 0, F.col("target") / F.col("mass") * F.col("imp")).otherwise(0.0))
    rows = (
        _with_sources(slim, per_source, small)
        .withColumn("expected", expected)
        # a float just below an integer counts as that integer
        .withColumn("whole", F.floor(F.col("expected") + 1e-9))
        .withColumn("lam", F.least(F.greatest(F.col("expected") - F.col("whole"), F.lit(0.0)), F.lit(1 - 1e-12)))
        .withColumn("u", u)
    )
    need = rows.groupBy("source").agg(F.sum(F.col("lam") * F.col("size")).alias("need"), F.sum("lam").alias("lam_sum"), F.count(F.lit(1)).alias("n"))
    # tables of one row a source are written, lest each step's plan hold all steps before it twice
    need = staged(need.select("source", "need", (F.col("lam_sum") / F.col("n")).alias("mean")), "mix-need")
    rows = _with_sources(rows, need, small)
    # random odds over inclusion odds; the source's mean odds only spread the ranks evenly over (0, 1)
    odds = (F.col("u") / (1 - F.col("u"))) / (F.col("lam") / (1 - F.col("lam"))) * (F.col("mean") / (1 - F.col("mean")))
    live = (F.col("lam") > 0) & (F.col("size") > 0)
    rows = (
        rows.withColumn("rank", F.when(live, odds / (1 + odds)))
        .withColumn("b1", F.least(F.floor(F.col("rank") * BINS), F.lit(BINS - 1)))
        .withColumn("b2", F.floor(F.col("rank") * BINS * BINS) % BINS)
        .withColumn("b3", F.pmod(F.xxhash64(F.lit(seed + 1), "row"), F.lit(BINS)))
    )
    first = staged(_crossing(rows.filter(live), "b1", "need"), "mix-bins")
    rows = _with_sources(rows, first, small)
    second = staged(_crossing(rows.filter(live & (F.col("b1") == F.col("b1_x"))), "b2", "b1_need"), "mix-bins")
    rows = _with_sources(rows, second, small)

    third = staged(_crossing(rows.filter(live & (F.col("b1") == F.col("b1_x")) & (F.col("b2") == F.col("b2_x"))), "b3", "b2_need"), "mix-bins")
    rows = _with_sources(rows, third, small)

    levels = ("b1", "b2", "b3")
    at_edge, inside = F.lit(True), F.lit(True)
    for b in reversed(levels):  # before the line at some level: all levels above are at it
        here = F.col(b) == F.col(f"{b}_x")
        at_edge = here & at_edge
        inside = F.col(f"{b}_x").isNull() | (F.col(b) < F.col(f"{b}_x")) | (here & (F.lit(False) if b == "b3" else inside))
    at_edge, inside = F.coalesce(live & at_edge, F.lit(False)), live & inside
    order = Window.partitionBy("source").orderBy("rank", "doc_id", "size", "row").rowsBetween(Window.unboundedPreceding, 0)
    cum = F.sum("size").over(order)
    edge = rows.filter(at_edge).withColumn("cum", cum).withColumn("extra", (F.col("cum") <= F.col("b3_need")).cast("long")).drop("cum")
    rest = rows.filter(~at_edge).withColumn("extra", F.coalesce(inside, F.lit(False)).cast("long"))
    keep = ["row", "doc_id", "source", "size", "source_size", "target", "need", "whole", "rank", "extra"]
    chosen = staged(rest.unionByName(edge).select(*keep), "mix-chosen")
    # the ranking stops short of the line; the document whose size is nearest to the gap closes it
    gaps = chosen.groupBy("source").agg((F.first("need") - F.sum(F.col("extra") * F.col("size"))).alias("gap"))
    open_rows = _with_sources(chosen.filter("extra = 0 AND rank IS NOT NULL"), gaps, small).withColumn("miss", F.abs(F.col("gap") - F.col("size")))
    last = open_rows.filter("miss < gap").groupBy("source").agg(F.min_by("row", F.struct("miss", "rank", "doc_id", "row")).alias("last_row"))
    out = _with_sources(chosen, last, small)
    closes = F.coalesce(F.col("row") == F.col("last_row"), F.lit(False)).cast("long")
    out = out.withColumn("copies", F.col("whole").cast("long") + F.col("extra") + closes)
    return out.withColumn("taken", F.col("copies") * F.col("size"))


def mixed(docs: DataFrame, *, weights: Sequence[float] = (5, 2, 1), total_share: float = 1.0, max_repeat: float = 3.0, seed: int = 17) -> DataFrame:
    """The mix itself: every row of `docs`, all columns, as many times as it is taken.

    Rows without words are not taken. The other cases are as in `mix`; columns may have
    any names.
    """
    numbered = staged(docs.select(F.struct("*").alias("d"), F.monotonically_increasing_id().alias("row")), "mix-rows")
    slim = staged(numbered.select(F.col("d.doc_id").alias("doc_id"), F.col("d.source").alias("source"), words(F.col("d.text")).alias("size"), F.lit(1.0).alias("imp"), "row"), "mix")
    took = _mix(slim, weights, total_share, max_repeat, seed).filter("taken > 0").select("row", "copies")
    out = numbered.join(took, "row").select("d", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    return out.select("d.*")


def op1_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents"))
