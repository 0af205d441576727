"""Indexes of a path collection: transitions, posting lists, link lists."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Posting entries of one node in one chunk of the link join; longer lists are salted.
HUB = 20_000


def transition_edges(steps: DataFrame, keep_multiplicity: bool = False) -> DataFrame:
    """Direct transitions (u, v), distinct; or with their number."""
    pairs = steps.select(F.col("node").alias("u"), F.lead("node").over(Window.partitionBy("path_id").orderBy("pos")).alias("v")).filter(F.col("v").isNotNull())
    if keep_multiplicity:
        return pairs.groupBy("u", "v").agg(F.count(F.lit(1)).alias("multiplicity"))
    return pairs.distinct()


def adjacency(edges: DataFrame) -> DataFrame:
    """(u, nbrs): neighbours in ascending order."""
    return edges.groupBy("u").agg(F.sort_array(F.collect_set("v")).alias("nbrs"))


def build_postings(steps: DataFrame) -> DataFrame:
    """Long posting index (node, path_id, pos, len): clustered by node when it is written."""
    return steps.select("node", "path_id", "pos", "len")


def pack_postings(postings: DataFrame) -> DataFrame:
    """(node, entries): one list a node, by path id."""
    entry = F.struct("path_id", "pos", "len")
    return postings.groupBy("node").agg(F.sort_array(F.collect_list(entry)).alias("entries"))


def lookup(postings: DataFrame, nodes: DataFrame) -> DataFrame:
    """Posting lists of the nodes of a one-column table."""
    return postings.join(nodes.select(F.col(nodes.columns[0]).alias("node")).distinct(), "node")


def first_common_path(pairs: DataFrame, postings: DataFrame) -> DataFrame:
    """(s, t) -> with (path_id, pos_s, pos_t): the smallest path with s before t.
    Pairs without one give no row."""
    a = postings.select(F.col("node").alias("s"), "path_id", F.col("pos").alias("pos_s"))
    b = postings.select(F.col("node").alias("t"), "path_id", F.col("pos").alias("pos_t"))
    both = pairs.select("s", "t").distinct().join(a, "s").join(b, ["t", "path_id"]).filter("pos_s < pos_t")
    best = both.groupBy("s", "t").agg(F.min(F.struct("path_id", "pos_s", "pos_t")).alias("x"))
    return best.select("s", "t", "x.path_id", "x.pos_s", "x.pos_t")


def build_links(postings: DataFrame, chunk: int = HUB) -> DataFrame:
    """Link entries (src_path, dst_path, link, pos_src, pos_dst): two paths share a node
    that is not first in the source and not last in the destination.

    A node's source entries are dealt to chunks by a salt and meet every destination
    entry, so a hub is split over tasks; what comes out is the index itself, whose
    size `estimate_links` tells beforehand.
    """
    return links_across(postings, postings, chunk).filter("src_path <> dst_path")


def links_across(sources: DataFrame, targets: DataFrame, chunk: int = HUB) -> DataFrame:
    """Link entries from the paths of one posting table to those of another, with the
    source entries of a hub dealt to chunks."""
    salts = sources.groupBy("node").agg(F.ceil(F.count(F.lit(1)) / chunk).cast("int").alias("salts"))
    src = sources.filter("pos > 1").join(salts, "node").select("node", F.pmod(F.xxhash64("path_id"), F.col("salts")).cast("int").alias("salt"), F.col("path_id").alias("src_path"), F.col("pos").alias("pos_src"))
    dst = targets.filter("pos < len").join(salts, "node").select("node", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"), F.col("path_id").alias("dst_path"), F.col("pos").alias("pos_dst"))
    return src.join(dst, ["node", "salt"]).select("src_path", "dst_path", F.col("node").alias("link"), "pos_src", "pos_dst")


def pack_links(links: DataFrame) -> DataFrame:
    """(src_path, entries): by destination, then by position in the source."""
    return links.groupBy("src_path").agg(F.sort_array(F.collect_list(F.struct("dst_path", "pos_src", "link", "pos_dst"))).alias("entries"))


def link_graph(links: DataFrame) -> DataFrame:
    """(src_path, dst_path, links): the labels of all edges between two paths together."""
    return links.groupBy("src_path", "dst_path").agg(F.sort_array(F.collect_set("link")).alias("links"))


def prune_links(links: DataFrame) -> DataFrame:
    """Entries that no other of the same two paths beats with a later source position
    and an earlier or equal destination position; reach answers stay the same."""
    later = Window.partitionBy("src_path", "dst_path").orderBy(F.desc("pos_src"), "pos_dst").rowsBetween(Window.unboundedPreceding, -1)
    return links.withColumn("best", F.min("pos_dst").over(later)).filter("best IS NULL OR pos_dst < best").drop("best")


def estimate_links(postings: DataFrame) -> DataFrame:
    """One row: the exact number of link entries, from one aggregate over the nodes."""
    ok_src, ok_dst = (F.col("pos") > 1).cast("long"), (F.col("pos") < F.col("len")).cast("long")
    per = postings.groupBy("node").agg(F.sum(ok_src).alias("a"), F.sum(ok_dst).alias("b"), F.sum(ok_src * ok_dst).alias("c"))
    return per.agg(F.coalesce(F.sum(F.col("a") * F.col("b") - F.col("c")), F.lit(0)).cast("long").alias("entries"))


def degrees(edges: DataFrame) -> DataFrame:
    both = edges.select(F.col("u").alias("node"), F.lit(1).alias("o"), F.lit(0).alias("i")).unionByName(edges.select(F.col("v").alias("node"), F.lit(0).alias("o"), F.lit(1).alias("i")))
    return both.groupBy("node").agg(F.sum("o").alias("out_degree"), F.sum("i").alias("in_degree"))


def save_index(df: DataFrame, path: str, key: str, parts: int = 0) -> None:
    """Write an index clustered and sorted by its key, with a Bloom filter on it, so a
    lookup reads the row groups of its nodes only."""
    dealt = df.repartition(parts, key) if parts else df.repartition(key)
    dealt.sortWithinPartitions(key, *[c for c in df.columns if c != key]).write.option(f"parquet.bloom.filter.enabled#{key}", "true").mode("overwrite").parquet(path)


def virtual_link_check(queries: DataFrame, steps: DataFrame) -> DataFrame:
    """qid of the pairs that one switch of path joins: a node behind s on some path stands
    before t on some path. The quadratic link index is not needed."""
    s_at = steps.join(queries.select("qid", F.col("s").alias("node")), "node").select("qid", "path_id", F.col("pos").alias("at"))
    t_at = steps.join(queries.select("qid", F.col("t").alias("node")), "node").select("qid", "path_id", F.col("pos").alias("at"))
    behind = steps.join(s_at, "path_id").filter("pos > at").select("qid", "node").distinct()
    before = steps.join(t_at, "path_id").filter("pos < at").select("qid", "node").distinct()
    return behind.join(before, ["qid", "node"]).select("qid").distinct()


def without_paths(entries: DataFrame, removed: DataFrame, key: str = "path_id") -> DataFrame:
    """Postings (or links, by `key`) of the paths that have not been removed."""
    return entries.join(removed.select(F.col(removed.columns[0]).alias(key)).distinct(), key, "left_anti").select(*entries.columns)
