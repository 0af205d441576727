"""Weakly connected components of an edge table that no single machine need hold."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the session names it; only a
    session that names none (tests, one machine) gets a temporary one."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            root = held.get()
        elif spark.sparkContext.master.split("[")[0] != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        else:
            root = "file://" + tempfile.mkdtemp(prefix="shared-")
            spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


#: For rows of megabytes. The Parquet writer looks at its size after 100 rows only, and the
#: reader decodes a row group's next 4,096 rows at once: here a group ends after some MB.
LARGE_ROWS = {"parquet.block.size": str(8 << 20), "parquet.page.size.row.check.min": "1", "parquet.page.size.row.check.max": "1"}


def staged(df: DataFrame, name: str = "stage", options: dict[str, str] | None = None) -> DataFrame:
    """Write `df` as a table in the shared folder and read it back: lineage ends here,
    and the loss of an executor costs nothing that was written."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.options(compression="zstd", **(options or {})).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_at = path
    return out


def staged_count(df: DataFrame, name: str = "stage") -> tuple[DataFrame, int]:
    """As `staged`, with the number of rows, counted while they are written."""
    seen = Observation()
    out = staged(df.observe(seen, F.count(F.lit(1)).alias("n")), name)
    return out, int(seen.get["n"])


def discard(df: DataFrame) -> None:
    """Delete the files of a table that `staged` wrote and nobody reads any more."""
    path = getattr(df, "_staged_at", None)
    if path:
        spark = df.sparkSession
        at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def weak_components(edges: DataFrame, u: str = "u", v: str = "v", max_rounds: int = 60) -> DataFrame:
    """(u, v) -> (node, component): the smallest id of its component for every node of an edge.

    Stars are contracted in turn: every node hands its larger neighbours, then its
    smaller ones, to the least of its neighbourhood. Each half round is one
    aggregate with partial sums and one join back, which adaptive execution splits
    where a node has very many neighbours. Rounds grow with the logarithm of the
    longest chain. Self-loops and repeated edges do no harm; nulls are ignored.
    """
    a, b = F.greatest(u, v), F.least(u, v)
    now = staged(edges.filter(F.col(u).isNotNull() & F.col(v).isNotNull()).select(a.alias("hi"), b.alias("lo")).distinct(), "cc")
    isolated = now.filter("hi = lo").select(F.col("hi").alias("node"))
    now = now.filter("hi <> lo")

    def mark(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count(F.lit(1)), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first())

    state = mark(now)
    for _ in range(max_rounds):
        both = now.selectExpr("hi n", "lo m").unionByName(now.selectExpr("lo n", "hi m"))
        least = both.groupBy("n").agg(F.least(F.min("m"), F.first("n")).alias("top"))
        large = both.filter("m > n").join(least, "n").select(F.col("m").alias("hi"), F.col("top").alias("lo"))
        large = large.filter("hi <> lo").distinct()
        small = large.groupBy("hi").agg(F.min("lo").alias("top"))
        # the least neighbour takes the others, and the node itself
        handed = large.join(small, "hi").filter("lo <> top").select(F.col("lo").alias("hi"), F.col("top").alias("lo"))
        new = staged(handed.unionByName(small.withColumnRenamed("top", "lo")).distinct(), "cc")
        discard(now)
        now, last = new, state
        state = mark(now)
        if state == last:
            break
    else:
        raise RuntimeError(f"components have not settled after {max_rounds} rounds")
    labels = now.selectExpr("hi node", "lo component")
    roots = labels.select("component").distinct().selectExpr("component node", "component")
    alone = isolated.join(labels.select("node").unionByName(roots.select("node")), "node", "left_anti")
    return labels.unionByName(roots).unionByName(alone.selectExpr("node", "node component"))


#: Rows of steps that a task contracts at once.
FOREST_ROWS = 2_000_000


def _roots(u: np.ndarray, v: np.ndarray, n: int) -> np.ndarray:
    """The least number of its component for each of n nodes: every root with an edge to a
    lower root is hung below it, until no edge joins two roots."""
    root = np.arange(n)
    while True:
        a, b = root[u], root[v]
        apart = a != b
        if not apart.any():
            return root
        u, v, a, b = u[apart], v[apart], a[apart], b[apart]
        np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
        while (up := root[root]).tobytes() != root.tobytes():
            root = up


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(path_id, node), sorted by path -> (u, v): each node with the least one that this stretch of
    rows joins it with. A stretch begins with the last row of the one before."""
    held: list[pa.RecordBatch] = []

    def contracted() -> pa.RecordBatch:
        path = np.concatenate([b.column(0).to_numpy() for b in held])
        nodes = pa.concat_arrays([b.column(1) for b in held])
        names = nodes.unique()
        names = names.take(pc.sort_indices(names))
        code = pc.index_in(nodes, names).to_numpy()
        same = path[1:] == path[:-1]
        root = _roots(code[:-1][same], code[1:][same], len(names))
        return pa.RecordBatch.from_arrays([names.take(pa.array(root)), names], names=["u", "v"])

    for batch in batches:
        if batch.num_rows:
            held.append(batch)
        if sum(b.num_rows for b in held) >= FOREST_ROWS:
            yield contracted()
            held[:] = [held[-1].slice(held[-1].num_rows - 1)]
    if held:
        yield contracted()


def node_components(steps: DataFrame) -> DataFrame:
    """Steps -> (node, component): the weak component of every node. Neighbouring paths are
    contracted where they lie before any edge is moved."""
    node = steps.schema["node"].dataType.simpleString()
    rows = steps.select("path_id", "node").repartitionByRange("path_id").sortWithinPartitions("path_id")
    return weak_components(rows.mapInArrow(_forest, f"u {node}, v {node}"))


def _settled(spread, start: DataFrame, name: str) -> DataFrame:
    """The fixed point of (node, value) under a function that only lowers values: until a
    round changes no row. `spread` gives (node, value) proposals."""
    now, changed = staged(start, name), 1
    while changed:
        seen = Observation()
        best = now.unionByName(spread(now)).groupBy("node").agg(F.min("value").alias("value"))
        both = best.join(now.withColumnRenamed("value", "old"), "node")
        new = staged(both.observe(seen, F.sum((F.col("value") < F.col("old")).cast("long")).alias("n")).select("node", "value"), name)
        changed = int(seen.get["n"] or 0)
        discard(now)
        now = new
    return now


def strong_components(edges: DataFrame, u: str = "u", v: str = "v") -> DataFrame:
    """(u, v) -> (node, scc): one id, the smallest node, for every strong component.

    Nodes without an edge in or out are components of their own and are taken off first,
    again and again. Then every node takes the least id among those that reach it, as its
    colour; what reaches the node a colour is named for, within the colour, is that node's
    component. Rounds follow the longest chain; the driver sees counts only. Null ends are
    ignored, loops and repeated edges do no harm.
    """
    pairs = edges.filter(F.col(u).isNotNull() & F.col(v).isNotNull()).select(F.col(u).alias("u"), F.col(v).alias("v"))
    nodes = staged(pairs.select(F.col("u").alias("node")).unionByName(pairs.select(F.col("v").alias("node"))).distinct(), "scc")
    left, n = staged_count(pairs.filter("u <> v").distinct(), "scc")
    done: list[DataFrame] = []
    while n:
        while n:  # a node that stays has edges both ways
            stay = left.select(F.col("u").alias("node")).intersect(left.select(F.col("v").alias("node")))
            kept, m = staged_count(left.join(stay.withColumnRenamed("node", "u"), "u", "left_semi").join(stay.withColumnRenamed("node", "v"), "v", "left_semi"), "scc")
            discard(left)
            same, left, n = m == n, kept, m
            if same:
                break
        if not n:
            break
        here = left.select(F.col("u").alias("node")).distinct()
        colour = _settled(lambda now: left.join(now.withColumnRenamed("node", "u"), "u").select(F.col("v").alias("node"), "value"), here.select("node", F.col("node").alias("value")), "scc")
        of = lambda c: colour.select(F.col("node").alias(c), F.col("value").alias(f"c{c}"))
        inside = staged(left.join(of("u"), "u").join(of("v"), "v").filter("cu = cv").select("u", "v"), "scc")
        # 0: reaches the node of its colour
        back = _settled(lambda now: inside.join(now.withColumnRenamed("node", "v"), "v").select(F.col("u").alias("node"), "value"), colour.select("node", (F.col("node") != F.col("value")).cast("int").alias("value")), "scc")
        found = staged(colour.join(back.filter("value = 0").select("node"), "node", "left_semi").select("node", F.col("value").alias("scc")), "scc")
        done.append(found)
        gone = found.select("node")
        rest, n = staged_count(left.join(gone.withColumnRenamed("node", "u"), "u", "left_anti").join(gone.withColumnRenamed("node", "v"), "v", "left_anti"), "scc")
        for table in (left, colour, inside, back):
            discard(table)
        left = rest
    if not done:
        return nodes.select("node", F.col("node").alias("scc"))
    whole = done[0]
    for part in done[1:]:
        whole = whole.unionByName(part)
    return nodes.join(whole, "node", "left").select("node", F.coalesce("scc", "node").alias("scc"))
