"""What the path searches are compared with: closures, labellings, SQL recursion.

The edge searches are methods of the two engines ("edge_dfs", "edge_bfs"). Hub and interval
labels are made on the driver for graphs that a machine holds; they check the size first. Hub
labels of larger ones are made by weak components and refuse a component of that size, interval labels give way to `level_labels`, which has no bound.
"""

from __future__ import annotations

from array import array
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..components import discard, staged, strong_components, weak_components

#: Hub labels: edges of a component, which one task labels, and of a graph that the driver does.
MAX_LABEL_EDGES = 5_000_000
DRIVER_LABEL_EDGES = 500_000
#: Edges of small components that a task labels together.
TASK_EDGES = 100_000
#: Interval labels hold some 30 bytes an edge in the driver.
MAX_INTERVAL_EDGES = 10_000_000


def transitive_closure(edges: DataFrame, max_rows: int = 5_000_000) -> DataFrame:
    """All (u, v) with v reachable from u by one transition or more; semi-naive rounds.

    A closure is quadratic in general: beyond `max_rows` it fails, it is never cut.
    """
    base = staged(edges.select("u", "v").distinct(), "closure")
    parts, new = [base], base
    total = base.count()
    while True:
        reached = parts[0]
        for p in parts[1:]:
            reached = reached.unionByName(p)
        step = new.select("u", F.col("v").alias("m")).join(base.select(F.col("u").alias("m"), "v"), "m").select("u", "v").distinct()
        new = staged(step.join(reached, ["u", "v"], "left_anti"), "closure")
        n = new.count()
        if not n:
            discard(new)
            return reached
        total += n
        if total > max_rows:
            raise RuntimeError(f"the closure has more than {max_rows} rows")
        parts.append(new)


def _hub_labels(u: pa.Array, v: pa.Array) -> pa.Table:
    """Labels of one graph, which may fall into parts: flat arrays of neighbours, and a list of
    hubs a node and side."""
    names = pa.concat_arrays([u, v]).unique()
    names = names.take(pc.sort_indices(names))
    n, ends = len(names), [pc.index_in(x, names).to_numpy() for x in (u, v)]
    sizes = [np.bincount(x, minlength=n) for x in ends]
    around = []
    for (a, b), size in zip((ends, ends[::-1]), sizes, strict=True):
        around.append((array("i", np.concatenate(([0], np.cumsum(size))).astype(np.int32).tobytes()), array("i", b[np.lexsort((b, a))].astype(np.int32).tobytes())))
    outs, ins = [[] for _ in range(n)], [[] for _ in range(n)]
    for hub in np.argsort(-sizes[0] * np.maximum(1, sizes[1]), kind="stable").tolist():
        for (start, nbr), mine, theirs in ((around[0], outs, ins), (around[1], ins, outs)):
            known = set(mine[hub])
            theirs[hub].append(hub)
            todo = [w for w in nbr[start[hub] : start[hub + 1]] if w != hub]
            met = {hub, *todo}
            while todo:
                w = todo.pop()
                if not known.isdisjoint(theirs[w]) or (theirs[w] and theirs[w][-1] == hub):
                    continue
                theirs[w].append(hub)
                for x in nbr[start[w] : start[w + 1]]:
                    if x not in met:
                        met.add(x)
                        todo.append(x)

    def column(lists: list[list]) -> pa.Array:
        size = np.fromiter(map(len, lists), np.int32, n)
        hubs = np.fromiter(chain.from_iterable(map(sorted, lists)), np.int32, size.sum())
        return pa.ListArray.from_arrays(np.concatenate(([0], np.cumsum(size))).astype(np.int32), names.take(pa.array(hubs)))

    return pa.table({"node": names, "outs": column(outs), "ins": column(ins)})


def hub_labels(edges: DataFrame) -> DataFrame:
    """(node, outs, ins): u reaches v if outs(u) and ins(v) meet. Hubs in order of degree,
    each wave pruned where earlier hubs answer already. Larger graphs are labelled by tasks,
    a weak component by one of them, which gives the same labels."""
    spark, node = edges.sparkSession, edges.schema["u"].dataType.simpleString()
    schema = f"node {node}, outs array<{node}>, ins array<{node}>"
    few = min(DRIVER_LABEL_EDGES, MAX_LABEL_EDGES)
    if edges.limit(few + 1).count() <= few:
        got = edges.select("u", "v").toArrow()
        return spark.createDataFrame(_hub_labels(*(c.combine_chunks() for c in got.columns)), schema)
    edges = staged(edges.select("u", "v").distinct(), "labels")
    of = weak_components(edges).select(F.col("node").alias("u"), "component")
    placed = staged(edges.join(of, "u").select("component", "u", "v"), "labels")
    sizes = placed.groupBy("component").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("largest"), F.sum("n").alias("n")).first()
    if sizes.largest > MAX_LABEL_EDGES:
        raise ValueError(f"labellings are for components of up to {MAX_LABEL_EDGES} edges")
    tasks = max(spark.sparkContext.defaultParallelism, sizes.n // TASK_EDGES)

    def run(part: pa.Table) -> pa.Table:
        return _hub_labels(part["u"].combine_chunks(), part["v"].combine_chunks())

    # components are dealt by hash: very many are of one node
    out = staged(placed.groupBy(F.pmod(F.xxhash64("component"), F.lit(tasks)).alias("task")).applyInArrow(run, schema), "labels")
    discard(edges)
    discard(placed)
    return out


def reach_labels(queries: DataFrame, labels: DataFrame) -> DataFrame:
    """(qid, reachable) by hub labels; unknown nodes reach nothing."""
    a = labels.select(F.col("node").alias("s"), "outs")
    b = labels.select(F.col("node").alias("t"), "ins")
    both = queries.join(a, "s", "left").join(b, "t", "left")
    return both.select("qid", F.coalesce(F.arrays_overlap("outs", "ins"), F.lit(False)).alias("reachable"))


def _components(start: array, ends: array) -> Iterator[list[int]]:
    """Strong components of an adjacency of flat arrays in reverse topological order (an
    explicit stack)."""
    n = len(start) - 1
    index, low, at = array("i", bytes(4 * n)), array("i", bytes(4 * n)), array("i", start[:-1])  # index 0: not met
    on, held, met = bytearray(n), [], 0
    for root in range(n):
        work = [] if index[root] else [root]
        while work:
            v = work[-1]
            if not index[v]:
                met += 1
                index[v] = low[v] = met
                held.append(v)
                on[v] = 1
            i, stop = at[v], start[v + 1]
            while i < stop:
                w = ends[i]
                if not index[w]:
                    break  # and seen again when it is done
                if on[w] and low[w] < low[v]:
                    low[v] = low[w]
                i += 1
            at[v] = i
            if i < stop:
                work.append(ends[i])
                continue
            work.pop()
            if low[v] == index[v]:
                part = held[_last(held, v) :]
                del held[-len(part) :]
                for w in part:
                    on[w] = 0
                yield part


def _last(held: list[int], v: int) -> int:
    i = len(held) - 1
    while held[i] != v:
        i -= 1
    return i


def interval_labels(edges: DataFrame) -> DataFrame:
    """(node, scc, level, low, rank): u can reach v only if they share a component or
    u's level is higher and v's [low, rank] lies in u's. Made on the driver from flat arrays;
    beyond MAX_INTERVAL_EDGES edges the labels are those of `level_labels`."""
    spark, edges = edges.sparkSession, staged(edges.select("u", "v").distinct(), "labels")
    if edges.count() > MAX_INTERVAL_EDGES:
        return level_labels(edges)
    got = edges.toArrow()
    names = pc.unique(pa.chunked_array([*got.column(0).chunks, *got.column(1).chunks], got.schema.field(0).type))
    u, v = (pc.index_in(got.column(c), names).combine_chunks().to_numpy() for c in (0, 1))
    flat = lambda x: array("i", x.astype(np.int32).tobytes())
    start, ends = flat(np.concatenate(([0], np.cumsum(np.bincount(u, minlength=len(names)))))), flat(v[np.argsort(u, kind="stable")])
    of, level, low = array("i", bytes(4 * len(names))), array("i"), array("i")
    for i, part in enumerate(_components(start, ends)):  # successors come before
        for x in part:
            of[x] = i
        top, least = -1, i
        for x in part:
            for y in ends[start[x] : start[x + 1]]:
                j = of[y]
                if j != i:
                    top, least = max(top, level[j]), min(least, low[j])
        level.append(top + 1)
        low.append(least)
    of, level, low = (np.frombuffer(x, np.int32) if len(x) else np.zeros(0, np.int32) for x in (of, level, low))
    return spark.createDataFrame(pa.table({"node": names, "scc": of, "level": level[of], "low": low[of], "rank": of}))


def level_labels(edges: DataFrame) -> DataFrame:
    """Labels as `interval_labels` gives, made by joins and aggregates on graphs of any size:
    (node, scc, level, low, rank). Level is the longest way down the condensed graph, low the
    least hash among the components that can be reached (what v reaches, u reaches too, so
    u's low is not above v's); rank says nothing here."""
    of = staged(strong_components(edges), "labels")
    ends = lambda c, n: of.select(F.col("node").alias(c), F.col("scc").alias(n))
    down = staged(edges.join(ends("u", "a"), "u").join(ends("v", "b"), "v").filter("a <> b").select("a", "b").distinct(), "labels")
    now = staged(of.select("scc").distinct().select("scc", F.lit(0).alias("level"), F.xxhash64("scc").alias("low")), "labels")
    changed = 1
    while changed:  # as often as the condensed graph is deep
        seen = Observation()
        below = down.join(now.withColumnRenamed("scc", "b"), "b").groupBy("a").agg((F.max("level") + 1).alias("l"), F.min("low").alias("m")).withColumnRenamed("a", "scc")
        new = now.join(below, "scc", "left").select("scc", F.greatest("level", "l").alias("level"), F.least("low", "m").alias("low"), F.col("level").alias("was"), F.col("low").alias("before"))
        moved = F.sum(((F.col("level") != F.col("was")) | (F.col("low") != F.col("before"))).cast("long")).alias("n")
        new = staged(new.observe(seen, moved).drop("was", "before"), "labels")
        changed = int(seen.get["n"] or 0)
        discard(now)
        now = new
    return of.join(now, "scc").select("node", "scc", "level", "low", F.lit(0).alias("rank"))


def reach_intervals(queries: DataFrame, labels: DataFrame, steps: DataFrame) -> DataFrame:
    """(qid, reachable): labels refute or confirm, the posting search decides the rest."""
    from .frontier import reach

    a = labels.select(F.col("node").alias("s"), *[F.col(c).alias(f"a_{c}") for c in ("scc", "level", "low", "rank")])
    b = labels.select(F.col("node").alias("t"), *[F.col(c).alias(f"b_{c}") for c in ("scc", "level", "low", "rank")])
    both = queries.join(a, "s", "left").join(b, "t", "left")
    same = F.col("a_scc") == F.col("b_scc")
    no = F.col("a_scc").isNull() | F.col("b_scc").isNull() | (~same & ((F.col("a_level") <= F.col("b_level")) | (F.col("b_low") < F.col("a_low")) | (F.col("b_rank") > F.col("a_rank"))))
    judged = staged(both.select("qid", "s", "t", F.when(F.col("s") == F.col("t"), None).when(no, F.lit(False)).when(same, F.lit(True)).alias("verdict")), "intervals")
    rest = reach(judged.filter("verdict IS NULL").select("qid", "s", "t"), steps, "posting")
    return judged.filter("verdict IS NOT NULL").select("qid", F.col("verdict").alias("reachable")).unionByName(rest)


def scc_sizes(edges: DataFrame) -> DataFrame:
    return interval_labels(edges).groupBy("scc").agg(F.count(F.lit(1)).alias("size"))


def reach_sql(queries: DataFrame, edges: DataFrame, depth: int = 12) -> DataFrame:
    """SQL recursion, for acyclic graphs of little depth only: Spark's recursion keeps
    repeated rows, so a cycle or a dense graph blows up."""
    return queries.sparkSession.sql(
        f"""
        WITH RECURSIVE walk(qid, t, node, d) AS (
          SELECT qid, t, s, 0 FROM {{q}}
          UNION ALL
          SELECT w.qid, w.t, e.v, w.d + 1 FROM walk w JOIN {{e}} e ON e.u = w.node WHERE w.d < {depth} AND w.node <> w.t
        )
        SELECT qid, bool_or(node = t) AS reachable FROM walk GROUP BY qid""",
        q=queries,
        e=edges,
    )
