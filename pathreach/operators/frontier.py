"""Set-at-a-time search: all queries of a batch advance together, one round a switch of path.

State of a query: nodes seen, and for each path the lowest position from which its tail
has been taken (the watermark). A round takes the tails of all paths through the
frontier down to the watermark, so each occurrence is scanned once per query at most.
Stops: a frontier node before the target on one path ("posting"), or one path switch
away from it ("link", by the stored index or by the set of nodes that stand before
the target on some path, which is equivalent and never quadratic).

Rounds are written to the shared folder; the driver sees one count a round.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce
from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..components import discard, staged, staged_count

#: Query batches up to here are broadcast.
BROADCAST_QUERIES = 10_000
#: Tables of single rounds that may stand side by side before they are written as one.
LOOSE_ROUNDS = 16


@dataclass
class Run:
    """Verdicts, the rows of the search tree, and a log of rounds."""

    verdicts: DataFrame  # qid, s, t, reachable, status, hit_node, hit_path, hit_pos
    tree: DataFrame  # qid, node, round, parent, via_path, pos
    rounds: list[dict] = field(default_factory=list)


def _small(df: DataFrame, n: int) -> DataFrame:
    return F.broadcast(df) if n <= BROADCAST_QUERIES else df


def _together(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def _compact(parts: list[DataFrame], name: str) -> list[DataFrame]:
    """The same rows in one table, once there are many: plans and file numbers stay bounded."""
    if len(parts) < LOOSE_ROUNDS:
        return parts
    whole = staged(_together(parts), name)
    for part in parts:
        discard(part)
    return [whole]


def search(queries: DataFrame, steps: DataFrame, method: str = "posting", links: DataFrame | None = None, max_rounds: int | None = None) -> Run:
    """queries (qid, s, t) over the steps of a collection.

    method: "suffix", "posting", "link" (with `links`: the stored index; without: the
    virtual check) or "edge_bfs" (one transition a round). s = t is reachable if the
    node is stored; unknown nodes give status 'unknown_node'. Every round
    but the last finds a new node, so a search ends however long the chains are; with
    `max_rounds`, one that has not ended by then fails.
    """
    if method not in ("suffix", "posting", "link", "edge_bfs"):
        raise ValueError(f"unknown method {method}")
    posting = steps.select("node", "path_id", "pos", "len")
    n_q = queries.count()
    ends = queries.select(F.explode(F.array("s", "t")).alias("node")).distinct()
    stored = posting.select("node").join(_small(ends, n_q), "node", "left_semi").distinct()
    known = (
        queries.join(stored.select(F.col("node").alias("s"), F.lit(True).alias("has_s")), "s", "left")
        .join(stored.select(F.col("node").alias("t"), F.lit(True).alias("has_t")), "t", "left")
        .select("qid", "s", "t", F.coalesce(F.col("has_s") & F.col("has_t"), F.lit(False)).alias("ok"))
    )
    known = staged(known, "search-queries")
    live = known.filter("ok AND s <> t")
    of_target = posting.join(_small(live.select("qid", F.col("t").alias("node")), n_q), "node").select("qid", "path_id", F.col("pos").alias("pos_t"))
    of_target = staged(of_target, "search-targets") if method in ("posting", "link") else of_target
    before_t = None
    if method == "link" and links is None:
        ahead = of_target.groupBy("qid", "path_id").agg(F.max("pos_t").alias("pos_t"))
        before_t = staged(ahead.join(steps, "path_id").filter("pos < pos_t").select("qid", "node").distinct(), "search-before")

    frontier = staged(live.select("qid", F.col("s").alias("node")), "search-frontier")
    seen = frontier.select("qid", "node", F.lit(0).alias("round"), F.lit(None).cast(frontier.schema["node"].dataType).alias("parent"), F.lit(None).cast("long").alias("via_path"), F.lit(None).cast("int").alias("pos"))
    seen_parts, marks, hits, log = [staged(seen, "search-seen")], [], [], []
    edges = None
    if method == "edge_bfs":
        from .index import transition_edges

        edges = staged(transition_edges(steps), "search-edges")

    for number in count(1):
        if max_rounds is not None and number > max_rounds:
            raise RuntimeError(f"queries are still open after {max_rounds} rounds")
        # what the rounds before found for queries that have ended is not moved again
        still = frontier.select("qid").distinct()

        def of_open(df: DataFrame) -> DataFrame:
            return df.join(F.broadcast(still), "qid", "left_semi") if n_q <= BROADCAST_QUERIES else df

        if edges is not None:
            tails = frontier.join(edges, frontier["node"] == edges["u"]).select("qid", F.col("v").alias("node"), F.col("u").alias("parent"), F.lit(None).cast("long").alias("via_path"), F.lit(None).cast("int").alias("pos"))
            taken = None
        else:
            at = frontier.join(posting, "node").select("qid", "node", "path_id", "pos", "len")
            hit = _hits(method, at, of_target, links, before_t, steps, number)
            if hit is not None:
                hit = staged(hit, "search-hit")
                hits.append(hit)
                done = hit.select("qid")
                at = at.join(_small(done, n_q), "qid", "left_anti")
            entry = at.groupBy("qid", "path_id").agg(F.min("pos").alias("from_pos"), F.first("len").alias("len"))
            if marks:
                old = of_open(_together(marks)).groupBy("qid", "path_id").agg(F.min("from_pos").alias("mark"))
                entry = entry.join(old, ["qid", "path_id"], "left").filter("mark IS NULL OR from_pos < mark").withColumn("to_pos", F.coalesce("mark", "len")).drop("mark")
            else:
                entry = entry.withColumn("to_pos", F.col("len"))
            taken = staged(entry.filter("from_pos < len").select("qid", "path_id", "from_pos", "to_pos"), "search-marks")
            # the row at from_pos is the parent of the first node of the tail
            tails = taken.join(steps.select("path_id", "pos", "node"), "path_id").filter("pos > from_pos AND pos <= to_pos")
            tails = tails.select("qid", "node", F.lit(None).cast(steps.schema["node"].dataType).alias("parent"), F.col("path_id").alias("via_path"), "pos")
        known_nodes = of_open(_together(seen_parts).select("qid", "node"))
        fresh = tails.join(known_nodes, ["qid", "node"], "left_anti")
        fresh = fresh.groupBy("qid", "node").agg(F.min(F.struct("via_path", "pos", "parent")).alias("x"))
        fresh, grown = staged_count(fresh.select("qid", "node", F.lit(number).alias("round"), "x.parent", "x.via_path", "x.pos"), "search-seen")
        if method in ("suffix", "edge_bfs"):
            hit = staged(fresh.join(_small(live.select("qid", F.col("t").alias("node")), n_q), ["qid", "node"]).select("qid", F.lit(number).alias("round"), "node", F.lit(None).cast("long").alias("hit_path"), F.lit(None).cast("int").alias("hit_pos")), "search-hit")
            hits.append(hit)
            frontier_next = fresh.join(_small(hit.select("qid"), n_q), "qid", "left_anti").select("qid", "node")
        else:
            frontier_next = fresh.select("qid", "node")
        # the next round goes on reading this one's nodes and hits, so only older ones are put together
        seen_parts = [*_compact(seen_parts, "search-seen"), fresh]
        if taken is not None:
            marks = _compact([*marks, taken], "search-marks")
        hits = [*_compact(hits[:-1], "search-hit"), hits[-1]]
        frontier = frontier_next
        log.append({"round": number, "frontier": grown})
        if not grown:
            break

    tree = _together(seen_parts)
    first = _together(hits).groupBy("qid").agg(F.min(F.struct("round", "node", "hit_path", "hit_pos")).alias("h"))
    verdict = known.join(first, "qid", "left").select(
        "qid", "s", "t",
        (F.col("ok") & (F.col("s").eqNullSafe(F.col("t")) | F.col("h").isNotNull())).alias("reachable"),
        F.when(~F.col("ok"), "unknown_node").otherwise("ok").alias("status"),
        F.col("h.node").alias("hit_node"), F.col("h.hit_path").alias("hit_path"), F.col("h.hit_pos").alias("hit_pos"),
    )
    return Run(verdict, tree, log)


def _hits(method: str, at: DataFrame, of_target: DataFrame, links: DataFrame | None, before_t: DataFrame | None, steps: DataFrame, number: int) -> DataFrame | None:
    """(qid, round, node, hit_path, hit_pos): the first stop of each query in this round."""
    if method == "suffix":
        return None
    direct = at.join(of_target, ["qid", "path_id"]).filter("pos < pos_t").select("qid", "node", F.col("path_id").alias("hit_path"), F.col("pos").alias("hit_pos"))
    if method == "link":
        here = at.select("qid", "node", "path_id", "pos")
        if links is not None:
            over = here.join(links.withColumnRenamed("src_path", "path_id"), "path_id").filter("pos_src > pos")
            target = of_target.select("qid", F.col("path_id").alias("dst_path"), "pos_t")
            one = over.join(target, ["qid", "dst_path"]).filter("pos_dst < pos_t")
        else:
            low = here.groupBy("qid", "path_id").agg(F.min_by("node", "pos").alias("node"), F.min("pos").alias("pos"))
            ahead = low.join(steps.select("path_id", F.col("pos").alias("p"), F.col("node").alias("link")), "path_id").filter("p > pos")
            one = ahead.join(before_t.withColumnRenamed("node", "link"), ["qid", "link"], "left_semi")
        direct = direct.unionByName(one.select("qid", "node", F.col("path_id").alias("hit_path"), F.col("pos").alias("hit_pos")))
    return direct.groupBy("qid").agg(F.min(F.struct("hit_path", "hit_pos", "node")).alias("x")).select("qid", F.lit(number).alias("round"), "x.node", "x.hit_path", "x.hit_pos")


def reach(queries: DataFrame, steps: DataFrame, method: str = "posting", links: DataFrame | None = None) -> DataFrame:
    """(qid, reachable)."""
    return search(queries, steps, method, links).verdicts.select("qid", "reachable")


def path(queries: DataFrame, steps: DataFrame, method: str = "posting", links: DataFrame | None = None) -> DataFrame:
    """(qid, s, t, reachable, path, hops): a walk of distinct nodes for each reachable pair.

    A row of the search tree tells the path and the position by which a node was
    reached; a step back takes that path's stretch since the node at its entry, one
    join a round, and the walk is freed of loops at the end.
    """
    from ..functions.paths import erase_loops

    if method not in ("suffix", "posting", "link"):
        raise ValueError("walks are rebuilt for 'suffix', 'posting' and 'link'")
    run = search(queries, steps, method, links)
    answers = run.verdicts.filter("reachable AND s <> t")
    lists = steps.select("path_id", "pos", "node")
    tail = answers.select("qid", F.col("s"), F.col("t"), F.col("hit_node").alias("node"), "hit_path", "hit_pos")
    if method == "posting":
        # from the hit node on: its path's stretch up to the target
        ends = lists.select(F.col("path_id").alias("hit_path"), F.col("pos").alias("p"), F.col("node").alias("n"))
        stretch = tail.join(ends, "hit_path").filter("p > hit_pos").groupBy("qid").agg(F.sort_array(F.collect_list(F.struct("p", "n"))).alias("x"))
        tail = tail.join(stretch, "qid").withColumn("x", F.transform("x", lambda e: e["n"]))
        tail = tail.withColumn("walk", F.slice("x", F.lit(1), F.array_position("x", F.col("t")).cast("int"))).drop("x")
    elif method == "link":
        tail = _through_link(tail, lists)
    else:
        tail = tail.withColumn("walk", F.slice(F.array("t"), 1, 0))
    tail = staged(tail.select("qid", "s", "t", "node", "walk"), "walk")
    tree = run.tree.select("qid", "node", "via_path", "pos", "round")
    done = []
    for _ in range(len(run.rounds) + 1):  # every step back is one round nearer to the source
        done.append(tail.filter("node = s").withColumn("walk", F.concat(F.array("s"), "walk")))
        at = tail.filter("node <> s").join(tree, ["qid", "node"])
        # the stretch from the frontier node of the round before to this node
        prior = run.tree.select("qid", F.col("node").alias("n"), (F.col("round") + 1).alias("round"))
        before = at.join(lists.select(F.col("path_id").alias("via_path"), F.col("pos").alias("p"), F.col("node").alias("n")), "via_path").filter("p < pos")
        entry = before.join(prior, ["qid", "n", "round"]).groupBy("qid").agg(F.max(F.struct("p", "n")).alias("e"))
        part = before.join(entry, "qid").filter("p > e.p").groupBy("qid").agg(F.transform(F.sort_array(F.collect_list(F.struct("p", "n"))), lambda e: e["n"]).alias("mid"))
        nxt = at.join(entry, "qid").join(part, "qid", "left")
        empty = F.slice(F.col("walk"), 1, 0)
        nxt = nxt.select("qid", "s", "t", F.col("e.n").alias("node"), F.concat(F.coalesce("mid", empty), F.array("node"), "walk").alias("walk"))
        tail = staged(nxt, "walk")
        if not tail.limit(1).count():
            break
    walks = _together(done).select("qid", erase_loops("walk").alias("path"))
    out = run.verdicts.join(walks, "qid", "left")
    trivial = F.when(F.col("reachable") & (F.col("s") == F.col("t")), F.array("s"))
    return out.select("qid", "s", "t", "reachable", F.coalesce("path", trivial).alias("path"), "status").withColumn("hops", F.size("path") - 1)


def _through_link(tail: DataFrame, lists: DataFrame) -> DataFrame:
    """The end of each walk from the hit node on: along the hit path to the target or, if it
    is not ahead there, to the first node that stands before the target on some path, and
    along the smallest such path from there."""
    ends = lists.select(F.col("path_id").alias("hit_path"), F.col("pos").alias("p"), F.col("node").alias("n"))
    ahead = tail.select("qid", "t", "hit_path", "hit_pos").join(ends, "hit_path").filter("p > hit_pos").select("qid", "t", "p", "n")
    target = tail.select("qid", F.col("t").alias("node")).join(lists, "node").select("qid", "path_id", F.col("pos").alias("pos_t"))
    # paths of the target on which a node of the stretch ahead stands before it
    links = ahead.select("qid", "p", F.col("n").alias("node")).join(lists, "node").select("qid", "p", "path_id", F.col("pos").alias("pos_link"))
    links = links.join(target, ["qid", "path_id"]).filter("pos_link < pos_t")
    switch = links.groupBy("qid").agg(F.min(F.struct("p", "path_id", "pos_link", "pos_t")).alias("x"))
    direct = ahead.filter("n = t").groupBy("qid").agg(F.min("p").alias("to_t"))
    turn = tail.select("qid").join(direct, "qid", "left").join(switch, "qid", "left")
    turn = turn.select("qid", F.coalesce("to_t", "x.p").alias("last"), *[F.when(F.col("to_t").isNull(), F.col(f"x.{c}")).alias(c) for c in ("path_id", "pos_link", "pos_t")])
    turn = staged(turn, "walk-turn")
    one = ahead.join(turn, "qid").filter("p <= last").select("qid", F.lit(1).alias("leg"), "p", "n")
    two = lists.join(turn, "path_id").filter("pos > pos_link AND pos <= pos_t").select("qid", F.lit(2).alias("leg"), F.col("pos").alias("p"), F.col("node").alias("n"))
    walk = one.unionByName(two).groupBy("qid").agg(F.transform(F.sort_array(F.collect_list(F.struct("leg", "p", "n"))), lambda e: e["n"]).alias("walk"))
    return tail.join(walk, "qid")


def free(run: Run) -> None:
    discard(run.tree)
