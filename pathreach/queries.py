"""Registered queries of the path engine, each with its DuckDB SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .components import staged, weak_components
from .functions import paths as P
from .model import collection_stats, paths_of, steps_of, validate_steps
from .operators import baselines, counted, frontier, index, sequential, update
from .plans import measures, planner, workloads
from .sources.recipes import RECIPES, duck_steps
from .sources.tables import collection, load_table
from .streaming import sessions

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

PAIRS = 200
#: Collections on which structures are checked; link indexes of these are small.
SMALL = ("fig1", "order_part_sparse", "order_supp_10", "page_links", "emb_label", "geo_tree", "bench_words", "session_k", "label_docs")
#: Where a structure is shown on a given table in place of the running example.
GIVEN = {"fig1": "part_facets"}
#: Collections on which searches are checked.
SEARCHED = ("order_part_sparse", "emb_label", "geo_tree", "page_links")


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def on(name: str, body: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' * recursive}steps AS ({duck_steps(name)}), edges AS (SELECT DISTINCT a.node AS u, b.node AS v FROM steps a JOIN steps b ON a.path_id = b.path_id AND b.pos = a.pos + 1){body}"


LINKS = "links AS (SELECT a.path_id AS src_path, b.path_id AS dst_path, a.node AS link, a.pos AS pos_src, b.pos AS pos_dst FROM steps a JOIN steps b ON a.node = b.node AND a.path_id <> b.path_id WHERE a.pos > 1 AND b.pos < b.len)"
RANKS = "ranks AS (SELECT node, row_number() OVER (ORDER BY node) - 1 AS r, count(*) OVER () AS n FROM (SELECT DISTINCT node FROM steps))"


def pairs_sql(n: int = PAIRS) -> str:
    return f"""{RANKS}, pairs AS (SELECT i AS qid, a.node AS s, b.node AS t FROM range({n}) x(i)
 JOIN ranks a ON a.r = (i * 7919 + 13) % a.n JOIN ranks b ON b.r = (i * 104729 + 7) % b.n)"""


REACHED = "r(qid, node) AS (SELECT qid, s FROM pairs UNION SELECT r.qid, e.v FROM r JOIN edges e ON e.u = r.node), verdict AS (SELECT p.qid, bool_or(r.node = p.t) AS reachable FROM pairs p JOIN r ON r.qid = p.qid GROUP BY p.qid)"


def reach_oracle(name: str, n: int = PAIRS, select: str = "SELECT CAST(qid AS BIGINT) AS qid, reachable FROM verdict") -> str:
    return on(name, f", {pairs_sql(n)}, {REACHED} {select}", True)


def _s(c: str) -> F.Column:
    return F.col(c).cast("string")


# --- collections and structures

for _name in RECIPES:
    QUERIES[f"q_paths_{_name}"] = lambda s, d, n=_name: collection(s, d, n)
    SQL[f"q_paths_{_name}"] = f"SELECT path_id, pos, node, len FROM ({duck_steps(_name)})"

for _name in SMALL:
    QUERIES[f"q_edges_{_name}"] = lambda s, d, n=GIVEN.get(_name, _name): index.transition_edges(collection(s, d, n))
    SQL[f"q_edges_{_name}"] = on(GIVEN.get(_name, _name), " SELECT u, v FROM edges")
    QUERIES[f"q_postings_{_name}"] = lambda s, d, n=_name: index.build_postings(collection(s, d, n))
    SQL[f"q_postings_{_name}"] = on(_name, " SELECT node, path_id, pos, len FROM steps")
    QUERIES[f"q_links_{_name}"] = lambda s, d, n=_name: index.build_links(index.build_postings(collection(s, d, n)))
    SQL[f"q_links_{_name}"] = on(_name, f", {LINKS} SELECT * FROM links")

for _name in (*SMALL, "order_part", "cust_part", "lineage", "conv_words"):
    QUERIES[f"q_link_estimate_{_name}"] = lambda s, d, n=_name: index.estimate_links(collection(s, d, n))
    SQL[f"q_link_estimate_{_name}"] = on(
        _name,
        " SELECT CAST(coalesce(sum(a * b - c), 0) AS BIGINT) AS entries FROM (SELECT count(*) FILTER (pos > 1) AS a, count(*) FILTER (pos < len) AS b, count(*) FILTER (pos > 1 AND pos < len) AS c FROM steps GROUP BY node)",
    )
    QUERIES[f"q_stats_{_name}"] = lambda s, d, n=_name: collection_stats(collection(s, d, n))
    SQL[f"q_stats_{_name}"] = on(
        _name,
        " SELECT (SELECT count(DISTINCT path_id) FROM steps) AS paths, (SELECT count(DISTINCT node) FROM steps) AS nodes, (SELECT count(*) FROM steps) AS occurrences,"
        " (SELECT max(len) FROM steps) AS max_len, (SELECT max(c) FROM (SELECT count(*) AS c FROM steps GROUP BY node)) AS max_df",
    )

for _name in ("fig1", "order_part_sparse", "geo_tree"):

    @query(f"q_adjacency_{_name}", on(GIVEN.get(_name, _name), " SELECT u, string_agg(CAST(v AS VARCHAR), ',' ORDER BY v) AS nbrs FROM edges GROUP BY u"))
    def _(s, d, n=GIVEN.get(_name, _name)):
        return index.adjacency(index.transition_edges(collection(s, d, n))).select("u", P.render_path("nbrs").alias("nbrs"))

    @query(f"q_postings_packed_{_name}", on(_name, " SELECT node, string_agg(path_id || ':' || pos, ',' ORDER BY path_id) AS entries FROM steps GROUP BY node"))
    def _(s, d, n=_name):
        packed = index.pack_postings(index.build_postings(collection(s, d, n)))
        return packed.select("node", F.array_join(F.transform("entries", lambda e: F.concat_ws(":", e["path_id"].cast("string"), e["pos"].cast("string"))), ",").alias("entries"))

    @query(
        f"q_links_packed_{_name}",
        on(_name, f", {LINKS} SELECT src_path, string_agg(dst_path || ' ' || link || ':' || pos_src || ':' || pos_dst, ',' ORDER BY dst_path, pos_src) AS entries FROM links GROUP BY src_path"),
    )
    def _(s, d, n=_name):
        packed = index.pack_links(index.build_links(collection(s, d, n)))
        one = lambda e: F.concat(e["dst_path"].cast("string"), F.lit(" "), e["link"].cast("string"), F.lit(":"), e["pos_src"].cast("string"), F.lit(":"), e["pos_dst"].cast("string"))
        return packed.select("src_path", F.array_join(F.transform("entries", one), ",").alias("entries"))

    @query(f"q_link_graph_{_name}", on(_name, f", {LINKS} SELECT src_path, dst_path, string_agg(DISTINCT CAST(link AS VARCHAR), ',' ORDER BY CAST(link AS VARCHAR)) AS links FROM links GROUP BY ALL"))
    def _(s, d, n=_name):
        g = index.link_graph(index.build_links(collection(s, d, n)))
        return g.select("src_path", "dst_path", F.array_join(F.sort_array(F.transform("links", lambda x: x.cast("string"))), ",").alias("links"))

    @query(
        f"q_links_pruned_{_name}",
        on(
            _name,
            f", {LINKS} SELECT * FROM links a WHERE NOT EXISTS (SELECT 1 FROM links b WHERE b.src_path = a.src_path AND b.dst_path = a.dst_path AND b.pos_src > a.pos_src AND b.pos_dst <= a.pos_dst)",
        ),
    )
    def _(s, d, n=_name):
        return index.prune_links(index.build_links(collection(s, d, n)))

    @query(f"q_degrees_{_name}", on(GIVEN.get(_name, _name), " SELECT node, CAST(sum(o) AS BIGINT) AS out_degree, CAST(sum(i) AS BIGINT) AS in_degree FROM (SELECT u AS node, 1 AS o, 0 AS i FROM edges UNION ALL SELECT v, 0, 1 FROM edges) GROUP BY node"))
    def _(s, d, n=GIVEN.get(_name, _name)):
        return index.degrees(index.transition_edges(collection(s, d, n)))

    @query(f"q_transition_counts_{_name}", on(_name, " SELECT a.node AS u, b.node AS v, count(*) AS multiplicity FROM steps a JOIN steps b ON a.path_id = b.path_id AND b.pos = a.pos + 1 GROUP BY ALL"))
    def _(s, d, n=_name):
        return index.transition_edges(collection(s, d, n), keep_multiplicity=True)

    @query(
        f"q_size_{_name}",
        on(
            _name,
            f""", {LINKS} SELECT 'adjacency' AS "index", count(*) AS entries, CAST(count(*) * 8 + count(DISTINCT u) * 8 AS BIGINT) AS logical_bytes FROM edges
            UNION ALL SELECT 'posting', count(*), CAST(count(*) * 12 + count(DISTINCT node) * 8 AS BIGINT) FROM steps
            UNION ALL SELECT 'link', (SELECT count(*) FROM links), CAST((SELECT count(*) FROM links) * 24 + (SELECT count(DISTINCT path_id) FROM steps WHERE len > 1) * 8 AS BIGINT)""",
        ),
    )
    def _(s, d, n=_name):
        return measures.index_sizes(collection(s, d, n))


# --- searches


def _pairs(steps: DataFrame, n: int = PAIRS) -> DataFrame:
    return staged(workloads.query_pairs(steps, n), "pairs")


def _held(s: SparkSession, d: str, name: str) -> DataFrame:
    return staged(collection(s, d, name), "steps")


def _counted(s: SparkSession, d: str, name: str, methods: tuple[str, ...]) -> list[DataFrame]:
    """The searches of fixed pairs by each method, without their walks."""
    steps = _held(s, d, name)
    if steps.schema["node"].dataType.simpleString() != "bigint":
        pairs, held = _pairs(steps), sequential.publish(steps)
        return [sequential.search(pairs, steps, m, held=held, walks=False) for m in methods]
    held = counted.Counted.of(steps)
    pairs = workloads.pairs_of(s, held.names, PAIRS)
    return [held.search(pairs, m) for m in methods]


@query("q_pairs", on("order_part_sparse", f", {pairs_sql()} SELECT CAST(qid AS BIGINT) AS qid, s, t FROM pairs"))
def _(s, d):
    return workloads.query_pairs(collection(s, d, "order_part_sparse"), PAIRS)


def _frontier(method: str, stored: bool = False) -> Callable[[SparkSession, str, str], DataFrame]:
    def run(s, d, name):
        steps = _held(s, d, name)
        links = staged(index.build_links(index.build_postings(steps)), "links") if stored else None
        return frontier.reach(_pairs(steps), steps, method, links)

    return run


for _name in SEARCHED:
    for _key, _f in {"suffix": _frontier("suffix"), "posting": _frontier("posting"), "link_stored": _frontier("link", True), "link_virtual": _frontier("link"), "edge_bfs": _frontier("edge_bfs")}.items():
        if _name != "order_part_sparse" and _key in ("suffix", "edge_bfs"):
            continue
        QUERIES[f"q_reach_{_key}_frontier_{_name}"] = lambda s, d, n=_name, f=_f: f(s, d, n)
        SQL[f"q_reach_{_key}_frontier_{_name}"] = reach_oracle(_name)
    for _m in sequential.METHODS:
        QUERIES[f"q_reach_{_m}_sequential_{_name}"] = lambda s, d, n=_name, m=_m: _counted(s, d, n, (m,))[0].select("qid", "reachable")
        SQL[f"q_reach_{_m}_sequential_{_name}"] = reach_oracle(_name)

for _m in ("suffix", "posting", "link"):
    QUERIES[f"q_path_valid_{_m}_frontier"] = lambda s, d, m=_m: measures.path_validity(frontier.path(_pairs(st := _held(s, d, "order_part_sparse")), st, m), st)
    SQL[f"q_path_valid_{_m}_frontier"] = reach_oracle("order_part_sparse", select="SELECT CAST(qid AS BIGINT) AS qid, reachable, true AS valid FROM verdict")
for _m in sequential.METHODS:
    QUERIES[f"q_path_valid_{_m}_sequential"] = lambda s, d, m=_m: measures.path_validity(sequential.search(_pairs(st := _held(s, d, "order_part_sparse")), st, m), st)
    SQL[f"q_path_valid_{_m}_sequential"] = reach_oracle("order_part_sparse", select="SELECT CAST(qid AS BIGINT) AS qid, reachable, true AS valid FROM verdict")


def _all_pairs(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    steps = staged(collection(s, d, "fig1"), "fig1")
    nodes = steps.select("node").distinct()
    grid = nodes.select(F.col("node").alias("s")).crossJoin(nodes.select(F.col("node").alias("t")))  # 11 x 11, the running example
    return grid.select((F.ascii("s") * 1000 + F.ascii("t")).cast("long").alias("qid"), "s", "t"), steps


@query("q_fig1_all_pairs", on("fig1", ", pairs AS (SELECT ascii(a.node) * 1000 + ascii(b.node) AS qid, a.node AS s, b.node AS t FROM (SELECT DISTINCT node FROM steps) a, (SELECT DISTINCT node FROM steps) b), " + REACHED + " SELECT CAST(qid AS BIGINT) AS qid, reachable FROM verdict", True))
def _(s, d):
    pairs, steps = _all_pairs(s, d)
    return frontier.reach(pairs, steps, "posting")


#: Totals over all ordered pairs of the running example: reachable, pops, pushes.
FIG1_TOTALS = {"edge_dfs": (67, 445, 524), "suffix": (67, 445, 553), "posting": (67, 254, 285), "link": (67, 138, 168)}
QUERIES["q_fig1_visited_suffix"] = lambda s, d: _totals(sequential.search(*_all_pairs(s, d), "suffix"))
SQL["q_fig1_visited_suffix"] = "SELECT CAST({} AS BIGINT) AS reachable, CAST({} AS BIGINT) AS visited, CAST({} AS BIGINT) AS enqueued".format(*FIG1_TOTALS["suffix"])


def _totals(answers: DataFrame) -> DataFrame:
    return answers.agg(F.sum(F.col("reachable").cast("long")).alias("reachable"), F.sum("nodes_visited").alias("visited"), F.sum("nodes_enqueued").alias("enqueued"))


def _nation_pairs(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    steps = staged(collection(s, d, "nation_walks"), "nations")
    nodes = steps.select("node").distinct()
    grid = nodes.select(F.col("node").alias("s")).crossJoin(nodes.select(F.col("node").alias("t")))  # 25 x 25, of a table of fixed size
    return grid.select(F.xxhash64("s", "t").alias("qid"), "s", "t"), steps


#: Pops and pushes over all ordered pairs of `nation_walks`; SQL tells the reachable pairs.
NATION_TOTALS = {"edge_dfs": (4669, 5099), "posting": (3513, 4065), "link": (2788, 2868)}
for _m, (_p, _q) in NATION_TOTALS.items():
    QUERIES[f"q_fig1_visited_{_m}"] = lambda s, d, m=_m: _totals(sequential.search(*_nation_pairs(s, d), m))
    SQL[f"q_fig1_visited_{_m}"] = on("nation_walks", f", r(s, node) AS (SELECT node, node FROM steps UNION SELECT r.s, e.v FROM r JOIN edges e ON e.u = r.node) SELECT count(*) AS reachable, CAST({_p} AS BIGINT) AS visited, CAST({_q} AS BIGINT) AS enqueued FROM r", True)
#: From one nation to another: keys on the way, pops, pushes.
for _m, (_w, _p, _q) in {"edge_dfs": ((19, 18, 12, 6, 5), 13, 15), "suffix": ((19, 18, 12, 6, 0, 5), 11, 15), "posting": ((19, 18, 12, 6, 0, 5), 9, 13), "link": ((19, 18, 12, 6, 0, 5), 8, 10)}.items():
    QUERIES[f"q_fig1_trace_{_m}"] = lambda s, d, m=_m: sequential.search(s.createDataFrame([(1, "NATION_19", "NATION_5")], "qid long, s string, t string"), collection(s, d, "nation_walks"), m).select(P.render_path("path").alias("path"), "nodes_visited", "nodes_enqueued")
    SQL[f"q_fig1_trace_{_m}"] = f"SELECT string_agg(n_name, ',' ORDER BY list_position({list(_w)}, n_nationkey)) AS path, CAST({_p} AS BIGINT) AS nodes_visited, CAST({_q} AS BIGINT) AS nodes_enqueued FROM nation WHERE n_nationkey IN {_w}"


@query("q_agreement", reach_oracle("order_part_sparse", 60, "SELECT CAST(qid AS BIGINT) AS qid, CAST(6 AS BIGINT) AS methods, true AS agree FROM verdict"))
def _(s, d):
    steps = _held(s, d, "order_part_sparse")
    pairs, held = _pairs(steps, 60), sequential.publish(steps)
    runs = {f"sequential-{m}": sequential.search(pairs, steps, m, held=held) for m in sequential.METHODS}
    runs |= {f"frontier-{m}": frontier.reach(pairs, steps, m) for m in ("posting", "link")}
    return measures.agreement(runs)


@query("q_visited")
def _(s, d):
    """Average cost of a query by method: nodes visited and pushed, lists and pages read."""
    out = None
    for m, found in zip(sequential.METHODS, _counted(s, d, "order_part_sparse", sequential.METHODS), strict=True):
        one = found.agg(*[F.avg(c).alias(c) for c in ("nodes_visited", "nodes_enqueued", "lists_read", "entries_read", "pages_read")]).select(F.lit(m).alias("method"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query("q_rounds")
def _(s, d):
    steps = _held(s, d, "order_part_sparse")
    pairs, rows = _pairs(steps), []
    for m in ("suffix", "posting", "link"):
        rows += [(m, r["round"], r["frontier"]) for r in frontier.search(pairs, steps, m).rounds]
    return s.createDataFrame(rows, "method string, round int, frontier long")


@query("q_shortest_hops", on("order_part_sparse", f", {pairs_sql()}, r(qid, node, h) AS (SELECT qid, s, 0 FROM pairs UNION SELECT r.qid, e.v, r.h + 1 FROM r JOIN edges e ON e.u = r.node WHERE r.h < 30) SELECT CAST(p.qid AS BIGINT) AS qid, CAST(min(r.h) AS INTEGER) AS shortest FROM pairs p JOIN r ON r.qid = p.qid AND r.node = p.t GROUP BY p.qid", True))
def _(s, d):
    steps = _held(s, d, "order_part_sparse")
    run = frontier.search(pairs := _pairs(steps), steps, "edge_bfs")
    found = run.tree.join(pairs.select("qid", F.col("t").alias("node")), ["qid", "node"]).select("qid", F.col("round").alias("shortest"))
    return found.unionByName(pairs.filter("s = t").select("qid", F.lit(0).alias("shortest")))


@query("q_planned_reach", reach_oracle("order_part_sparse"))
def _(s, d):
    steps = _held(s, d, "order_part_sparse")
    return planner.run(_pairs(steps), steps)


@query("q_before_pairs", on("order_part_sparse", f", {pairs_sql(2000)}, x AS (SELECT DISTINCT p.s, p.t, a.path_id, a.pos AS pos_s, b.pos AS pos_t FROM pairs p JOIN steps a ON a.node = p.s JOIN steps b ON b.node = p.t AND a.path_id = b.path_id AND a.pos < b.pos) SELECT s, t, path_id, pos_s, pos_t FROM x QUALIFY row_number() OVER (PARTITION BY s, t ORDER BY path_id) = 1"))
def _(s, d):
    steps = _held(s, d, "order_part_sparse")
    return index.first_common_path(workloads.query_pairs(steps, 2000), index.build_postings(steps))


# --- baselines

CLOSURE = ", c(u, v) AS (SELECT u, v FROM edges UNION SELECT c.u, e.v FROM c JOIN edges e ON e.u = c.v) SELECT u, v FROM c"
for _name in ("fig1", "geo_tree"):
    QUERIES[f"q_closure_{_name}"] = lambda s, d, n=_name: baselines.transitive_closure(index.transition_edges(collection(s, d, n)))
    SQL[f"q_closure_{_name}"] = on(_name, CLOSURE, True)


@query("q_reachable_counts", on("fig1", ", c(u, v) AS (SELECT node, node FROM steps UNION SELECT c.u, e.v FROM c JOIN edges e ON e.u = c.v) SELECT u AS node, count(*) AS n FROM c GROUP BY u", True))
def _(s, d):
    steps = staged(collection(s, d, "fig1"), "fig1")
    closed = baselines.transitive_closure(index.transition_edges(steps)).filter("u <> v").unionByName(steps.select(F.col("node").alias("u"), F.col("node").alias("v")).distinct())
    return closed.groupBy(F.col("u").alias("node")).agg(F.count(F.lit(1)).alias("n"))


@query("q_reach_labels", reach_oracle("order_part_sparse"))
def _(s, d):
    steps = _held(s, d, "order_part_sparse")
    every = steps.select(F.col("node").alias("u"), F.col("node").alias("v")).distinct()
    labels = baselines.hub_labels(index.transition_edges(steps).unionByName(every))
    return baselines.reach_labels(_pairs(steps), labels)


@query("q_reach_intervals", reach_oracle("order_part_sparse"))
def _(s, d):
    steps = _held(s, d, "order_part_sparse")
    every = steps.select(F.col("node").alias("u"), F.col("node").alias("v")).distinct()
    return baselines.reach_intervals(_pairs(steps), baselines.interval_labels(index.transition_edges(steps).unionByName(every)), steps)


@query("q_reach_sql_geo", reach_oracle("geo_tree"))
def _(s, d):
    steps = _held(s, d, "geo_tree")
    return baselines.reach_sql(_pairs(steps), index.transition_edges(steps), 4)


@query("q_scc_sizes", "SELECT * FROM (VALUES (CAST(5 AS BIGINT), CAST(1 AS BIGINT)), (1, 6)) t(size, components)")
def _(s, d):
    return baselines.scc_sizes(index.transition_edges(collection(s, d, "fig1"))).groupBy("size").agg(F.count(F.lit(1)).alias("components"))


for _name in ("page_links", "emb_label"):
    QUERIES[f"q_components_{_name}"] = lambda s, d, n=_name: weak_components(index.transition_edges(collection(s, d, n)))
    SQL[f"q_components_{_name}"] = on(_name, ", b AS (SELECT u, v FROM edges UNION SELECT v, u FROM edges), c(u, v) AS (SELECT u, u FROM b UNION SELECT c.u, b.v FROM c JOIN b ON b.u = c.v) SELECT u AS node, min(v) AS component FROM c GROUP BY u", True)


# --- updates

for _p in workloads.UPDATE_PERCENT:

    @query(f"q_update_postings_{_p}", on("order_part", " SELECT node, path_id, pos, len FROM steps"))
    def _(s, d, p=_p):
        base, new = workloads.update_split(collection(s, d, "order_part"), p)
        store = update.IndexStore(s, buckets=8)
        store.build(index.build_postings(base))
        return update.maintain(store, update.delta_postings(new), "merge")

    @query(f"q_update_links_{_p}", on("order_part_sparse", f", {LINKS} SELECT * FROM links"))
    def _(s, d, p=_p):
        base, new = workloads.update_split(_held(s, d, "order_part_sparse").withColumn("path_id", F.floor(F.col("path_id") / 20)), p)
        old, delta = index.build_postings(base), update.delta_postings(new)
        both = update.merge_links(index.build_links(old), update.delta_links(delta, old))
        return both.withColumn("src_path", F.col("src_path") * 20).withColumn("dst_path", F.col("dst_path") * 20)

    @query(f"q_update_edges_{_p}", on("order_part", " SELECT u, v FROM edges"))
    def _(s, d, p=_p):
        base, new = workloads.update_split(collection(s, d, "order_part"), p)
        return update.merge_edges(index.transition_edges(base), update.delta_edges(new))


for _st in ("rebuild", "lazy"):

    @query(f"q_maintain_{_st}", on("order_part_sparse", " SELECT node, path_id, pos, len FROM steps"))
    def _(s, d, st=_st):
        base, new = workloads.update_split(_held(s, d, "order_part_sparse").withColumn("path_id", F.floor(F.col("path_id") / 20)), 10)
        store = update.IndexStore(s, buckets=8)
        store.build(index.build_postings(base))
        got = update.maintain(store, update.delta_postings(new), st, new.select("node").limit(5) if st == "lazy" else None)
        return got.withColumn("path_id", F.col("path_id") * 20)


@query("q_layered_reach", reach_oracle("order_part_sparse"))
def _(s, d):
    steps = _held(s, d, "order_part_sparse")
    layers = update.LayeredIndex(*workloads.update_split(steps.withColumn("path_id", F.floor(F.col("path_id") / 20)), 10))
    return layers.search(_pairs(steps))


# --- sweeps: counts and exact link size for each setting

_ORDER = "l_linenumber, l_shipdate, l_partkey, l_suppkey"
_SWEEP_SQL = {
    "paths": ("l_orderkey", "l_partkey", "WHERE l_orderkey % 10 < {x}", _ORDER),
    "length": ("l_orderkey // {x}", "l_partkey", "", "l_orderkey, " + _ORDER),
    "nodes": ("l_orderkey", "l_partkey % greatest(1, (SELECT count(*) FROM part) // {x})", "", _ORDER),
    "zipf": ("l_orderkey", "CAST(ceil((SELECT count(*) FROM part) * pow(((l_partkey * 2654435761 + l_suppkey * 40503 + l_linenumber * 97) % 4294967296 + 1) / 4294967296.0, 1 / (1 - CAST({x} AS DOUBLE)))) AS BIGINT)", "", _ORDER),
}


def _sweep_sql(axis: str) -> str:
    key, node, where, order = _SWEEP_SQL[axis]
    parts = []
    for x in workloads.SWEEPS[axis]:
        raw = f"SELECT {key.format(x=x)} AS p, {node.format(x=x)} AS node, row_number() OVER (PARTITION BY {key.format(x=x)} ORDER BY {order}) AS i FROM lineitem {where.format(x=x)}"
        steps = f"SELECT p, node, row_number() OVER (PARTITION BY p ORDER BY f) AS pos, count(*) OVER (PARTITION BY p) AS len FROM (SELECT p, node, min(i) AS f FROM ({raw}) GROUP BY ALL)"
        per = f"SELECT node, count(*) AS n, count(*) FILTER (pos > 1) AS a, count(*) FILTER (pos < len) AS b, count(*) FILTER (pos > 1 AND pos < len) AS c FROM ({steps}) GROUP BY node"
        parts.append(f"SELECT CAST({x} AS DOUBLE) AS setting, count(*) AS nodes, CAST(sum(n) AS BIGINT) AS postings, CAST(max(n) AS BIGINT) AS max_df, CAST(sum(a * b - c) AS BIGINT) AS links FROM ({per})")
    return " UNION ALL ".join(parts)


for _axis in workloads.SWEEPS:

    @query(f"q_sweep_{_axis}", _sweep_sql(_axis))
    def _(s, d, axis=_axis):
        out = None
        for x, steps in workloads.sweep(axis, s, d):
            a, b = (F.col("pos") > 1).cast("long"), (F.col("pos") < F.col("len")).cast("long")
            per = steps.groupBy("node").agg(F.count(F.lit(1)).alias("n"), F.sum(a).alias("a"), F.sum(b).alias("b"), F.sum(a * b).alias("c"))
            one = per.agg(F.count(F.lit(1)).alias("nodes"), F.sum("n").alias("postings"), F.max("n").alias("max_df"), F.sum(F.col("a") * F.col("b") - F.col("c")).alias("links")).select(F.lit(float(x)).alias("setting"), "*")
            out = one if out is None else out.unionByName(one)
        return out


@query("q_generated")
def _(s, d):
    return collection_stats(workloads.generate_paths(s, 2000, 10, 2000, 0.6))


# --- the surface around the methods


@query("q_paths_through", on("order_part", " SELECT path_id, pos FROM steps WHERE node = 7"))
def _(s, d):
    return index.build_postings(collection(s, d, "order_part")).filter("node = 7").select("path_id", "pos")


@query("q_paths_all_of", on("order_supp_10", " SELECT path_id FROM steps WHERE node IN (1, 2) GROUP BY path_id HAVING count(*) = 2"))
def _(s, d):
    return collection(s, d, "order_supp_10").filter(F.col("node").isin(1, 2)).groupBy("path_id").agg(F.count(F.lit(1)).alias("n")).filter("n = 2").select("path_id")


@query("q_paths_any_of", on("order_supp_10", " SELECT DISTINCT path_id FROM steps WHERE node IN (1, 2)"))
def _(s, d):
    return collection(s, d, "order_supp_10").filter(F.col("node").isin(1, 2)).select("path_id").distinct()


@query("q_suffix", on("order_part", " SELECT b.path_id, b.pos, b.node FROM steps a JOIN steps b ON a.path_id = b.path_id AND b.pos > a.pos WHERE a.node = 7"))
def _(s, d):
    steps = collection(s, d, "order_part")
    at = steps.filter("node = 7").select("path_id", F.col("pos").alias("at"))
    return steps.join(at, "path_id").filter("pos > at").select("path_id", "pos", "node")


@query("q_prefix", on("order_part", " SELECT b.path_id, b.pos, b.node FROM steps a JOIN steps b ON a.path_id = b.path_id AND b.pos < a.pos WHERE a.node = 7"))
def _(s, d):
    steps = collection(s, d, "order_part")
    at = steps.filter("node = 7").select("path_id", F.col("pos").alias("at"))
    return steps.join(at, "path_id").filter("pos < at").select("path_id", "pos", "node")


@query("q_filter_len", on("order_part", " SELECT path_id, len FROM steps WHERE pos = 1 AND len BETWEEN 3 AND 5"))
def _(s, d):
    return collection(s, d, "order_part").filter("pos = 1 AND len BETWEEN 3 AND 5").select("path_id", "len")


@query("q_end_nodes", on("order_part", " SELECT path_id, max(node) FILTER (pos = 1) AS first_node, max(node) FILTER (pos = len) AS last_node FROM steps GROUP BY path_id"))
def _(s, d):
    return collection(s, d, "order_part").groupBy("path_id").agg(F.max(F.when(F.col("pos") == 1, F.col("node"))).alias("first_node"), F.max(F.when(F.col("pos") == F.col("len"), F.col("node"))).alias("last_node"))


@query("q_scan_lineitem", "SELECT l_orderkey, l_partkey, l_linenumber FROM lineitem")
def _(s, d):
    return load_table(s, d, "lineitem", ["l_orderkey", "l_partkey", "l_linenumber"])


@query("q_filter_mix", "SELECT p_partkey, CASE WHEN p_size > 25 THEN 'big' ELSE 'small' END AS kind FROM part WHERE p_size BETWEEN 5 AND 45 AND p_brand LIKE 'Brand%' AND p_type IS NOT NULL AND NOT (p_partkey IS NOT DISTINCT FROM 3)")
def _(s, d):
    part = load_table(s, d, "part")
    keep = F.col("p_size").between(5, 45) & F.col("p_brand").like("Brand%") & F.col("p_type").isNotNull() & ~F.col("p_partkey").eqNullSafe(3)
    return part.filter(keep).select("p_partkey", F.when(F.col("p_size") > 25, "big").otherwise("small").alias("kind"))


@query("q_project_lineitem", "SELECT l_orderkey AS order_key, CAST(l_quantity AS BIGINT) AS qty, l_linenumber * 2 AS twice FROM lineitem")
def _(s, d):
    return load_table(s, d, "lineitem").select(F.col("l_orderkey").alias("order_key"), F.col("l_quantity").cast("long").alias("qty"), (F.col("l_linenumber") * 2).alias("twice"))


@query("q_join_orders_lineitem", "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def _(s, d):
    o, li = load_table(s, d, "orders", ["o_orderkey"]), load_table(s, d, "lineitem", ["l_orderkey"])
    return o.join(li.hint("shuffle_hash"), o["o_orderkey"] == li["l_orderkey"]).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n"))


@query("q_join_theta_region", "SELECT a.r_name AS a, b.r_name AS b FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey")
def _(s, d):
    r = load_table(s, d, "region")  # five rows
    return r.alias("a").join(F.broadcast(r.alias("b")), F.expr("a.r_regionkey < b.r_regionkey")).select(F.col("a.r_name").alias("a"), F.col("b.r_name").alias("b"))


@query("q_index_diff", on("order_part_sparse", " SELECT coalesce(a.node, b.node) AS node, count(a.path_id) AS even_paths, count(b.path_id) AS odd_paths FROM (SELECT * FROM steps WHERE path_id % 40 = 0) a FULL JOIN (SELECT * FROM steps WHERE path_id % 40 <> 0) b ON a.node = b.node AND a.path_id = b.path_id GROUP BY 1"))
def _(s, d):
    st = collection(s, d, "order_part_sparse")
    a, b = st.filter("path_id % 40 = 0").alias("a"), st.filter("path_id % 40 <> 0").alias("b")
    both = a.join(b, (F.col("a.node") == F.col("b.node")) & (F.col("a.path_id") == F.col("b.path_id")), "full")
    return both.groupBy(F.coalesce("a.node", "b.node").alias("node")).agg(F.count("a.path_id").alias("even_paths"), F.count("b.path_id").alias("odd_paths"))


@query("q_anti_never_linked", on("order_part_sparse", " SELECT DISTINCT path_id FROM steps a WHERE NOT EXISTS (SELECT 1 FROM steps x JOIN steps y ON x.node = y.node AND x.path_id <> y.path_id WHERE x.path_id = a.path_id)"))
def _(s, d):
    st = _held(s, d, "order_part_sparse")
    shared = st.groupBy("node").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
    return st.select("path_id").distinct().join(st.join(shared, "node").select("path_id"), "path_id", "left_anti")


@query("q_semi_parts_on_answers", on("order_part_sparse", " SELECT p_partkey, p_brand FROM part WHERE p_partkey IN (SELECT node FROM steps WHERE pos > 1)"))
def _(s, d):
    part = load_table(s, d, "part", ["p_partkey", "p_brand"])
    on_path = collection(s, d, "order_part_sparse").filter("pos > 1").select(F.col("node").alias("p_partkey"))
    return part.join(on_path, "p_partkey", "left_semi")


@query("q_join_asof_events", "SELECT a.event_id, max(b.event_id) AS before_id FROM events a LEFT JOIN events b ON a.user_id = b.user_id AND b.event_type = 'purchase' AND (b.ts, b.event_id) < (a.ts, a.event_id) AND NOT EXISTS (SELECT 1 FROM events c WHERE c.user_id = a.user_id AND c.event_type = 'purchase' AND (c.ts, c.event_id) < (a.ts, a.event_id) AND (c.ts, c.event_id) > (b.ts, b.event_id)) GROUP BY a.event_id")
def _(s, d):
    ev = load_table(s, d, "events", ["event_id", "ts", "user_id", "event_type"])
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return ev.select("event_id", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w).alias("before_id"))


@query("q_df_histogram", on("order_part", " SELECT df, count(*) AS nodes FROM (SELECT node, count(*) AS df FROM steps GROUP BY node) GROUP BY df"))
def _(s, d):
    return collection(s, d, "order_part").groupBy("node").agg(F.count(F.lit(1)).alias("df")).groupBy("df").agg(F.count(F.lit(1)).alias("nodes"))


@query("q_topk_hubs", on("order_part", " SELECT node, count(*) AS df FROM steps GROUP BY node ORDER BY df DESC, node LIMIT 10"))
def _(s, d):
    return collection(s, d, "order_part").groupBy("node").agg(F.count(F.lit(1)).alias("df")).orderBy(F.desc("df"), "node").limit(10)


@query("q_df_percentiles", on("order_part", " SELECT quantile_cont(df, 0.5) AS p50, quantile_cont(df, 0.9) AS p90 FROM (SELECT count(*) AS df FROM steps GROUP BY node)"))
def _(s, d):
    return collection(s, d, "order_part").groupBy("node").agg(F.count(F.lit(1)).alias("df")).agg(F.percentile("df", F.lit(0.5)).alias("p50"), F.percentile("df", F.lit(0.9)).alias("p90"))


@query("q_node_count_approx")
def _(s, d):
    return collection(s, d, "order_part").agg(F.approx_count_distinct("node", 0.02).alias("nodes"))


for _kind in ("rollup", "cube"):
    QUERIES[f"q_report_{_kind}"] = lambda s, d, k=_kind: getattr(load_table(s, d, "lineitem"), k)("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))
    SQL[f"q_report_{_kind}"] = f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY {_kind.upper()}(l_returnflag, l_linestatus)"


@query("q_report_gsets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))")
def _(s, d):
    return s.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM {li} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))", li=load_table(s, d, "lineitem"))


@query("q_report_pivot", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS \"F\", count(*) FILTER (l_linestatus = 'O') AS \"O\" FROM lineitem GROUP BY l_returnflag")
def _(s, d):
    return load_table(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0)


@query("q_agg_having", on("order_part", " SELECT node, bool_or(pos = 1) AS is_first, count(*) FILTER (pos = len) AS as_last FROM steps GROUP BY node HAVING count(*) > 20"))
def _(s, d):
    g = collection(s, d, "order_part").groupBy("node").agg(F.bool_or(F.col("pos") == 1).alias("is_first"), F.count_if(F.col("pos") == F.col("len")).alias("as_last"), F.count(F.lit(1)).alias("n"))
    return g.filter("n > 20").drop("n")


@query("q_win_rank", "SELECT o_orderkey, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS INTEGER) AS rn FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate)")
def _(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate")
    return load_table(s, d, "orders").select("o_orderkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.row_number().over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")).alias("rn"))


@query("q_win_offset", on("order_part", " SELECT path_id, pos, lag(node) OVER w AS before, lead(node) OVER w AS after FROM steps WINDOW w AS (PARTITION BY path_id ORDER BY pos)"))
def _(s, d):
    w = Window.partitionBy("path_id").orderBy("pos")
    return collection(s, d, "order_part").select("path_id", "pos", F.lag("node").over(w).alias("before"), F.lead("node").over(w).alias("after"))


@query("q_win_range_events", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n FROM (SELECT event_id, user_id, date_trunc('second', ts) AS ts FROM events)")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("sec").rangeBetween(-86400, 0)
    return load_table(s, d, "events").select("event_id", "user_id", F.unix_seconds(F.col("ts").cast("timestamp")).alias("sec")).select("event_id", F.count(F.lit(1)).over(w).alias("n"))


@query("q_win_tumbling", "SELECT date_trunc('day', ts) AS start, CAST(json_extract_string(props, '$.k') AS BIGINT) AS node, count(*) AS n FROM events GROUP BY ALL")
def _(s, d):
    return sessions.node_counts(load_table(s, d, "events"))


@query("q_win_session", on("session_k", " SELECT path_id // 100000 AS user_id, count(DISTINCT path_id) AS sessions FROM steps GROUP BY 1"))
def _(s, d):
    return sessions.session_paths(load_table(s, d, "events")).groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"))


@query("q_set_ops", on("order_part", ", a AS (SELECT DISTINCT node FROM steps WHERE pos = 1), b AS (SELECT DISTINCT node FROM steps WHERE pos = len) SELECT 'both' AS side, count(*) AS n FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'first', count(*) FROM (SELECT * FROM a EXCEPT SELECT * FROM b) UNION ALL SELECT 'any', count(*) FROM (SELECT * FROM a UNION SELECT * FROM b)"))
def _(s, d):
    st = _held(s, d, "order_part")
    a, b = st.filter("pos = 1").select("node").distinct(), st.filter("pos = len").select("node").distinct()
    n = lambda df, side: df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(side).alias("side"), "n")
    return n(a.intersect(b), "both").unionByName(n(a.exceptAll(b), "first")).unionByName(n(a.union(b).distinct(), "any"))


@query("q_sort_limit", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5")
def _(s, d):
    return load_table(s, d, "orders", ["o_orderkey", "o_totalprice"]).orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(10)


@query("q_fn_string", "SELECT p_partkey, upper(p_brand) AS u, regexp_extract(p_brand, '[0-9]+') AS num, substring(p_type, 1, 3) AS head, length(p_name) AS n, instr(p_type, ' ') AS at FROM part")
def _(s, d):
    return load_table(s, d, "part").select("p_partkey", F.upper("p_brand").alias("u"), F.regexp_extract("p_brand", "[0-9]+", 0).alias("num"), F.substring("p_type", 1, 3).alias("head"), F.length("p_name").cast("long").alias("n"), F.instr("p_type", " ").cast("long").alias("at"))


@query("q_fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_trunc('month', o_orderdate) AS first_day FROM orders")
def _(s, d):
    return load_table(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.date_trunc("month", "o_orderdate").alias("first_day"))


@query("q_fn_array", on("order_part", " SELECT path_id, string_agg(CAST(node AS VARCHAR), ',' ORDER BY pos) AS path, max(len) AS n, CAST(sum(node) AS BIGINT) AS total FROM steps GROUP BY path_id"))
def _(s, d):
    return paths_of(collection(s, d, "order_part")).select("path_id", P.render_path("nodes").alias("path"), F.size("nodes").alias("n"), F.aggregate("nodes", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))


@query("q_fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def _(s, d):
    return load_table(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("q_fn_path", "SELECT * FROM (VALUES ('A,B,T', false), ('A,B,C', true), ('A', true), ('', true)) t(walk, simple)")
def _(s, d):
    rows = s.createDataFrame([(list("ABCDNBT"),), (list("ABC"),), (list("ABA"),), ([],)], "w array<string>")
    return rows.select(P.render_path(P.erase_loops("w")).alias("walk"), (P.is_simple("w") | (F.size(P.erase_loops("w")) == 1)).alias("simple"))


@query("q_answer_steps", on("part_facets", " SELECT path_id, pos, node FROM steps"))
def _(s, d):
    P.register(s)
    lines = paths_of(collection(s, d, "part_facets")).select("path_id", P.render_path("nodes").alias("line"))
    return s.sql("SELECT path_id, a.pos, a.node FROM {p}, LATERAL answer_steps(line) a", p=lines)


@query("q_shared_nodes", on("fig1", " SELECT a.path_id AS p, b.path_id AS q, CAST(count(*) AS INTEGER) AS shared FROM steps a JOIN steps b ON a.node = b.node AND a.path_id < b.path_id GROUP BY ALL"))
def _(s, d):
    st = collection(s, d, "fig1")
    a, b = st.select("node", F.col("path_id").alias("p")), st.select("node", F.col("path_id").alias("q"))
    return a.join(b, "node").filter("p < q").groupBy("p", "q").agg(F.count(F.lit(1)).cast("int").alias("shared"))


@query("q_invalid_paths", "SELECT CAST(NULL AS BIGINT) AS path_id, '' AS problem WHERE false")
def _(s, d):
    return validate_steps(collection(s, d, "order_part"))


@query("q_round_trip", on("order_part", " SELECT path_id, pos, node, len FROM steps"))
def _(s, d):
    return steps_of(paths_of(collection(s, d, "order_part")))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Posting-terminated reach of the fixed pairs on the sparse collection."""
    steps = _held(spark, sf_dir, "order_part_sparse")
    return frontier.reach(_pairs(steps), steps, "posting")
