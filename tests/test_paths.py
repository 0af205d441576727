"""Worked examples, random collections against a plain closure, updates and edge cases."""

import random

import pytest
from pyspark.sql import functions as F

from pathreach.components import weak_components
from pathreach.functions import paths as P
from pathreach.model import build_steps, paths_of, steps_of, validate_steps
from pathreach.operators import baselines, frontier, index, sequential, update
from pathreach.plans import measures, planner, workloads
from pathreach.sources import tables
from pathreach.sources.recipes import FIG1

SNAP = sequential.Snapshot.of({p: list(n) for p, n in FIG1.items()})


@pytest.fixture(scope="module")
def fig1(spark):
    return steps_of(spark.createDataFrame([(p, list(n)) for p, n in FIG1.items()], "path_id long, nodes array<string>")).cache()


def closure(paths):
    out = {}
    for nodes in paths.values():
        for v in nodes:
            out.setdefault(v, {v})
    change = True
    while change:
        change = False
        for nodes in paths.values():
            for u, v in zip(nodes, nodes[1:], strict=False):
                for s in out:
                    if u in out[s] and v not in out[s]:
                        out[s].add(v)
                        change = True
    return out


def valid(walk, paths, s, t):
    hops = {(u, v) for n in paths.values() for u, v in zip(n, n[1:], strict=False)}
    return walk[0] == s and walk[-1] == t and len(set(walk)) == len(walk) and all(h in hops for h in zip(walk, walk[1:], strict=False))


@pytest.mark.parametrize(
    ("s", "t", "method", "walk", "popped", "enqueued"),
    [
        ("F", "C", "suffix", "FDNBC", 5, 7),
        ("F", "C", "posting", "FDNBC", 4, 6),
        ("F", "C", "link", "FDNBC", 1, 1),
        ("F", "C", "edge_dfs", "FDNBC", 9, 10),
        ("A", "T", "suffix", "ABT", 11, 11),
        ("A", "T", "posting", "AFDNBT", 1, 1),
        ("A", "T", "link", "AFDNBT", 0, 0),
        ("N", "J", "suffix", "NBCDJ", 8, 10),
        ("N", "J", "link", "NBCDJ", 1, 1),
        ("N", "J", "edge_dfs", "NBFDJ", 9, 10),
        ("T", "A", "suffix", None, 1, 1),
    ],
)
def test_traces(s, t, method, walk, popped, enqueued):
    a = sequential.run_one(SNAP, s, t, method)
    assert (a.walk and "".join(a.walk), a.popped, a.enqueued) == (walk, popped, enqueued)


def test_stack_after_pops():
    trace = []
    sequential.run_one(SNAP, "F", "C", "suffix", trace=trace)
    assert [n for n, _ in trace] == list("FKTB")
    assert trace[2][1] == list("DNB")


@pytest.mark.parametrize(("method", "want"), [("edge_dfs", (67, 445, 524)), ("suffix", (67, 445, 553)), ("posting", (67, 254, 285)), ("link", (67, 138, 168))])
def test_totals(method, want):
    assert sequential.all_pairs_totals(SNAP, method) == want


def test_stitching():
    assert sequential.without_loops(list("ABCD") + list("NBT")) == list("ABT")


def test_random_collections():
    rng = random.Random(4)
    for _ in range(150):
        paths = {p: rng.sample(range(12), rng.randint(1, 6)) for p in range(rng.randint(1, 8))}
        snap, reach = sequential.Snapshot.of(paths), closure(paths)
        for s in reach:
            for t in reach:
                for m in sequential.METHODS:
                    a = sequential.run_one(snap, s, t, m)
                    assert (a.walk is not None) == (t in reach[s])
                    assert a.walk is None or valid(a.walk, paths, s, t)


def test_indexes(fig1):
    assert index.build_postings(fig1).count() == 22
    assert index.transition_edges(fig1).count() == 13
    links = index.build_links(fig1)
    assert {r[0]: r[1] for r in links.groupBy("src_path").count().collect()} == {1: 4, 2: 8, 4: 6, 5: 2}
    assert index.estimate_links(fig1).first()[0] == 20
    assert index.build_links(fig1, chunk=1).exceptAll(links).count() == 0
    first = index.pack_links(links).filter("src_path = 4").first()["entries"]
    assert [(e["dst_path"], e["link"], e["pos_src"], e["pos_dst"]) for e in first][:3] == [(1, "B", 3, 2), (2, "N", 2, 4), (2, "B", 3, 5)]
    assert links.filter("src_path = 4 AND dst_path = 1 AND link = 'D'").count() == 0


@pytest.mark.parametrize("method", ["suffix", "posting", "link", "stored", "edge_bfs"])
def test_frontier_fig1(spark, fig1, method):
    reach = closure({p: list(n) for p, n in FIG1.items()})
    rows = [(i, s, t) for i, (s, t) in enumerate((s, t) for s in sorted(reach) for t in sorted(reach))] + [(999, "A", "Z")]
    q = spark.createDataFrame(rows, "qid long, s string, t string")
    links = index.build_links(fig1) if method == "stored" else None
    got = {r["qid"]: r["reachable"] for r in frontier.reach(q, fig1, "link" if links else method, links).collect()}
    assert got == {i: t in reach.get(s, ()) for i, s, t in rows}


@pytest.mark.parametrize("method", ["suffix", "posting", "link", "stored"])
def test_walks(spark, fig1, method):
    reach = closure({p: list(n) for p, n in FIG1.items()})
    rows = [(i, s, t) for i, (s, t) in enumerate((s, t) for s in sorted(reach) for t in sorted(reach))]
    q = spark.createDataFrame(rows, "qid long, s string, t string")
    links = index.build_links(fig1) if method == "stored" else None
    got = frontier.path(q, fig1, "link" if links else method, links)
    assert measures.path_validity(got, fig1).filter("NOT valid").count() == 0
    walks = {r["qid"]: r["path"] for r in got.filter("reachable").collect()}
    assert set(walks) == {i for i, s, t in rows if t in reach[s]}
    assert all(walks[i][0] == s and walks[i][-1] == t for i, s, t in rows if i in walks)


@pytest.mark.parametrize("method", ["posting", "edge_bfs"])
def test_long_chain(spark, method, monkeypatch):
    """More rounds than tables are left side by side; queries that end early stay ended."""
    monkeypatch.setattr(frontier, "LOOSE_ROUNDS", 3)
    steps = build_steps(spark.createDataFrame([(i, i + j, j) for i in range(9) for j in range(2)], "p long, v long, o int"), "p", "v", ["o"])
    q = spark.createDataFrame([(1, 0, 9), (2, 0, 1), (3, 4, 8), (4, 5, 2)], "qid long, s long, t long")
    run = frontier.search(q, steps, method)
    assert {r["qid"]: r["reachable"] for r in run.verdicts.collect()} == {1: True, 2: True, 3: True, 4: False}
    assert run.tree.groupBy("qid", "node").count().filter("count > 1").count() == 0
    if method == "posting":
        got = frontier.path(q, steps, method)
        assert got.filter("qid = 1").first()["path"] == list(range(10))
    with pytest.raises(RuntimeError):
        frontier.search(q, steps, method, max_rounds=2)


def test_policies(spark):
    rows = spark.createDataFrame([(1, v, i) for i, v in enumerate("AABCAD")], "p long, v string, o int")
    walk = lambda df: sorted("".join(r["nodes"]) for r in paths_of(df).collect())
    assert walk(build_steps(rows, "p", "v", ["o"])) == ["ABCD"]
    assert walk(build_steps(rows, "p", "v", ["o"], "split")) == ["ABC", "CAD"]
    assert walk(build_steps(rows, "p", "v", ["o"], "erase")) == ["AD"]
    with pytest.raises(ValueError):
        build_steps(rows, "p", "v", ["o"], "reject")
    assert validate_steps(build_steps(rows, "p", "v", ["o"])).count() == 0


def test_empty(spark, fig1):
    none = fig1.filter("false")
    q = spark.createDataFrame([(1, "A", "B")], "qid long, s string, t string")
    assert frontier.search(q, none, "posting").verdicts.first()["status"] == "unknown_node"
    assert frontier.reach(q.filter("false"), fig1, "posting").count() == 0
    assert index.build_links(none).count() == 0 and index.estimate_links(none).first()[0] == 0


def test_updates(spark, fig1):
    base, new = fig1.filter("path_id <= 3"), fig1.filter("path_id > 3")
    whole = index.build_links(fig1)
    both = update.merge_links(index.build_links(base), update.delta_links(new, base))
    assert both.exceptAll(whole).count() == 0 and whole.exceptAll(both).count() == 0
    one = index.links_across(new, base, chunk=1)
    assert one.count() == index.links_across(new, base).count() and one.exceptAll(index.links_across(new, base)).count() == 0
    for how in update.STRATEGIES:
        store = update.IndexStore(spark, buckets=4)
        store.build(index.build_postings(base))
        got = update.maintain(store, update.delta_postings(new), how, new.select("node").limit(2))
        want = index.build_postings(fig1)
        assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0, how
    edges = update.merge_edges(index.transition_edges(base), update.delta_edges(new))
    assert edges.count() == 13


def test_baselines(spark, fig1):
    edges = index.transition_edges(fig1)
    reach = closure({p: list(n) for p, n in FIG1.items()})
    assert baselines.transitive_closure(edges).filter("u <> v").count() == sum(len(x) - 1 for x in reach.values())
    q = spark.createDataFrame([(i, s, t) for i, (s, t) in enumerate((s, t) for s in sorted(reach) for t in sorted(reach))], "qid long, s string, t string")
    want = {r["qid"]: r["t"] in reach[r["s"]] for r in q.collect()}
    loops = edges.unionByName(fig1.selectExpr("node u", "node v").distinct())
    assert {r[0]: r[1] for r in baselines.reach_labels(q, baselines.hub_labels(loops)).collect()} == want
    assert {r[0]: r[1] for r in baselines.reach_intervals(q, baselines.interval_labels(loops), fig1).select("qid", "reachable").collect()} == want
    with pytest.raises(RuntimeError):
        baselines.transitive_closure(edges, max_rows=20)


def test_components(spark):
    rng = random.Random(1)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(1000, 1060)]
    label = {v: v for e in edges for v in e}
    change = True
    while change:
        change = False
        for u, v in edges:
            m = min(label[u], label[v])
            if label[u] != m or label[v] != m:
                label[u] = label[v] = m
                change = True
    got = {r["node"]: r["component"] for r in weak_components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == label


def test_functions(spark):
    df = spark.createDataFrame([(list("ABCDNBT"), list("BTX"))], "a array<string>, b array<string>")
    row = df.select(P.render_path(P.erase_loops("a")).alias("w"), P.path_overlap("a", "b").alias("n"), P.path_overlap_py("a", "b").alias("m"), P.is_simple("a").alias("s")).first()
    assert (row["w"], row["n"], row["m"], row["s"]) == ("A,B,T", 2, 2, False)


def test_text_round_trip(spark, fig1, tmp_path):
    tables.write_pathlines(fig1, str(tmp_path / "lines"))
    back = tables.read_pathlines(spark, str(tmp_path / "lines"))
    assert back.exceptAll(fig1.select(back.columns)).count() == 0 and back.count() == 22
    for fmt in ("csv", "json", "orc", "parquet"):
        tables.write_steps(fig1, str(tmp_path / fmt), fmt)
        assert tables.read_steps(spark, str(tmp_path / fmt), fmt).exceptAll(fig1.select("path_id", "pos", "node", "len")).count() == 0


def test_saved_index_is_clustered(spark, fig1, tmp_path):
    index.save_index(index.build_postings(fig1), str(tmp_path / "p"), "node", 2)
    assert spark.read.parquet(str(tmp_path / "p")).filter("node = 'B'").count() == 3


def test_plan(fig1):
    plan = planner.choose(fig1)
    assert plan.engine == "sequential" and "link entries" in plan.explain()


def test_generator(spark):
    steps = workloads.generate_paths(spark, 500, 6, 300, 0.5).cache()
    assert validate_steps(steps).count() == 0
    lengths = steps.filter("pos = 1").agg(F.avg("len")).first()[0]
    assert 4.5 < lengths < 7.5


def test_pairs_without_cartesian(fig1):
    plan = index.build_links(fig1)._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in plan and "NestedLoop" not in plan


def test_long_lines_keep_all_words(spark, tmp_path):
    long = [f"w{i}" for i in range(150)]
    text = "Short line\n" + " ".join(long) + "\n\n" + "  ".join(long[:70])
    spark.createDataFrame([(7, text)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {}
    for r in tables.collection(spark, str(tmp_path), "doc_words").orderBy("path_id", "pos").collect():
        got.setdefault(r["path_id"], []).append(r["node"])
    assert got == {700000: ["short", "line"], 700001: long, 700003: long[:70]}


def test_sums_over_reached_sets_equal_the_steps():
    """What is counted as a whole is what the search does step by step (`trace` asks for steps)."""
    rng = random.Random(8)
    for case in range(30):
        n = rng.choice([4, 12, 40])
        snap = sequential.Snapshot.of({p: rng.sample(range(n), rng.randint(1, min(n, 7))) for p in range(rng.choice([2, 9, 30]))})
        names = snap.names.to_pylist()
        for m in sequential.METHODS:
            for _ in range(20):
                s, t, page = rng.choice(names), rng.choice(names), rng.choice([64, 4096])
                a, b = sequential.run_one(snap, s, t, m, page), sequential.run_one(snap, s, t, m, page, trace=[])
                assert (a.walk, a.popped, a.enqueued, vars(a.cost)) == (b.walk, b.popped, b.enqueued, vars(b.cost)), (case, m, s, t)


@pytest.mark.parametrize("turn", [1, 1 << 20])
def test_searches_side_by_side_equal_the_steps(monkeypatch, turn):
    rng = random.Random(11)
    monkeypatch.setattr(sequential, "TURN", turn)
    for case in range(20):
        n = rng.choice([5, 30, 90])
        monkeypatch.setattr(sequential, "ROW_BYTES", 5 * n * rng.choice([1, 3, 400]))
        monkeypatch.setattr(sequential, "FEW", rng.choice([0, 0.15, 0.9]))
        snap = sequential.Snapshot.of({p: rng.sample(range(n), rng.randint(1, min(n, 7))) for p in range(rng.choice([9, 60]))})
        pairs = [(rng.randrange(n + 1), rng.randrange(n + 1)) for _ in range(40)]
        for m in sequential.METHODS:
            want = [sequential.run_one(snap, s, t, m, 64, trace=[]) for s, t in pairs]
            got = sequential.run_many(snap, pairs, m, 64, walks=False)
            for a, b in zip(got, want, strict=True):
                assert (a.walk is None, a.popped, a.enqueued, vars(a.cost)) == (b.walk is None, b.popped, b.enqueued, vars(b.cost)), (case, m)


@pytest.mark.parametrize("method", sequential.METHODS)
def test_a_node_on_very_many_paths_lists_no_links(method):
    """5,000 paths through one node have 25 million link entries, which are counted only."""
    snap = sequential.Snapshot.of({p: [10 * p + 1, 0, 10 * p + 2] for p in range(5000)} | {9000: [99991, 99992]})
    found, missed = sequential.run_one(snap, 1, 49992, method), sequential.run_one(snap, 1, 99992, method)
    assert found.walk == [1, 0, 49992] and missed.walk is None and missed.popped == 5002
    assert len(sequential.without_loops(list(range(100_000)))) == 100_000


def test_spans_of_a_day_that_meet(spark):
    from pathreach.streaming import sessions

    rng = random.Random(2)
    rows = [(u, d, a, a + rng.choice([0, 1, 5, 40])) for u in range(40) for d in range(3) for a in [rng.randrange(60)]]
    rows += [(None, 1, 0, 90), (7, None, 0, 90)]
    got = {(r["day"], r["user_id"]): r["others"] for r in sessions.overlaps(spark.createDataFrame(rows, "user_id long, day long, a long, b long")).collect()}
    want = {}
    for u, d, a, b in rows[:-2]:
        n = sum(v != u and e == d and x <= b and a <= y for v, e, x, y in rows[:-2])
        want |= {(d, u): n} if n else {}
    assert got == want


@pytest.mark.parametrize("name", ["q_edges_fig1", "q_adjacency_fig1", "q_degrees_fig1", "q_answer_steps", "q_fig1_trace_link", "q_fig1_visited_link"])
def test_shown_structures_read_a_given_table(spark, name):
    from pathreach.queries import QUERIES, SQL

    assert QUERIES[name](spark, "/root/testdata/sf0.001").count() > 0
    assert ("FROM part" if "fig1_" not in name else "FROM nation") in SQL[name]


@pytest.mark.parametrize(("method", "total"), [("edge_dfs", (260, 4669, 5099)), ("posting", (260, 3513, 4065)), ("link", (260, 2788, 2868))])
def test_totals_over_the_nations_step_by_step(method, total):
    paths = {r: [f"NATION_{k}" for k in range(r, 25, 5)] for r in range(5)} | {10 + g: [f"NATION_{k}" for k in range(5 * g + 4, 5 * g - 1, -1)] for g in range(5)}
    snap = sequential.Snapshot.of(paths | {20: [f"NATION_{k}" for k in (24, 18, 12, 6, 0)]})
    names = snap.names.to_pylist()
    got = [sequential.run_one(snap, s, t, method, trace=[]) for s in names for t in names]
    assert (sum(a.walk is not None for a in got), sum(a.popped for a in got), sum(a.enqueued for a in got)) == total


def test_interval_labels_of_many_edges(spark, monkeypatch):
    chain = spark.range(600_000).selectExpr("id AS u", "id + 1 AS v").unionByName(spark.createDataFrame([(10, 4), (5, 5)], "u long, v long"))
    got = baselines.interval_labels(chain).groupBy("scc").count().groupBy("count").count().collect()
    assert {r[0]: r[1] for r in got} == {1: 600_001 - 7, 7: 1}
    monkeypatch.setattr(baselines, "MAX_INTERVAL_EDGES", 1)
    loop = spark.createDataFrame([(1, 2), (2, 1), (2, 3)], "u long, v long")
    assert sorted(r[0] for r in baselines.interval_labels(loop).groupBy("scc").count().select("count").collect()) == [1, 2]


def test_stretches_of_rows_join_what_their_paths_join(monkeypatch):
    import pyarrow as pa

    from pathreach import components

    monkeypatch.setattr(components, "FOREST_ROWS", 5)  # stretches that cut paths
    paths = {1: "ABC", 2: "DEFGHIJK", 3: "L", 4: "CM", 5: "NKO"}
    rows = [(p, v) for p, nodes in paths.items() for v in nodes]
    batches = (pa.record_batch([pa.array([p for p, _ in rows[i : i + 3]]), pa.array([v for _, v in rows[i : i + 3]])], names=["path_id", "node"]) for i in range(0, len(rows), 3))
    of = {v: {v} for v in "ABCDEFGHIJKLMNO"}
    for b in components._forest(batches):
        for u, v in zip(*(c.to_pylist() for c in b.columns), strict=True):
            both = of[u] | of[v]
            of |= dict.fromkeys(both, both)
    assert {"".join(sorted(x)) for x in of.values()} == {"ABCM", "DEFGHIJKNO", "L"}


@pytest.mark.parametrize(("method", "kind"), [("posting", "long"), ("link", "string")])
def test_a_collection_beyond_the_limit_is_searched_by_components(spark, method, kind):
    draw, paths = random.Random(4), {}
    for part, (size, n) in enumerate([(8, 6), (8, 6), (14, 30), (3, 1)]):  # the third is beyond the limit by itself
        for _ in range(n):
            paths[len(paths)] = [100 * part + v for v in draw.sample(range(size), draw.randint(1, min(size, 5)))]
    name = (lambda v: v) if kind == "long" else (lambda v: f"n{v}")
    reached = closure(paths)
    ends = [*sorted(reached), 999]
    pairs = [(i * len(ends) + j, name(s), name(t), s in reached and t in reached[s]) for i, s in enumerate(ends) for j, t in enumerate(ends)]
    steps = steps_of(spark.createDataFrame([(p, [name(v) for v in n]) for p, n in paths.items()], f"path_id long, nodes array<{kind}>")).cache()
    queries = spark.createDataFrame([p[:3] for p in pairs], f"qid long, s {kind}, t {kind}")
    assert sum(len(n) for n in list(paths.values())[12:42]) > 40
    got = {r["qid"]: r["reachable"] for r in sequential.reach(queries, steps, method, limit=64 * 40).collect()}
    assert got == {p[0]: p[3] for p in pairs}


def test_hub_labels_of_a_graph_beyond_the_limit(spark, monkeypatch):
    draw = random.Random(8)
    pairs = sorted({(50 * part + draw.randrange(12), 50 * part + draw.randrange(12)) for part in range(4) for _ in range(14)} | {(900 + i, 900 + i) for i in range(5)})
    edges = spark.createDataFrame(pairs, "u long, v long")
    rows = lambda df: sorted((r["node"], sorted(r["outs"]), sorted(r["ins"])) for r in df.collect())
    want = rows(baselines.hub_labels(edges))
    monkeypatch.setattr(baselines, "MAX_LABEL_EDGES", 20)
    assert len(pairs) > 20 and rows(baselines.hub_labels(edges)) == want
    monkeypatch.setattr(baselines, "MAX_LABEL_EDGES", 2)
    with pytest.raises(ValueError):
        baselines.hub_labels(edges)


def test_a_component_beyond_the_driver_is_labelled_by_a_task(spark, monkeypatch):
    draw = random.Random(9)
    pairs = [(draw.randrange(40), draw.randrange(40)) for _ in range(70)] + [(i, i) for i in range(42)]
    edges = spark.createDataFrame(pairs + pairs[:30], "u long, v long")
    rows = lambda df: sorted((r["node"], r["outs"], r["ins"]) for r in df.collect())
    want = rows(baselines.hub_labels(edges.distinct()))
    reached = {v: {v} for v in range(42)}
    for _ in range(42):
        for u, v in pairs:
            reached[u] = reached[u] | reached[v]
    assert all(bool(set(o) & set(i)) == (t in reached[s]) for s, o, _ in want for t, _, i in want)
    monkeypatch.setattr(baselines, "DRIVER_LABEL_EDGES", 20)
    assert rows(baselines.hub_labels(edges)) == want
