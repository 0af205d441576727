"""Counted searches in Spark's processes against the step-by-step ones."""

from __future__ import annotations

import random

import pyarrow as pa
import pytest
from pathreach import queries, queries_extra  # noqa: F401 (registers its queries)
from pathreach.model import build_steps, steps_of
from pathreach.operators import counted, sequential
from pathreach.plans import workloads
from pathreach.sources import tables


@pytest.mark.parametrize("page", [64, 4096])
def test_counted_searches_equal_the_walked_ones(spark, page):
    rng = random.Random(page)
    for n, paths in ((9, 3), (14, 40), (60, 25), (60, 200)):
        snap = sequential.Snapshot.of({3 * p: [10 * v for v in rng.sample(range(n), rng.randint(1, 7))] for p in range(paths)})
        names = snap.names.to_pylist()
        pairs = [(s, t) for s in names for t in rng.sample(names, min(9, len(names)))] + [(names[0], 7), (7, names[0]), (None, names[0]), (names[0], None)]
        queries = spark.createDataFrame([(i, *p) for i, p in enumerate(pairs)], "qid long, s long, t long")
        held = counted.Counted(spark, snap)
        for m in sequential.METHODS:
            got = {r["qid"]: tuple(r)[3:] for r in held.search(queries, m, page).collect()}
            for i, (s, t) in enumerate(pairs):
                a = sequential.run_one(snap, s, t, m, page, trace=[])
                status = "ok" if s in names and t in names else "unknown_node"
                assert got[i] == (a.walk is not None, status, a.popped, a.enqueued, a.cost.lists, a.cost.entries, a.cost.pages), (m, s, t)
        held.destroy()


def test_an_empty_collection_has_unknown_nodes_only(spark):
    held = counted.Counted(spark, sequential.Snapshot.of({}))
    got = held.search(spark.createDataFrame([(1, 2, 3)], "qid long, s long, t long"), "link").collect()
    assert [tuple(r) for r in got] == [(1, 2, 3, False, "unknown_node", 0, 0, 0, 0, 0)]


def test_pairs_of_a_snapshot_are_those_of_its_steps(spark):
    rows = [(p, [(7 * p + 3 * i) % 101 for i in range(5)]) for p in range(50)]
    steps = steps_of(spark.createDataFrame(rows, "path_id long, nodes array<long>"))
    got = workloads.pairs_of(spark, sequential.snapshot(steps).names, 300)
    assert got.dtypes == workloads.query_pairs(steps, 300).dtypes
    assert sorted(got.collect()) == sorted(workloads.query_pairs(steps, 300).collect())
    assert workloads.pairs_of(spark, pa.array([], pa.int64()), 3).count() == 0


def test_the_sweep_of_paths_builds_its_steps_once(spark):
    d = "/root/testdata/sf0.001"
    whole = tables.collection(spark, d, "order_part")
    for x, steps in workloads.sweep("paths", spark, d):
        assert "Exchange" not in steps._jdf.queryExecution().toString()
        assert steps.schema.names == whole.schema.names
        assert sorted(steps.collect()) == sorted(whole.filter(f"path_id % 10 < {x}").collect())


@pytest.mark.parametrize("name", ["q_reach_posting_sequential_order_part_sparse", "q_visited"])
def test_counts_need_no_python_task(spark, name):
    got = queries.QUERIES[name](spark, "/root/testdata/sf0.001")
    assert "MapInPandas" not in got._jdf.queryExecution().toString()
    assert got.count() == (4 if name == "q_visited" else 200)


@pytest.mark.parametrize("m", sequential.METHODS)
def test_walks_equal_those_of_the_snapshot(spark, m):
    rng = random.Random(5)
    for n, paths in ((9, 3), (14, 40), (60, 200)):
        lists = {3 * p: [10 * v for v in rng.sample(range(n), rng.randint(1, 7))] for p in range(paths)}
        snap = sequential.Snapshot.of(lists)
        names = snap.names.to_pylist()
        pairs = [(s, t) for s in names for t in rng.sample(names, min(9, len(names)))] + [(names[0], 7), (None, names[0])]
        queries = spark.createDataFrame([(i, *p) for i, p in enumerate(pairs)], "qid long, s long, t long")
        steps = steps_of(spark.createDataFrame(list(lists.items())[::-1], "path_id long, nodes array<long>")).repartition(3)
        found = sequential.search(queries, steps, m)
        assert "MapInPandas" not in found._jdf.queryExecution().toString()
        assert found.dtypes == sequential.search(queries, steps, m, held=sequential.publish(steps)).dtypes
        got = {r["qid"]: r for r in found.collect()}
        for i, (s, t) in enumerate(pairs):
            a, r = sequential.run_one(snap, s, t, m), got[i]
            assert (r["path"], r["reachable"], r["hops"]) == (a.walk, a.walk is not None, len(a.walk) - 1 if a.walk else None), (m, s, t)
            assert tuple(r)[7:] == (a.popped, a.enqueued, a.cost.lists, a.cost.entries, a.cost.pages)


@pytest.mark.parametrize("axis", ["length", "nodes", "zipf"])
def test_a_sweep_is_counted_beyond_the_broadcast_limit(spark, monkeypatch, axis):
    def refused(*_, **__):
        raise ValueError("the driver holds no steps")

    monkeypatch.setattr(sequential, "snapshot", refused)
    for _, steps in workloads.sweep(axis, spark, "/root/testdata/sf0.001"):
        held = counted.Counted.of(steps)
        assert steps._jdf.queryExecution().toString().count("Exchange rangepartitioning") <= 1
        got = held.search(workloads.pairs_of(spark, held.names, 50), "link")
        assert got.count() == 50 and held.names.equals(pa.array(sorted(r[0] for r in steps.select("node").distinct().collect()), pa.int64()))
        held.destroy()


def test_pieces_join_where_a_path_goes_on(spark):
    size = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(size)
    spark.conf.set(size, 2)
    lists = [(None, [5, 6, 7, 8, 9]), (-3, [9, 8, 7]), (4, [6]), (5, [5])]
    steps = steps_of(spark.createDataFrame(lists, "path_id long, nodes array<long>"))
    held = counted.Counted.of(steps)
    assert held.bodies.count() >= 5
    spark.conf.set(size, before)
    queries = spark.createDataFrame([(1, 5, 9), (2, 9, 5), (3, 6, 5), (4, 9, 7)], "qid long, s long, t long")
    assert {r["qid"]: r["reachable"] for r in held.search(queries, "suffix").collect()} == {1: True, 2: False, 3: False, 4: True}
    with pytest.raises(ValueError, match="10 steps"):
        counted.Counted.of(steps, limit=9)


def test_paths_of_customers_are_dealt_once(spark):
    d = "/root/testdata/sf0.001"
    steps = tables.collection(spark, d, "cust_part")
    plan = steps._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning(path_id") == 1 and "hashpartitioning(path_id#" not in plan.replace("Exchange hashpartitioning(path_id#", "")
    order = [f"o{i + 1}" for i in range(6)]
    want = build_steps(tables.raw_steps(spark, d, "cust_part"), "path_id", "node", order)
    assert sorted(steps.collect()) == sorted(want.collect())


@pytest.mark.parametrize("m", ["posting", "link"])
def test_reach_of_whole_numbers_holds_no_steps_in_the_driver(spark, monkeypatch, m):
    def refused(*_, **__):
        raise ValueError("the driver holds no steps")

    monkeypatch.setattr(sequential, "snapshot", refused)
    got = queries.QUERIES[f"q_reach_{m}_cust_part"](spark, "/root/testdata/sf0.001")
    assert "MapInPandas" not in got._jdf.queryExecution().toString()
    assert got.count() == 5000


def test_answers_with_attributes_pass_by_the_driver(spark):
    got = queries.QUERIES["q_answers_with_attributes"](spark, "/root/testdata/sf0.001")
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastExchange" not in plan and "MapInPandas" not in plan
    assert got.count() > 0
