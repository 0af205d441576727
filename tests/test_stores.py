"""Stored indexes, strong components, labels, joins of streams, answers on disk."""

import random

import pytest
from pyspark.sql import functions as F

from pathreach.components import strong_components
from pathreach.operators import baselines, frontier, index, sequential, update
from pathreach.plans import workloads
from pathreach.sources.tables import collection, write_answers
from pathreach.streaming import sessions

from test_streaming import events, rows


def closure(edges, nodes):
    reach = {v: {v} for v in nodes}
    while True:
        grown = {v: set().union(seen, *[reach[w] for x in seen for w in edges.get(x, ())]) for v, seen in reach.items()}
        if grown == reach:
            return reach
        reach = grown


def graph(seed):
    rng = random.Random(seed)
    pairs = [(rng.randrange(25), rng.randrange(25)) for _ in range(32)] + [(3, 3), (3, 3), (40, 41), (41, 40)]
    out = {}
    for a, b in pairs:
        out.setdefault(a, set()).add(b)
    return pairs, closure(out, {v for p in pairs for v in p})


@pytest.mark.parametrize("seed", [1, 2])
def test_strong_components(spark, seed):
    pairs, reach = graph(seed)
    df = spark.createDataFrame([*pairs, (None, 7), (7, None)], "u long, v long")
    want = {v: min(w for w in reach[v] if v in reach[w]) for v in reach}
    assert {r["node"]: r["scc"] for r in strong_components(df).collect()} == want


def test_no_edges(spark):
    none = spark.createDataFrame([], "u long, v long")
    assert strong_components(none).collect() == [] and baselines.level_labels(none).collect() == []


def test_levels_refute_only_what_is_not_reached(spark):
    pairs, reach = graph(3)
    lab = {r["node"]: r for r in baselines.level_labels(spark.createDataFrame(pairs, "u long, v long")).collect()}
    for a in reach:
        for b in reach[a]:
            assert lab[a]["scc"] == lab[b]["scc"] or (lab[a]["level"] > lab[b]["level"] and lab[a]["low"] <= lab[b]["low"])


def test_link_store(spark):
    steps = collection(spark, "", "fig1")
    base, new = steps.filter("path_id % 2 = 0"), steps.filter("path_id % 2 = 1")
    store = update.IndexStore(spark, buckets=4, key="src_path")
    store.build(index.build_links(base))
    store.add(update.delta_links(new, base))
    want = {tuple(r) for r in index.build_links(steps).collect()}
    again = update.IndexStore.open(spark, store.path)
    assert again.key == "src_path"
    for _ in range(2):
        got = [tuple(r) for r in again.read().collect()]
        assert len(got) == len(want) and set(got) == want
        asked = new.select("path_id").distinct()
        ids = {r[0] for r in asked.collect()}
        assert {tuple(r) for r in again.lists_of(asked).collect()} == {x for x in want if x[0] in ids}
        again.merge()
    assert not again.waiting
    q = workloads.query_pairs(steps, 30)
    by = {r["qid"]: r["reachable"] for r in frontier.reach(q, steps, "posting").collect()}
    assert {r["qid"]: r["reachable"] for r in frontier.reach(q, steps, "link", again.read()).collect()} == by


def test_lists_of_reads_only_buckets_asked(spark):
    steps = collection(spark, "", "fig1")
    store = update.IndexStore(spark, buckets=16)
    store.build(index.build_postings(steps))
    one = steps.select("node").limit(1)
    assert len(store.lists_of(one).inputFiles()) == 1 < len(store.read().inputFiles())
    assert store.lists_of(steps.select("node").limit(0)).collect() == []


def test_cogrouped_lists(spark):
    steps = collection(spark, "", "fig1")
    parts = [index.pack_postings(steps.filter(f"path_id % 2 = {i}")) for i in (0, 1)]
    got = {r["node"]: r["entries"] for r in update.merge_packed(*parts).collect()}
    assert got == {r["node"]: r["entries"] for r in index.pack_postings(steps).collect()}


def test_stream_joins(spark, tmp_path):
    events(spark, f"{tmp_path}/in")
    stream = sessions.stream_events(spark, f"{tmp_path}/in/*", 10)
    batch = spark.read.parquet(f"{tmp_path}/in/a", f"{tmp_path}/in/b").withColumn("ts", F.col("ts").cast("timestamp"))
    listed = spark.createDataFrame([(1,), (3,), (3,)], "node long")
    for name, make in {"followed": lambda e: sessions.followed_by(e, "view", "view", "10 minutes", "100 days"), "listed": lambda e: sessions.on_listed_nodes(e, listed).select("event_id")}.items():
        make(stream).writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start().awaitTermination()
        assert sorted(map(tuple, spark.table(name).collect())) == sorted(map(tuple, make(batch).collect())) != []


def test_late_rows_are_counted(spark, tmp_path):
    events(spark, f"{tmp_path}/in")
    spark.createDataFrame([(900, rows()[0][1].replace(year=2020), 1, "view", 1.0, '{"k": 1}')], "event_id long, ts timestamp, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz")).write.parquet(f"{tmp_path}/late/a")
    counts = lambda folder: sessions.node_counts(sessions.stream_events(spark, folder, 10))

    def run(folder):
        q = counts(folder).writeStream.outputMode("append").foreachBatch(lambda df, n: df.write.format("noop").mode("overwrite").save()).option("checkpointLocation", f"{tmp_path}/ck").trigger(availableNow=True).start()
        q.awaitTermination()
        return sessions.late_rows(q)

    assert run(f"{tmp_path}/in/*") == 0
    (tmp_path / "late" / "a").rename(tmp_path / "in" / "c")  # the same query, started again from its checkpoint
    assert run(f"{tmp_path}/in/*") == 1


@pytest.mark.parametrize("fmt", ["csv", "json", "parquet"])
def test_answers_on_disk(spark, tmp_path, fmt):
    steps = collection(spark, "", "fig1")
    answers = sequential.search(workloads.query_pairs(steps, 20), steps, "posting").select("qid", "path")
    write_answers(answers, f"{tmp_path}/a", fmt)
    back = spark.read.format(fmt).option("header", "true").load(f"{tmp_path}/a")
    want = {r["qid"]: r["path"] or [] for r in answers.collect()}
    read = (lambda p: p.split(",") if p else []) if fmt == "csv" else (lambda p: p or [])
    assert {int(r["qid"]): read(r["path"] if "path" in back.columns else None) for r in back.collect()} == want
