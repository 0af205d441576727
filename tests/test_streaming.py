"""Streams end in the same tables as batches of the same rows."""

import datetime as dt

from pyspark.sql import functions as F

from pathreach.operators.update import IndexStore
from pathreach.streaming import sessions


def rows():
    t0 = dt.datetime(2024, 1, 1)
    out, n = [], 0
    for user in range(3):
        for minute in (0, 5, 2, 50, 55, 300, 301, 600):
            out.append((n, t0 + dt.timedelta(minutes=minute, seconds=user), user, "view", 1.0, '{"k": %d}' % (n % 5)))
            n += 1
    return out


def events(spark, folder):
    df = spark.createDataFrame(rows(), "event_id long, ts timestamp, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    df.filter("event_id < 12").coalesce(1).write.parquet(f"{folder}/a")
    df.filter("event_id >= 12").coalesce(1).write.parquet(f"{folder}/b")
    return df


def test_index_from_stream(spark, tmp_path):
    batch = events(spark, f"{tmp_path}/in").withColumn("ts", F.col("ts").cast("timestamp"))
    store = IndexStore(spark, buckets=2)
    store.build(spark.createDataFrame([], "node long, path_id long, pos int, len int"))
    stream = sessions.stream_events(spark, f"{tmp_path}/in/*")
    q = sessions.maintain_stream(stream, store, str(tmp_path / "ck"), merge_every=2)
    q.awaitTermination()
    got = {(r["path_id"], r["pos"], r["node"]) for r in store.read().collect()}
    want = set()
    closed = sessions.session_paths(batch)
    for r in closed.select("user_id", F.unix_seconds("start").alias("s"), "nodes").collect():
        want |= {(r["s"] << 31 | r["user_id"], i + 1, v) for i, v in enumerate(r["nodes"])}
    assert got <= want and got  # sessions that the watermark has not closed yet are missing
    assert len({p for p, _, _ in got}) >= 6
    again = IndexStore.open(spark, store.path)
    assert again.batches and {tuple(r) for r in again.read().collect()} == {tuple(r) for r in store.read().collect()}
    assert not again.add(store.read(), min(again.batches)) and len(again.read().collect()) == len(store.read().collect())

    # a restart that lost the commit of its batches sends them again
    before = sorted(map(tuple, again.read().collect()))
    sessions.maintain_stream(sessions.stream_events(spark, f"{tmp_path}/in/*"), again, str(tmp_path / "ck2"), merge_every=2).awaitTermination()
    assert sorted(map(tuple, again.read().collect())) == before


def test_windows(spark, tmp_path):
    batch = events(spark, f"{tmp_path}/in")
    q = sessions.node_counts(sessions.stream_events(spark, f"{tmp_path}/in/*"), late="100 days").writeStream.outputMode("complete").format("memory").queryName("counts").trigger(availableNow=True).start()
    q.awaitTermination()
    want = {(r["start"], r["node"], r["n"]) for r in sessions.node_counts(batch).collect()}
    assert {(r["start"], r["node"], r["n"]) for r in spark.table("counts").collect()} == want


def test_unique(spark, tmp_path):
    events(spark, f"{tmp_path}/in")
    events_again = spark.read.parquet(f"{tmp_path}/in/a")
    events_again.write.parquet(f"{tmp_path}/in/c")
    q = sessions.unique_events(sessions.stream_events(spark, f"{tmp_path}/in/*", 10), "100 days").writeStream.format("memory").queryName("uniq").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("uniq").count() == len(rows())
