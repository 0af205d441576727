"""Streams of events: sessions to paths, node counts, and index maintenance."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import build_steps
from ..operators.index import build_postings
from ..operators.update import IndexStore

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def stream_events(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def node_counts(events: DataFrame, size: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Events of each node and tumbling (or sliding) window, late rows dropped."""
    node = F.get_json_object("props", "$.k").cast("long")
    seen = events.withWatermark("ts", late) if events.isStreaming else events
    return seen.groupBy(F.window("ts", size, slide or size), node.alias("node")).agg(F.count(F.lit(1)).alias("n")).select("window.start", "node", "n")


def session_paths(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """(user_id, start, nodes): the events of a session in order, repeats at their first
    place. A session's list is bounded by its gap; out-of-order rows are put in order."""
    seen = events.withWatermark("ts", late) if events.isStreaming else events
    rows = seen.select("user_id", "ts", "event_id", F.get_json_object("props", "$.k").cast("long").alias("node")).filter("node IS NOT NULL")
    lists = rows.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", "node"))).alias("x"))
    return lists.select("user_id", F.col("w.start").alias("start"), F.array_distinct(F.transform("x", lambda e: e["node"])).alias("nodes"))


def unique_events(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def on_listed_nodes(events: DataFrame, listed: DataFrame) -> DataFrame:
    """Events whose node is in a stored one-column table, which is read anew each batch."""
    node = F.get_json_object("props", "$.k").cast("long")
    return events.withColumn("node", node).join(listed.select(F.col(listed.columns[0]).cast("long").alias("node")).distinct(), "node", "left_semi")


def followed_by(events: DataFrame, first: str, then: str, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """(user_id, event_id, next_id): an event of one type and each event of another that its
    user has at that time or up to `within` later. State is held for `within` and the delay."""
    seen = events.withWatermark("ts", late) if events.isStreaming else events
    a = seen.filter(F.col("event_type") == first).select("user_id", "event_id", F.col("ts").alias("at"))
    b = seen.filter(F.col("event_type") == then).select(F.col("user_id").alias("who"), F.col("event_id").alias("next_id"), F.col("ts").alias("next_at"))
    met = a.join(b, F.expr(f"user_id = who AND next_at >= at AND next_at <= at + INTERVAL {within}"))
    return met.select("user_id", "event_id", "next_id")


def late_rows(query) -> int:
    """Rows that a finished query dropped because its watermark had passed them."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def maintain_stream(events: DataFrame, store: IndexStore, checkpoint: str, merge_every: int = 4):
    """Build paths from finished sessions and keep a posting index up to date.

    The batch's entries and its number enter the store's manifest together, so a batch that
    comes again after a restart (open the store anew by `IndexStore.open`) adds nothing. A
    path's id is the second at which the session starts (32 bits) and the user (31 bits);
    ids beyond these stop the stream with an error.
    """
    second, user = F.unix_seconds("start"), F.col("user_id").cast("long")
    fits = user.between(0, (1 << 31) - 1) & second.between(0, (1 << 32) - 1)
    path_id = F.when(fits, F.shiftleft(second, 31).bitwiseOR(user)).otherwise(F.raise_error(F.lit("user or time beyond the range of path ids")).cast("long"))

    def batch(df: DataFrame, number: int) -> None:
        rows = df.select(path_id.alias("path_id"), F.posexplode("nodes").alias("o", "node"))
        new = build_postings(build_steps(rows, "path_id", "node", ["o"]))
        if not store.add(new, number):
            new.write.format("noop").mode("overwrite").save()  # the state commits only if all rows were read
        elif number % merge_every == merge_every - 1:
            store.merge()

    return session_paths(events).writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def overlaps(spans: DataFrame) -> DataFrame:
    """(day, user_id, others): with how many spans of other users each span (user_id, day, a, b)
    of a day meets; a user has one a day, and spans that meet none give no row.

    Those of the day that have begun by the span's end, less those that have ended before its
    beginning, less the span itself: two running counts over the sorted ends, not pairs.
    """
    known = spans.filter("user_id IS NOT NULL AND day IS NOT NULL AND a IS NOT NULL")
    # at one second beginnings stand before ends
    ends = [known.select("day", "user_id", F.col(t).alias("t"), F.lit(kind).alias("kind")) for kind, t in enumerate("ab")]
    over = Window.partitionBy("day").orderBy("t", "kind").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    begun, ended = (F.sum((F.col("kind") == kind).cast("long")).over(over) for kind in (0, 1))
    met = ends[0].unionByName(ends[1]).select("day", "user_id", F.when(F.col("kind") == 1, begun).otherwise(-ended).alias("n"))
    return met.groupBy("day", "user_id").agg((F.sum("n") - 1).alias("others")).filter("others > 0")
