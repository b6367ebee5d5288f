"""Snapshots of a growing graph from a stream of events (Structured Streaming).

Event time is ``ts``; a snapshot closes when the watermark passes it, and its edges never
change afterwards, so the pair-core index only gains pairs with the new snapshot.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

FIRST_DAY = "2024-01-01"


def timed(events: DataFrame) -> DataFrame:
    """``events`` with ``ts`` as an instant, which a watermark needs."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def meeting_edges(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """(hour, t, u, v): users with one event type in one clock hour, once the hour is closed.

    The batch form of the same rows is ``workloads.user_day`` before its last distinct.
    """
    m = timed(events).where("user_id is not null").withWatermark("ts", late)
    groups = m.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.array_sort(F.collect_set(F.col("user_id").cast("long"))).alias("xs"))
    u = groups.select(F.col("w.start").alias("hour"), "xs", F.posexplode("xs").alias("i", "u"))
    pairs = u.select("hour", "u", F.explode(F.slice("xs", F.col("i") + 2, F.size("xs"))).alias("v"))
    return pairs.select("hour", (F.datediff("hour", F.lit(FIRST_DAY)) + 1).alias("t"), "u", "v")


def sliding_activity(events: DataFrame, width: str = "1 day", step: str = "6 hours", late: str = "2 hours") -> DataFrame:
    """(start, event_type, n) over overlapping windows."""
    w = timed(events).withWatermark("ts", late).groupBy(F.window("ts", width, step).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return w.select(F.col("w.start").alias("start"), "event_type", "n")


def user_sessions(events: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """(user_id, start, end, n): bursts of a user's events without a gap."""
    s = timed(events).where("user_id is not null").withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return s.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def distinct_events(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """Events without redelivered copies (by id, within the watermark)."""
    return timed(events).withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def followed_events(left: DataFrame, right: DataFrame, within: str = "10 minutes", late: str = "2 hours") -> DataFrame:
    """(user_id, first_id, then_id): events of two streams by one user, the second within a time.

    Both sides carry a watermark and the condition bounds event time, so state is dropped
    once no partner can come.
    """
    a = timed(left).where("user_id is not null").select(F.col("user_id"), F.col("event_id").alias("first_id"), F.col("ts").alias("ts1")).withWatermark("ts1", late)
    b = timed(right).where("user_id is not null").select(F.col("user_id").alias("u2"), F.col("event_id").alias("then_id"), F.col("ts").alias("ts2")).withWatermark("ts2", late)
    on = (F.col("user_id") == F.col("u2")) & (F.col("ts2") > F.col("ts1")) & (F.col("ts2") <= F.col("ts1") + F.expr(f"interval {within}"))
    return a.join(b, on).select("user_id", "first_id", "then_id")


def with_segments(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Events of a stream with a column of a static table, joined by user."""
    return events.join(customers.select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id", "left")


def late_events(batch: DataFrame, closed_before) -> DataFrame:
    """(event_type, late): rows of a micro-batch that came after their snapshot was closed."""
    return timed(batch).where(F.col("ts") < F.lit(closed_before)).groupBy("event_type").agg(F.count(F.lit(1)).alias("late"))


def growing_series(edges: DataFrame, keep: int = 400) -> DataFrame:
    """(u, v, series): for each pair its active snapshots so far, emitted as they grow.

    State per pair is at most ``keep`` snapshot numbers.
    """

    def grow(key, batches, state) -> Iterator:
        import pandas as pd

        have = set(state.get[0]) if state.exists else set()
        before = len(have)
        for pdf in batches:
            have.update(int(t) for t in pdf["t"])
        series = sorted(have)[-keep:]
        state.update((series,))
        if len(have) != before:
            yield pd.DataFrame({"u": [key[0]], "v": [key[1]], "series": [series]})

    return edges.select("t", "u", "v").groupBy("u", "v").applyInPandasWithState(grow, "u long, v long, series array<int>", "series array<int>", "update", "NoTimeout")


def append_closed(edges_path: str, index_path: str):
    """A ``foreachBatch`` sink: appends closed snapshots, and to the pair-core index the
    pairs of new with old and new snapshots.  A replayed batch adds nothing twice."""

    def sink(batch: DataFrame, epoch: int) -> None:
        from recurgraph.operators.pair_index import build_pair_index
        from recurgraph.runtime import cut

        spark = batch.sparkSession
        new = cut(batch.select("t", "u", "v").distinct())
        if new.isEmpty():
            return
        try:
            old = spark.read.parquet(edges_path)
            new = cut(new.join(old, ["t", "u", "v"], "left_anti"))
            every = cut(old.union(new))
        except Exception as e:  # the first batch finds no files
            if "PATH_NOT_FOUND" not in str(e):
                raise
            every = new
        times = F.broadcast(new.select("t").distinct())
        built = build_pair_index(every)
        touched = built.join(times, (F.col("ts") == F.col("t")) | (F.col("te") == F.col("t")), "left_semi")
        touched.write.mode("append").parquet(f"{index_path}/epoch={epoch}")
        new.write.mode("append").parquet(edges_path)

    return sink
