"""Replayed streams give what batch plans give."""

import pytest

from recurgraph.sources import workloads as w
from recurgraph.streaming import snapshots as st


@pytest.fixture(scope="module")
def events(spark, small):
    return spark.read.parquet(f"{small}/events.parquet")


@pytest.fixture()
def stream(spark, events, tmp_path):
    """The events in time order as five files, and a last one that closes all windows."""
    src = tmp_path / "src"
    from pyspark.sql import functions as F

    ordered = events.orderBy("ts")
    ordered.repartitionByRange(5, "ts").sortWithinPartitions("ts").write.parquet(str(src))
    end = events.limit(1).withColumn("ts", F.lit("2030-01-01").cast(events.schema["ts"].dataType)).withColumn("user_id", F.lit(-1).cast("long"))
    end.write.mode("append").parquet(str(src))
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(src))


def drain(df, name, mode, tmp_path):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return df.sparkSession.table(name)


def test_snapshots_equal_batch(spark, small, stream, tmp_path):
    got = drain(st.meeting_edges(stream, "40 days"), "meeting", "append", tmp_path)
    want = w.user_day(spark, small)
    assert sorted(map(tuple, got.select("t", "u", "v").distinct().collect())) == sorted(map(tuple, want.collect()))


def test_sessions_and_windows_equal_batch(spark, events, stream, tmp_path):
    got = drain(st.user_sessions(stream, late="40 days"), "sessions", "append", tmp_path)
    want = st.user_sessions(events)  # in a batch the watermark says nothing
    key = lambda df: sorted((r.user_id, r.start, r.end, r.n) for r in df.collect() if r.user_id != -1)
    assert key(got) == key(want)


def test_growing_series(spark, tmp_path):
    (tmp_path / "edges").mkdir()
    for i, rows in enumerate([[(1, 1, 2), (1, 2, 3)], [(2, 1, 2)], [(2, 1, 2), (4, 2, 3)]]):
        spark.createDataFrame(rows, "t int, u long, v long").coalesce(1).write.mode("append").parquet(str(tmp_path / "edges"))
    s = spark.readStream.schema("t int, u long, v long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "edges"))
    got = drain(st.growing_series(s), "series", "update", tmp_path).collect()
    last = {}
    for r in got:
        if len(r.series) > len(last.get((r.u, r.v), [])):
            last[r.u, r.v] = r.series
    assert last == {(1, 2): [1, 2], (2, 3): [1, 4]}


def test_closed_snapshots_extend_the_index(spark, tmp_path):
    from recurgraph.operators.pair_index import build_pair_index

    worked = w.worked(spark)
    sink = st.append_closed(str(tmp_path / "e"), str(tmp_path / "i"))
    for epoch, cond in enumerate(("t <= 4", "t between 5 and 8", "t > 8", "t > 8")):
        sink(worked.where(cond), epoch)
    got = spark.read.parquet(str(tmp_path / "i")).select("u", "k", "ts", "te")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, build_pair_index(worked).collect()))
    assert spark.read.parquet(str(tmp_path / "e")).count() == worked.count()


def test_joined_streams_equal_batch(spark, events, stream, tmp_path):
    from pyspark.sql import functions as F

    kinds = [r[0] for r in events.select("event_type").distinct().orderBy("event_type").limit(2).collect()]
    two = lambda df: [df.where(F.col("event_type") == k) for k in kinds]
    got = drain(st.followed_events(*two(stream), "6 hours", "40 days"), "followed", "append", tmp_path)
    want = st.followed_events(*two(events), "6 hours")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) and want.count() > 0


def test_static_join_and_late_rows(spark, events, small):
    c = spark.read.parquet(f"{small}/customer.parquet")
    assert st.with_segments(events, c).count() == events.count()
    late = sum(r.late for r in st.late_events(events, "2024-01-05").collect())
    assert late == events.where("ts < '2024-01-05'").count() > 0
