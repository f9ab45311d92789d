"""Streams against the same rows as tables."""

import datetime
import os

import pytest
from pyspark.sql import functions as F

from quotapath import WeightedGraph
from quotapath.operators import baselines, relational
from quotapath.streaming import incremental

T0 = datetime.datetime(2024, 1, 1)
EVENTS = "event_id long, ts timestamp, user_id long, event_type string"


@pytest.fixture(scope="module")
def events(spark, tmp_path_factory):
    rows = [(i, T0 + datetime.timedelta(minutes=i * 13 % 301), i % 3, "ab"[i % 2]) for i in range(60)]
    path = str(tmp_path_factory.mktemp("events") / "e")
    spark.createDataFrame(rows, EVENTS).repartition(3).write.parquet(path)
    return spark.read.parquet(path), spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(path)


def drained(stream, name, mode, tmp_path):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path)).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


def test_windows(events, tmp_path):
    table, stream = events
    got = drained(incremental.windowed_edges(stream, late="10 hours"), "w1", "complete", tmp_path)
    assert rows(got) == rows(incremental.windowed_edges(table)) and table.count() == got.agg(F.sum("n")).first()[0]
    assert incremental.windowed_edges(table, "1 hour", "30 minutes").agg(F.sum("n")).first()[0] == 2 * table.count()


def test_pairs_within_an_interval(events, tmp_path):
    table, stream = events
    got = drained(incremental.followed(stream, 1800, late="10 hours"), "w2", "append", tmp_path)
    want = rows(incremental.followed(table, 1800))
    assert rows(got) == want and want
    by_bins = relational.interval_join(table, table, "user_id", "ts", "ts", 1800).where("ts < r_ts")
    assert rows(by_bins.select("event_id", "r_event_id")) == sorted(((a, b) for a, b, _ in want), key=repr)


def test_degrees_and_repeats(events, tmp_path):
    _, stream = events
    edges = stream.select(F.col("user_id").alias("src"), (F.col("user_id") + 10).alias("dst"), "ts")
    got = drained(incremental.live_degrees(edges, 15), "w3", "update", tmp_path / "a")
    last = {(r["id"]): (r["degree"], r["is_hub"]) for r in got.groupBy("id").agg(F.max("degree").alias("degree"), F.max("is_hub").alias("is_hub")).collect()}
    assert last == {k: (20, True) for k in (0, 1, 2, 10, 11, 12)}
    assert drained(incremental.distinct_edges(edges, "ts", "10 hours"), "w4", "append", tmp_path / "b").count() == 3


def test_live_distances(spark):
    g = WeightedGraph.from_edges(spark.createDataFrame([(0, 1, 5), (1, 2, 5)], "src long, dst long, w long"))
    live = incremental.LiveDistances(g, 0)
    batch = spark.createDataFrame([(0, 2, 3), (2, 7, 1)], "src long, dst long, w long")
    live.apply(batch, 0)
    used = live.relaxations
    live.apply(batch, 0)  # played again
    assert {r["id"]: r["dist"] for r in live.dist.collect()} == {0: 0, 1: 5, 2: 3, 7: 4} and live.relaxations == used
    live.apply(spark.createDataFrame([(0, 1, 1)], "src long, dst long, w long"), 1)
    assert {r["id"]: r["dist"] for r in live.dist.collect()} == {r["id"]: r["dist"] for r in baselines.dijkstra_local(live.graph, 0).dist.collect()}


def test_asof(spark):
    left = spark.createDataFrame([(1, 10), (1, 20), (2, 5), (1, 9)], "k long, t long")
    right = spark.createDataFrame([(1, 10, "a"), (1, 15, "b"), (3, 1, "c")], "k long, u long, v string")
    assert rows(relational.asof_join(left, right, "k", "t", "u", "v")) == sorted([(1, 10, "a"), (1, 20, "b"), (2, 5, None), (1, 9, None)], key=repr)
    assert rows(relational.asof_join(left, right, "k", "t", "u", "v", strict=True)) == sorted([(1, 10, None), (1, 20, "b"), (2, 5, None), (1, 9, None)], key=repr)


def test_live_distances_survive_a_restart(spark, tmp_path):
    """A new object over the same folder goes on from the last whole state; a replayed batch changes nothing."""
    edges = [(0, 1, 5), (1, 2, 5), (2, 3, 1)]
    g = WeightedGraph.from_edges(spark.createDataFrame(edges, "src long, dst long, w long"))
    folder = f"file://{tmp_path}/live"
    batch = spark.createDataFrame([(0, 2, 3, "insert"), (2, 3, 0, "remove"), (3, 9, 2, None), (1, 9, 1, "insert")], "src long, dst long, w long, op string")
    first = incremental.LiveDistances(g, 0, folder)
    first.apply(batch, 0)
    want = {0: 0, 1: 5, 2: 3, 9: 6, 3: 8}
    assert {r["id"]: r["dist"] for r in first.dist.collect()} == want
    again = incremental.LiveDistances(g, 0, folder)
    assert again.done == 0
    again.apply(batch, 0)
    assert {r["id"]: r["dist"] for r in again.dist.collect()} == want and again.relaxations == 0
    again.apply(spark.createDataFrame([(0, 9, 1)], "src long, dst long, w long"), 1)
    assert {r["id"]: r["dist"] for r in incremental.LiveDistances(g, 0, folder).dist.collect()} == {0: 0, 1: 2, 2: 3, 9: 1, 3: 3}


def test_late_rows_are_counted(spark, tmp_path):
    for k, start in enumerate((0, 50, 51, 0)):  # the last file holds events that are hours late
        rows_ = [(i, T0 + datetime.timedelta(hours=start, minutes=i), 1, "a") for i in range(5)]
        spark.createDataFrame(rows_, EVENTS).coalesce(1).write.parquet(str(tmp_path / f"{k}"))
        (tmp_path / "e").mkdir(exist_ok=True)
        (one,) = (tmp_path / f"{k}").glob("part-*")
        one.rename(tmp_path / "e" / f"{k}.parquet")
        os.utime(tmp_path / "e" / f"{k}.parquet", (1_700_000_000 + k, 1_700_000_000 + k))  # read in this order
    stream = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(str(tmp_path / "e"))
    q = incremental.windowed_edges(stream, late="1 hour").writeStream.format("memory").queryName("late").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert incremental.late_rows(q) >= 1  # five events fall into one or two windows
    assert incremental.rate_edges(spark, 10).isStreaming
