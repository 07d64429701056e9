"""Each streaming operator against its batch twin."""

import time

import pytest
from pyspark.sql import functions as F

from closegroups.functions.kernels import minimal_diameters
from closegroups.model import GroupQuery
from closegroups.operators import tree
from closegroups.plans.index import build_index
from closegroups.streaming import groups

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """Events in four files by time, written one after another, since a stream reads files in the order of their writing."""
    path = tmp_path_factory.mktemp("events")
    own = spark.read.parquet(f"{SF}/events.parquet")
    cuts = own.select(F.percentile_approx(F.col("ts").cast("timestamp").cast("double"), [0.25, 0.5, 0.75], 10_000).alias("c")).first().c
    at = F.col("ts").cast("timestamp").cast("double")
    for low, high in zip([float("-inf"), *cuts], [*cuts, float("inf")], strict=True):
        own.where((at > low) & (at <= high)).coalesce(1).write.mode("append").parquet(f"file://{path}/e")
        time.sleep(0.05)  # modification times tell the files apart
    return f"file://{path}/e"


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_windows_equal_batch(spark, folder):
    batch = spark.read.parquet(folder).withColumn("at", F.col("ts").cast("timestamp"))
    stream = groups.event_stream(spark, folder)
    for name, op in (("tumbling", groups.tumbling), ("sliding", groups.sliding), ("sessions", groups.sessions)):
        assert rows(groups.run_to_end(op(stream), f"t_{name}")) == rows(op(batch))


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    day = lambda d, n: spark.createDataFrame([(d * 100 + i, f"2024-01-{d:02d} 12:00:00", 1, "view", 1.0, "{}") for i in range(n)], "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    path = f"file://{tmp_path}/late"
    for d, n in ((1, 5), (10, 7), (20, 3), (2, 4)):  # the last file is late by more than a day
        day(d, n).coalesce(1).write.mode("append").parquet(path)
        time.sleep(0.05)
    query = groups.tumbling(groups.event_stream(spark, path)).writeStream.format("memory").queryName("t_late").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    dropped = sum(s["numRowsDroppedByWatermark"] for p in query.recentProgress for s in p["stateOperators"])
    assert dropped >= 1 and {r.begin.day: r.n for r in spark.table("t_late").collect()}.items() >= {1: 5, 10: 7}.items()
    assert not any(r.begin.day == 2 for r in spark.table("t_late").collect())


def test_once(spark, folder):
    doubled = groups.event_stream(spark, folder).union(groups.event_stream(spark, folder))
    got = groups.run_to_end(groups.once(doubled, "60 days"), "t_once", "append")
    assert got.count() == spark.read.parquet(folder).count()


def test_index_follows_the_stream(spark, folder, tmp_path):
    index = f"file://{tmp_path}/index"
    points = groups.points_of(groups.event_stream(spark, folder, 2))
    groups.keep_indexed(points, index, f"file://{tmp_path}/c", 9, 200).awaitTermination()
    whole = build_index(groups.points_of(spark.read.parquet(folder)), 9, 200)
    q = {0: GroupQuery((1, 2, 3))}
    kept = groups.latest(spark, index)
    assert rows(tree.search(kept, q)) == rows(tree.search(whole, q)) and kept.tuples.count() == whole.tuples.count()
    # Without the stream's checkpoint all batches come again: each finds its version and is left out.
    before = groups.versions(spark, index)
    groups.keep_indexed(points, index, f"file://{tmp_path}/c2", 9, 200).awaitTermination()
    assert groups.versions(spark, index) == before == [0, 1] and groups.latest(spark, index).tuples.count() == whole.tuples.count()


def test_best_groups_end_like_batch(spark, folder):
    side, terms = 16384, (1, 2)
    points = groups.points_of(groups.event_stream(spark, folder, 2))
    got = groups.run_to_end(groups.best_groups(points, side, terms), "t_best", "update")
    last = got.groupBy("node").agg(F.min("d").alias("d"))
    assert rows(last) == rows(minimal_diameters(groups.points_of(spark.read.parquet(folder)), side, terms))
