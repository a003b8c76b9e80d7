"""Streams of files against the same rows as a batch."""

from collections import Counter

import pytest
from pyspark.sql import functions as F

from anonclust.streaming import releases as R

SF = "/root/testdata/sf0.001"
SCHEMA = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double"


@pytest.fixture(scope="module")
def arrivals(spark, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("events"))
    events = spark.read.parquet(f"{SF}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value").orderBy("ts").limit(200)
    rows = events.collect()
    for k in range(2):
        spark.createDataFrame(rows[100 * k : 100 * k + 100], SCHEMA).coalesce(1).write.mode("append").parquet(folder)
    return folder, rows


def run(stream, spark, name, tmp_path, mode="append"):
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    query.awaitTermination(300)
    return spark.table(name).collect()


def test_windows_count_every_arrival(spark, arrivals, tmp_path):
    folder, rows = arrivals
    stream = R.read_dir(spark, folder, SCHEMA)
    got = run(R.window_counts(stream, "ts", "1 hour", by=["event_type"]), spark, "windows", tmp_path, "complete")
    want = Counter((r.ts.replace(minute=0, second=0, microsecond=0), r.event_type) for r in rows)
    assert {(r.window.start, r.event_type): r.n for r in got} == dict(want)


def test_assignment_equals_the_batch(spark, arrivals, tmp_path):
    folder, rows = arrivals
    centres = spark.createDataFrame([(2.0,), (10.0,), (50.0,)], "x double")
    got = run(R.assign(R.read_dir(spark, folder, SCHEMA), centres, "value"), spark, "assigned", tmp_path)
    assert len(got) == len(rows)
    assert all(r.dist == min(abs(r.value - c) for c in (2.0, 10.0, 50.0)) == abs(r.value - r.center) for r in got)
    with pytest.raises(ValueError):
        R.assign(R.read_dir(spark, folder, SCHEMA), centres, "value", bound=2)


def test_buffered_release_stands_for_r_arrivals(spark, arrivals, tmp_path):
    folder, rows = arrivals
    got = run(R.buffered_release(R.read_dir(spark, folder, SCHEMA), F.col("event_type"), 15), spark, "buffered", tmp_path)
    assert got and all(r.num_points >= 15 and r.how == "released" for r in got)
    held, total = Counter(), Counter(r.event_type for r in rows)
    for r in got:
        held[r.cell] += r.num_points
    assert all(held[c] <= n < held[c] + 15 for c, n in total.items())


def test_delayed_release_withholds_small_cells(spark, arrivals, tmp_path):
    folder, rows = arrivals
    stream = R.read_dir(spark, folder, SCHEMA)
    got = run(R.delayed_release(stream, "ts", F.col("event_type"), 3, "1 day", "1 minute"), spark, "delayed", tmp_path)
    want = Counter((r.ts.replace(hour=0, minute=0, second=0, microsecond=0), r.event_type) for r in rows)
    assert got and all(r.num_points >= 3 and want[r.window.start, r.cell] == r.num_points for r in got)


def test_batches_are_clustered_by_themselves(spark, arrivals, tmp_path):
    folder, rows = arrivals
    solve = lambda batch, number: batch.groupBy("event_type").agg(F.count("*").alias("n"), F.lit(number).alias("at"))
    query = R.cluster_batches(R.read_dir(spark, folder, SCHEMA), solve, str(tmp_path / "out"), str(tmp_path / "ck")).trigger(availableNow=True).start()
    query.awaitTermination(300)
    got = spark.read.parquet(str(tmp_path / "out"))
    assert got.agg(F.sum("n")).first()[0] == len(rows) and got.select("batch").distinct().count() == 2


def test_dedup_and_stream_join(spark, arrivals, tmp_path):
    folder, rows = arrivals
    stream = R.read_dir(spark, folder, SCHEMA)
    again = stream.union(R.read_dir(spark, folder, SCHEMA))
    got = run(R.dedup(again, "ts", ["event_id"], "1 day"), spark, "dedup", tmp_path)
    assert Counter(r.event_id for r in got) == Counter(r.event_id for r in rows)
    joined = run(R.pairs_within(stream.where("event_type = 'click'"), R.read_dir(spark, folder, SCHEMA).where("event_type = 'purchase'"), "user_id", "ts", "1 HOUR", "1 day"), spark, "joined", tmp_path)
    want = sum(1 for a in rows for b in rows if a.event_type == "click" and b.event_type == "purchase" and a.user_id == b.user_id and 0 <= (b.ts - a.ts).total_seconds() <= 3600)
    assert len(joined) == want


def test_latest_release_before_a_row(spark):
    rows = spark.createDataFrame([("a", 5, "x"), ("a", 1, "y"), ("b", 9, "z"), ("c", 2, "w"), ("a", 3, "t")], "cell string, at int, tag string")
    releases = spark.createDataFrame([("a", 3, 10), ("a", 4, 11), ("a", 8, 12), ("b", 1, 20)], "cell string, released int, size int")
    got = {(r.cell, r.tag): (r.released, r.size) for r in R.latest_before(rows, releases, "cell", "at", "released").collect()}
    assert got == {("a", "x"): (4, 11), ("a", "y"): (None, None), ("b", "z"): (1, 20), ("c", "w"): (None, None), ("a", "t"): (3, 10)}
