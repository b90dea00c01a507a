"""Streams against the same functions on whole tables."""

from __future__ import annotations

import shutil

from pyspark.sql import functions as F

from trigraph.functions.canonical import canonical_edges
from trigraph.operators.count import count_triangles
from trigraph.sources import tables
from trigraph.sources.graphs import edges_of
from trigraph.streaming import incremental


def drain(stream, name, mode="append"):
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).start()
    query.processAllAvailable()
    query.stop()


def test_windows_match_the_table(spark, sf_dir):
    events = tables.load(spark, sf_dir, "events")
    folder = f"{sf_dir}/events.parquet"
    stream = spark.readStream.schema(events.schema).parquet(folder.replace("events.parquet", "events.parquet*"))
    drain(incremental.window_members(incremental.timed(stream)), "windows", "complete")
    table = incremental.window_members(events.withColumn("ts", F.col("ts").cast("timestamp")))
    assert sorted(map(tuple, spark.table("windows").collect())) == sorted(map(tuple, table.collect()))
    pairs = incremental.window_pairs(events.withColumn("ts", F.col("ts").cast("timestamp")))
    assert sorted(map(tuple, pairs.collect())) == sorted(map(tuple, incremental.member_pairs(table).collect()))


def event_stream(spark, sf_dir, folder):
    """The events in five files by time, one to a batch; and as a table with zoned times."""
    events = tables.load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))
    bounds = events.select(F.percentile(F.unix_micros("ts"), [k / 5 for k in range(1, 5)])).first()[0]
    part = sum((F.unix_micros("ts") >= b).cast("int") for b in bounds)
    for k in range(5):
        events.where(part == k).coalesce(1).write.mode("append").parquet(str(folder))
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(folder)), events


def test_sliding_and_sessions_match_the_table(spark, sf_dir, tmp_path):
    stream, events = event_stream(spark, sf_dir, tmp_path / "in")
    late = stream.withWatermark("ts", "10 minutes")
    drain(incremental.window_members(late, "20 minutes", "10 minutes"), "sliding", "complete")
    assert sorted(map(tuple, spark.table("sliding").collect())) == sorted(map(tuple, incremental.window_members(events, "20 minutes", "10 minutes").collect()))
    drain(incremental.sessions(late), "sessions", "complete")
    assert sorted(map(tuple, spark.table("sessions").collect())) == sorted(map(tuple, incremental.sessions(events).collect()))


def test_late_rows_are_dropped(spark, tmp_path):
    import datetime

    at = lambda m: datetime.datetime(2026, 1, 1) + datetime.timedelta(minutes=m)
    schema = "ts timestamp, user_id long, event_type string"
    for k, rows in enumerate(([(at(1), 1, "x"), (at(2), 2, "x")], [(at(200), 3, "x")], [(at(202), 7, "x")], [(at(3), 4, "x"), (at(201), 5, "x")], [(at(500), 6, "x")])):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(str(tmp_path / f"p{k}"))
        (tmp_path / "in").mkdir(exist_ok=True)
        shutil.copy(next((tmp_path / f"p{k}").glob("*.parquet")), tmp_path / "in" / f"{k}.parquet")
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("latestFirst", False).parquet(str(tmp_path / "in"))
    drain(incremental.window_members(incremental.timed(stream)), "late", "append")
    found = {r.start: r.users for r in spark.table("late").collect()}
    assert found == {at(0): [1, 2], at(200): [3, 5, 7]}  # user 4 came behind the watermark; the last window is still open


def test_stream_join_matches_the_table(spark, sf_dir, tmp_path):
    from trigraph.operators.sqlapi import followed_by

    stream, events = event_stream(spark, sf_dir, tmp_path / "in")
    drain(followed_by(stream.withWatermark("ts", "1 hour"), "click", "purchase", 300), "followed")
    expected = followed_by(events, "click", "purchase", 300)
    assert sorted(map(tuple, spark.table("followed").collect())) == sorted(map(tuple, expected.collect()))


def test_state_of_degrees_matches_the_table(spark, sf_dir, tmp_path):
    from trigraph.functions.prep import degrees

    edges = edges_of(spark, sf_dir, "event_next").cache()
    for k in range(4):
        edges.where(F.pmod(F.col("u") + F.col("v"), F.lit(4)) == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(edges.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    drain(incremental.growing_degrees(stream), "grown", "update")
    last = spark.table("grown").groupBy("x").agg(F.max("deg").alias("deg"))
    assert sorted(map(tuple, last.collect())) == sorted(map(tuple, degrees(edges).collect()))


def test_edges_once(spark, sf_dir, tmp_path):
    events = tables.load(spark, sf_dir, "events").limit(200)
    twice = events.union(events).select(F.col("ts").cast("timestamp").alias("ts"), (F.col("user_id") % 4).alias("u"), (F.col("user_id") % 4 + 1).alias("v"))
    twice.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(twice.schema).parquet(str(tmp_path / "in")).withWatermark("ts", "3650 days")
    drain(incremental.first_edges(stream), "once")
    assert spark.table("once").count() == spark.table("once").select("u", "v").distinct().count() == 4


def test_growing_count(spark, sf_dir, tmp_path):
    edges = edges_of(spark, sf_dir, "event_next").cache()
    total = count_triangles(edges, "brute").first()["total"]
    raw = edges.toDF("src", "dst")
    for k in range(5):
        raw.where(F.pmod(F.col("src") * 3 + F.col("dst"), F.lit(5)) == k).coalesce(1).write.parquet(str(tmp_path / f"part{k}"))
    (tmp_path / "in").mkdir()
    for k in range(5):
        for n, f in enumerate((tmp_path / f"part{k}").glob("*.parquet")):
            shutil.copy(f, tmp_path / "in" / f"{k}-{n}.parquet")
    sink = incremental.GrowingCount(spark, str(tmp_path / "store"))
    stream = spark.readStream.schema("src long, dst long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    query = stream.writeStream.foreachBatch(sink).option("checkpointLocation", str(tmp_path / "check")).start()
    query.processAllAvailable()
    query.stop()
    assert sink.total() == total == 455
    sink(canonical_edges(raw).toDF("src", "dst").limit(0), 99)
    assert sink.total() == total
