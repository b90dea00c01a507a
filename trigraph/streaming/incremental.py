"""Streams: windowed edges, and triangle counts that follow a growing graph."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from trigraph.functions.canonical import canonical_edges


def timed(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    """Events with a zoned time and a watermark."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def window_members(events: DataFrame, length: str = "10 minutes", slide: str | None = None) -> DataFrame:
    """start, event_type, users: the distinct users of each window and type; works on streams and tables alike."""
    span = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.groupBy(span, "event_type").agg(F.sort_array(F.collect_set("user_id")).alias("users")).select(F.col("window.start").alias("start"), "event_type", "users")


def window_pairs(events: DataFrame, length: str = "10 minutes") -> DataFrame:
    """start, event_type, src < dst: member_pairs() of a table, as a join of distinct members: no row holds a window's users,
    and the adaptive plan splits a window of very many."""
    rows = events.select(F.window("ts", length)["start"].alias("start"), "event_type", "user_id").where("user_id is not null").distinct()
    one, two = rows.withColumnRenamed("user_id", "src"), rows.withColumnRenamed("user_id", "dst")
    return one.join(two, ["start", "event_type"]).where("src < dst").select("start", "event_type", "src", "dst")


def member_pairs(members: DataFrame) -> DataFrame:
    """start, event_type, src < dst: all pairs of a window's users; for streams, whose windows' users make one row each."""
    pairs = F.flatten(F.transform("users", lambda a: F.transform(F.filter("users", lambda b: b > a), lambda b: F.struct(a.alias("src"), b.alias("dst")))))
    return members.select("start", "event_type", F.inline(pairs))


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """user_id, start, events of each session."""
    return events.groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("events")).select("user_id", F.col("session_window.start").alias("start"), "events")


def first_edges(pairs: DataFrame) -> DataFrame:
    """Edges of a stream, each once within its watermark."""
    return pairs.dropDuplicatesWithinWatermark(["u", "v"])


def new_triangles(store: DataFrame, fresh: DataFrame) -> DataFrame:
    """a, b, c: the triangles of the grown graph with at least one fresh edge, each once.

    Each fresh edge is a base; the neighbours of its end of lower degree are tried against the other end. A triangle found
    from several bases is kept for the smallest one only. Only edges that touch a fresh one's ends are moved."""
    every = store.select("u", "v", F.lit(0).alias("new")).union(fresh.select("u", "v", F.lit(1).alias("new")))
    both = every.union(every.select("v", "u", "new")).toDF("x", "y", "new")
    touched = fresh.select(F.explode(F.array("u", "v")).alias("x")).distinct()
    near = both.join(touched, "x", "left_semi")
    deg = near.groupBy("x").agg(F.count("*").alias("deg"))
    du, dv = (deg.select(F.col("x").alias(c), F.col("deg").alias(f"d{c}")) for c in ("u", "v"))
    based = fresh.select("u", "v").join(du, "u").join(dv, "v")
    swap = F.col("du") > F.col("dv")
    based = based.select("u", "v", F.when(swap, F.col("v")).otherwise(F.col("u")).alias("lo"), F.when(swap, F.col("u")).otherwise(F.col("v")).alias("hi"))
    left = near.select(F.col("x").alias("lo"), F.col("y").alias("w"), F.col("new").alias("nl"))
    right = near.select(F.col("x").alias("hi"), F.col("y").alias("w"), F.col("new").alias("nh"))
    hits = based.join(left, "lo").join(right, ["hi", "w"])
    base = F.struct("u", "v")
    side = lambda x: F.struct(F.least(x, "w").alias("u"), F.greatest(x, "w").alias("v"))
    first = ((F.col("nl") == 0) | (base < side("lo"))) & ((F.col("nh") == 0) | (base < side("hi")))
    t = F.array_sort(F.array("u", "v", "w"))
    return hits.where(first).select(t[0].alias("a"), t[1].alias("b"), t[2].alias("c"))


def growing_degrees(edges: DataFrame) -> DataFrame:
    """x, deg: each node's degree so far, as state of its own; every batch gives the nodes that got new edges.

    On a stream the state outlives the batch (output mode update); edges must come once, see first_edges(). The batch twin is
    prep.degrees()."""
    ends = edges.select(F.explode(F.array("u", "v")).alias("x"))

    def count(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        deg = (state.get[0] if state.exists else 0) + sum(map(len, batches))
        state.update((deg,))
        yield pd.DataFrame({"x": [key[0]], "deg": [deg]})

    return ends.groupBy("x").applyInPandasWithState(count, "x long, deg long", "deg long", "update", GroupStateTimeout.NoTimeout)


class GrowingCount:
    """A foreachBatch sink: stores the edges of each batch once and adds up the triangles they close.

    A batch's edges and count are written under its id, so a batch that is delivered again replaces itself."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def edges(self, before: int | None = None) -> DataFrame:
        try:
            stored = self.spark.read.schema("u long, v long, batch long").parquet(f"{self.path}/edges")
        except Exception as e:
            if "PATH_NOT_FOUND" not in str(e):
                raise
            stored = self.spark.createDataFrame([], "u long, v long, batch long")
        return (stored if before is None else stored.where(F.col("batch") < before)).select("u", "v")

    def __call__(self, batch: DataFrame, number: int) -> None:
        store = self.edges(number)
        fresh = canonical_edges(batch).join(store, ["u", "v"], "left_anti")
        fresh.write.mode("overwrite").parquet(f"{self.path}/edges/batch={number}")
        fresh = self.spark.read.parquet(f"{self.path}/edges/batch={number}")
        n = new_triangles(store, fresh).agg(F.count("*").alias("triangles"))
        n.write.mode("overwrite").parquet(f"{self.path}/counts/batch={number}")

    def total(self) -> int:
        return self.spark.read.parquet(f"{self.path}/counts").agg(F.sum("triangles")).first()[0] or 0
