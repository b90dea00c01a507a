"""The SQL and UDF surface, and the interval and as-of joins."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from trigraph.functions.partition import Partitioner
from trigraph.functions.prep import orient
from trigraph.operators.count import brute_force
from trigraph.operators.emit import type_split_emit
from trigraph.operators.kernels import compact_forward
from trigraph.operators.wedge import wedges
from trigraph.sources.graphs import edges_of


def triangle_type(pa: Column, pb: Column, pc: Column) -> Column:
    """1, 2 or 3: how many partitions a triangle's nodes lie in."""
    return F.size(F.array_distinct(F.array(pa, pb, pc)))


def triangle_type_udf():
    """The same as a vectorised function for SQL users."""

    @F.pandas_udf("int")
    def kind(a: pd.Series, b: pd.Series, c: pd.Series) -> pd.Series:
        return (1 + (a != b) + ((c != a) & (c != b))).astype("int32")

    return kind


class EmitKeys:
    """Table function emit_keys(pu, pv, rho): kind, i, j, k of each subgraph that an edge goes to."""

    def eval(self, pu: int, pv: int, rho: int):
        for r in range(rho):
            if r not in (pu, pv):
                if pu == pv:
                    yield "pair", min(pu, r), max(pu, r), None
                else:
                    yield "triple", *sorted((pu, pv, r))
        if pu != pv:
            yield "pair", min(pu, pv), max(pu, pv), None


def register_functions(spark: SparkSession) -> None:
    """node_partition, edge_lo, edge_hi as SQL expressions, triangle_type as a vectorised function, emit_keys as a table function."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION node_partition(x BIGINT, rho INT) RETURNS BIGINT RETURN pmod(x, rho)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION edge_lo(a BIGINT, b BIGINT) RETURNS BIGINT RETURN least(a, b)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION edge_hi(a BIGINT, b BIGINT) RETURNS BIGINT RETURN greatest(a, b)")
    spark.udf.register("triangle_type", triangle_type_udf())
    spark.udtf.register("emit_keys", F.udtf(EmitKeys, returnType="kind string, i int, j int, k int"))


def sql_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The definition in SQL over a view of edges."""
    edges_of(spark, sf_dir, "event_next").createOrReplaceTempView("trigraph_edges")
    return spark.sql("SELECT count(*) AS total FROM trigraph_edges x JOIN trigraph_edges y ON x.v = y.u JOIN trigraph_edges z ON z.u = x.u AND z.v = y.v")


def udaf_counts(edges: DataFrame, part: Partitioner) -> DataFrame:
    """key, seen: the kernel as an aggregate function of a key's edges, which must fit in memory."""

    @F.pandas_udf("long")
    def kernel_count(u: pd.Series, v: pd.Series) -> int:
        return int(sum(len(x[0]) for x in compact_forward(u.to_numpy(np.int64), v.to_numpy(np.int64))))

    return type_split_emit(edges, part).groupBy("key").agg(kernel_count("u", "v").alias("seen"))


def closed_by_cogroup(edges: DataFrame) -> DataFrame:
    """a, b, c: wedges met with the edges of their smaller end in one cogrouped call for each node.

    A node's wedges and edges must fit in memory: for graphs of bounded degree; kernels and joins have no such bound."""
    open_ones = wedges(orient(edges)).select(F.col("a").alias("u"), F.col("b").alias("v"), "pivot")

    def close(left: pa.Table, right: pa.Table) -> pa.Table:
        known = pa.compute.is_in(left["v"], value_set=right["v"].combine_chunks())
        hit = left.filter(known)
        ends = np.sort(np.stack([hit[c].to_numpy() for c in ("pivot", "u", "v")]), axis=0) if hit.num_rows else np.empty((3, 0), np.int64)
        return pa.table({name: pa.array(column, pa.int64()) for name, column in zip("abc", ends, strict=True)})

    return open_ones.groupBy("u").cogroup(edges.groupBy("u")).applyInArrow(close, "a long, b long, c long")


def edges_where(edges: DataFrame, attributes: DataFrame, key: str, same: str) -> DataFrame:
    """Edges whose two ends have the same value of an attribute."""
    left, right = (attributes.select(F.col(key).alias(c), F.col(same).alias(f"{c}_value")) for c in ("u", "v"))
    return edges.join(left, "u").join(right, "v").where("u_value = v_value").select("u", "v")


def _micros(c: str = "ts") -> Column:
    return F.unix_micros(F.col(c).cast("timestamp"))


def interval_pairs(events: DataFrame, seconds: int) -> DataFrame:
    """first_id, second_id: two events of a user at most so far apart, each pair once.

    An equality join on time slots of that length, the second side in its own and the slot before; the rest is checked."""
    width = seconds * 1_000_000
    a = events.select("user_id", F.col("event_id").alias("first_id"), _micros().alias("t1")).withColumn("slot", F.floor(F.col("t1") / width))
    b = events.select("user_id", F.col("event_id").alias("second_id"), _micros().alias("t2")).withColumn("own", F.floor(F.col("t2") / width))
    b = b.select("user_id", "second_id", "t2", F.explode(F.array(F.col("own"), F.col("own") - 1)).alias("slot"))
    met = a.join(b, ["user_id", "slot"])
    later = (F.col("t1") < F.col("t2")) | (F.col("t1") == F.col("t2")) & (F.col("first_id") < F.col("second_id"))
    return met.where(later & (F.col("t2") - F.col("t1") <= width)).select("first_id", "second_id")


def followed_by(events: DataFrame, first: str, second: str, seconds: int) -> DataFrame:
    """first_id, second_id: an event of the second type within so many seconds after one of the first, by user; streams too."""
    a = events.where(F.col("event_type") == first).select(F.col("user_id").alias("user1"), F.col("event_id").alias("first_id"), F.col("ts").alias("t1"))
    b = events.where(F.col("event_type") == second).select(F.col("user_id").alias("user2"), F.col("event_id").alias("second_id"), F.col("ts").alias("t2"))
    return a.join(b, (F.col("user1") == F.col("user2")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {seconds} SECONDS"))).select("first_id", "second_id")


def last_before(events: DataFrame, looked_up: str, asking: str) -> DataFrame:
    """event_id of each asking event, last_ts of the user's last looked-up event strictly before it: one sort, no join."""
    before = W.partitionBy("user_id").orderBy(_micros()).rangeBetween(W.unboundedPreceding, -1)
    seen = F.max(F.when(F.col("event_type") == looked_up, F.col("ts"))).over(before)
    return events.withColumn("last_ts", seen).where(F.col("event_type") == asking).select("event_id", "last_ts")


__all__ = ["brute_force", "closed_by_cogroup", "edges_where", "followed_by", "interval_pairs", "last_before", "register_functions", "sql_count", "triangle_type", "triangle_type_udf", "udaf_counts"]
