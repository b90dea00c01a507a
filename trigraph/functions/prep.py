"""Degrees, neighbourhoods, subgraphs, orientation, pruning."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trigraph.functions.components import checkpointed
from trigraph.functions.partition import Partitioner


def degrees(edges: DataFrame) -> DataFrame:
    """x, deg."""
    return edges.select(F.explode(F.array("u", "v")).alias("x")).groupBy("x").agg(F.count("*").alias("deg"))


def adjacency(edges: DataFrame) -> DataFrame:
    """x, nbrs: the sorted neighbours of each node. A hub's list is one row; use it on graphs of bounded degree."""
    both = edges.select("u", "v").union(edges.select("v", "u")).toDF("x", "y")
    return both.groupBy("x").agg(F.array_sort(F.collect_list("y")).alias("nbrs"))


def induced_subgraph(edges: DataFrame, nodes: DataFrame | None = None, where=None) -> DataFrame:
    """Edges with both ends among `nodes` (a column x), or for which where(end) holds."""
    if where is not None:
        return edges.where(where(F.col("u")) & where(F.col("v")))
    x = nodes.select(F.col(nodes.columns[0]).alias("x")).distinct()
    inside = edges.join(x, edges["u"] == x["x"], "left_semi")
    return inside.join(x, inside["v"] == x["x"], "left_semi")


def partition_subgraph(edges: DataFrame, part: Partitioner, ids: Sequence[int], outer_only: bool = False) -> DataFrame:
    """Edges of the subgraph on one, two or three partitions; outer_only leaves out those within one."""
    parted = part.parts(edges).where(F.col("pu").isin(*ids) & F.col("pv").isin(*ids))
    return (parted.where("pu <> pv") if outer_only else parted).select("u", "v")


def orient(edges: DataFrame, by: str = "degree") -> DataFrame:
    """lo, hi: each edge from its smaller end, by id or by (degree, id); "none" gives both directions."""
    if by == "id":
        return edges.select(F.col("u").alias("lo"), F.col("v").alias("hi"))
    if by == "none":
        return edges.select(F.col("u").alias("lo"), F.col("v").alias("hi")).union(edges.select("v", "u"))
    deg = degrees(edges)
    du, dv = deg.select(F.col("x").alias("u"), F.col("deg").alias("du")), deg.select(F.col("x").alias("v"), F.col("deg").alias("dv"))
    both = edges.join(du, "u").join(dv, "v")
    swap = F.col("du") > F.col("dv")  # on a tie the smaller id, u, stays first
    return both.select(F.when(swap, F.col("v")).otherwise(F.col("u")).alias("lo"), F.when(swap, F.col("u")).otherwise(F.col("v")).alias("hi"))


#: Node tables of up to so many rows, which have been counted, are broadcast: 16 bytes each.
FEW_NODES = 2_000_000


def ranked(edges: DataFrame) -> DataFrame:
    """Edges with nodes renamed by their place in the order of (degree, id), dense from 0, u < v: id order follows the degrees.

    The order is made by ranges, of which the driver gets the counts. The names reach the edges by a broadcast if there are
    few of them (FEW_NODES, counted), else by two joins; there a hub's rows are split by the adaptive plan."""
    placed = checkpointed(degrees(edges).repartitionByRange("deg", "x").sortWithinPartitions("deg", "x").select("x", F.spark_partition_id().alias("part"), F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1).alias("place")))
    counts = {r["part"]: r["count"] for r in placed.groupBy("part").count().collect()}
    begins, total = [], 0
    for part in sorted(counts):
        begins.append((part, total))
        total += counts[part]
    if total >= 1 << 31:
        raise ValueError("ranks must fit 31 bits")
    starts = edges.sparkSession.createDataFrame(begins, "part int, start long")
    names = checkpointed(placed.join(F.broadcast(starts), "part").select("x", (F.col("start") + F.col("place")).alias("rank")))
    few = F.broadcast if total <= FEW_NODES else lambda df: df
    left, right = (few(names.select(F.col("x").alias(c), F.col("rank").alias(f"r{c}"))) for c in ("u", "v"))
    return edges.join(left, "u").join(right, "v").select(F.least("ru", "rv").alias("u"), F.greatest("ru", "rv").alias("v"))


def two_core(edges: DataFrame, rounds: int = 3) -> DataFrame:
    """Peels nodes of degree 1 for so many rounds: their edges close no triangle, so counts stay."""
    for k in range(rounds):
        kept = degrees(edges).where("deg >= 2").select("x")
        edges = induced_subgraph(edges, kept)
        if k + 1 < rounds:
            edges = checkpointed(edges)
    return edges


def summary(raw: DataFrame, edges: DataFrame, triangles=None) -> DataFrame:
    """One row: nodes, raw pairs, edges, density (edges per node); with a method that lists triangles their number too."""
    n = edges.select(F.explode(F.array("u", "v")).alias("x")).agg(F.count_distinct("x").alias("nodes"))
    m = edges.agg(F.count("*").alias("edges"))
    one = n.crossJoin(raw.agg(F.count("*").alias("pairs"))).crossJoin(m).select("nodes", "pairs", "edges", (F.col("edges") / F.col("nodes")).alias("density"))
    return one.crossJoin(triangles(edges).agg(F.count("*").alias("triangles"))) if triangles else one


def input_bytes(spark, paths: Sequence[str]) -> int:
    """Size of the files of a graph's source, by the file system that Spark reads it with."""
    hadoop = spark._jvm.org.apache.hadoop.fs
    total = 0
    for p in paths:
        path = hadoop.Path(p)
        total += path.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(path).getLength()
    return total


def column_of(x: str | Column) -> Column:
    return F.col(x) if isinstance(x, str) else x
