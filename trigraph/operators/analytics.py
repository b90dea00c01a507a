"""Measures built on triangles: clustering, transitivity, supports, trusses, triangle connectivity."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trigraph.functions.components import checkpointed, connected_components, stored
from trigraph.functions.prep import degrees
from trigraph.operators.blocks import run_blocks
from trigraph.operators.wedge import wedge_triangles


def triangles_per_node(edges: DataFrame, triangles: DataFrame | None = None) -> DataFrame:
    """x, triangles; nodes without any have 0. Without a list of triangles they are counted by blocks, of which no list is made."""
    if triangles is None:
        edges = stored(edges)
        per = run_blocks(edges, "node")
    else:
        per = triangles.select(F.explode(F.array("a", "b", "c")).alias("x")).groupBy("x").agg(F.count("*").alias("n"))
    return degrees(edges).join(per, "x", "left").select("x", F.coalesce("n", F.lit(0)).alias("triangles"))


def edge_support(edges: DataFrame, triangles: DataFrame | None = None) -> DataFrame:
    """u, v, support: the triangles over each edge; without a list of triangles counted by blocks."""
    if triangles is None:
        edges = stored(edges)
        per = run_blocks(edges, "edge")
    else:
        sides = F.array(*[F.struct(F.col(x).alias("u"), F.col(y).alias("v")) for x, y in (("a", "b"), ("a", "c"), ("b", "c"))])
        per = triangles.select(F.inline(sides)).groupBy("u", "v").agg(F.count("*").alias("n"))
    return edges.join(per, ["u", "v"], "left").select("u", "v", F.coalesce("n", F.lit(0)).alias("support"))


def local_clustering(edges: DataFrame) -> DataFrame:
    """x, deg, triangles, clustering; null for degrees below two."""
    edges = stored(edges)
    both = triangles_per_node(edges).join(degrees(edges), "x")
    return both.select("x", "deg", "triangles", F.round(F.try_divide(2.0 * F.col("triangles"), F.col("deg") * (F.col("deg") - 1)), 9).alias("clustering"))


def average_clustering(edges: DataFrame) -> DataFrame:
    """over_two: the mean over nodes of degree two or more; over_all: all nodes, others counting 0."""
    c = local_clustering(edges)
    return c.agg(F.round(F.avg("clustering"), 6).alias("over_two"), F.round(F.avg(F.coalesce("clustering", F.lit(0.0))), 6).alias("over_all"))


def transitivity(edges: DataFrame) -> DataFrame:
    """triangles, paths (of two edges), transitivity = 3 triangles / paths."""
    edges = stored(edges)
    t = run_blocks(edges, "count").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("triangles"))
    p = degrees(edges).agg(F.sum(F.expr("deg * (deg - 1) div 2")).alias("paths"))
    return t.crossJoin(p).select("triangles", "paths", F.round(3.0 * F.col("triangles") / F.col("paths"), 6).alias("transitivity"))


def k_truss(edges: DataFrame, k: int) -> DataFrame:
    """The largest subgraph whose every edge lies in k - 2 of its triangles or more.

    Triangles are found once; each round drops the edges of too little support and the triangles over them."""
    edges = checkpointed(edges)
    left = checkpointed(wedge_triangles(edges))
    while True:
        weak = checkpointed(edge_support(edges, left).where(F.col("support") < k - 2).select("u", "v"))
        if weak.isEmpty():
            return edges
        edges = checkpointed(edges.join(weak, ["u", "v"], "left_anti"))
        for x, y in (("a", "b"), ("a", "c"), ("b", "c")):
            left = left.join(weak.select(F.col("u").alias(x), F.col("v").alias(y)), [x, y], "left_anti")
        left = checkpointed(left)


def _code(x: str) -> Column:
    """An id as a text whose order is that of the ids, negative ones too."""
    return F.lpad((F.col(x).cast("decimal(20,0)") + F.lit("9223372036854775808").cast("decimal(20,0)")).cast("decimal(20,0)").cast("string"), 20, "0")


def _shown(code: Column) -> Column:
    """The id back from its code, as 19 digits (a minus before them)."""
    x = (code.cast("decimal(20,0)") - F.lit("9223372036854775808").cast("decimal(20,0)")).cast("long")
    return F.when(x < 0, F.concat(F.lit("-"), F.lpad(F.abs(x.cast("decimal(20,0)")).cast("string"), 19, "0"))).otherwise(F.lpad(x.cast("string"), 19, "0"))


def triangle_components(edges: DataFrame) -> DataFrame:
    """u, v, component: edges joined by shared triangles; a component is named by its smallest edge, as "u-v" of padded ids."""
    name = lambda x, y: F.concat_ws("-", _code(x), _code(y))
    links = wedge_triangles(edges).select(F.inline(F.array(F.struct(name("a", "b").alias("p"), name("a", "c").alias("q")), F.struct(name("a", "b").alias("p"), name("b", "c").alias("q")))))
    found = connected_components(links, "p", "q")
    named = edges.withColumn("name", name("u", "v"))
    smallest = F.split(F.coalesce("component", "name"), "-")
    return named.join(found, named["name"] == found["node"], "left").select("u", "v", F.concat_ws("-", _shown(smallest[0]), _shown(smallest[1])).alias("component"))


def low_clustering_nodes(edges: DataFrame, least_degree: int, top: int) -> DataFrame:
    """Nodes of many neighbours that hardly know each other: the usual sign of made-up accounts."""
    return local_clustering(edges).where(F.col("deg") >= least_degree).orderBy("clustering", F.desc("deg"), "x").limit(top)


def clustering_by(edges: DataFrame, attributes: DataFrame, key: str, group: str) -> DataFrame:
    """group, nodes, triangles, clustering: mean local clustering of each value of an attribute of the nodes, and over all (null)."""
    c = local_clustering(edges).join(attributes.select(F.col(key).alias("x"), F.col(group).alias("group")), "x")
    return c.rollup("group").agg(F.count("*").alias("nodes"), F.sum("triangles").alias("triangles"), F.round(F.avg("clustering"), 6).alias("clustering"))
