"""The wedge-join baseline: pairs of neighbours around each pivot, then those pairs that are edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trigraph.functions.prep import orient


def wedges(oriented: DataFrame) -> DataFrame:
    """pivot, a < b: two ends of one pivot's outgoing edges."""
    one, two = (oriented.select(F.col("lo").alias(f"p{n}"), F.col("hi").alias(f"h{n}")) for n in "12")
    return one.join(two, (F.col("p1") == F.col("p2")) & (F.col("h1") < F.col("h2"))).select(F.col("p1").alias("pivot"), F.col("h1").alias("a"), F.col("h2").alias("b"))


def wedge_triangles(edges: DataFrame, orientation: str = "degree") -> DataFrame:
    """a < b < c of the closed wedges; once each, but three times with orientation "none"."""
    open_ones = wedges(orient(edges, orientation))
    closed = open_ones.join(edges.select(F.col("u").alias("a"), F.col("v").alias("b")), ["a", "b"])
    ends = F.array_sort(F.array("pivot", "a", "b"))
    return closed.select(ends.alias("t")).select(F.col("t")[0].alias("a"), F.col("t")[1].alias("b"), F.col("t")[2].alias("c"))


def wedge_volume(edges: DataFrame) -> DataFrame:
    """orientation, wedges: what round one would emit, from the out-degrees alone (decimal: hubs overflow integers)."""
    out = None
    for by in ("none", "id", "degree"):
        k = F.col("k").cast("decimal(19,0)")
        one = orient(edges, by).groupBy("lo").agg(F.count("*").alias("k")).agg(F.coalesce(F.sum(k * (k - 1) / 2), F.lit(0)).cast("long").alias("wedges")).select(F.lit(by).alias("orientation"), "wedges")
        out = one if out is None else out.union(one)
    return out
