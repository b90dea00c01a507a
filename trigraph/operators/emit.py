"""The keyed copies of edges that the partitioned methods shuffle: (key, u, v, mark).

A key names a pair or a triple of partitions (or one), packed into one integer. mark is 0 for an edge across partitions, 1 for
one within a partition, 2 for one within a partition in the copy that owns the triangles wholly within. Of a triangle's
three edges none, one or three lie within a partition, which tells its type in any subgraph whatever the partitioner."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trigraph.functions.partition import Partitioner


def pair_key(a: Column, b: Column, rho: int) -> Column:
    return (a * rho + b).cast("long")


def triple_key(a: Column, b: Column, c: Column, rho: int) -> Column:
    return (F.lit(rho * rho) + (a.cast("long") * rho + b) * rho + c).cast("long")


def unpacked(key: Column, rho: int) -> Column:
    """kind, i, j, k of a packed key; what a kind lacks is null."""
    low = key - rho * rho
    none = F.lit(None).cast("int")
    parts = lambda *xs: [x.cast("int") for x in xs]
    solo = F.struct(F.lit("solo").alias("kind"), (-1 - key).cast("int").alias("i"), none.alias("j"), none.alias("k"))
    i, j = parts(F.floor(key / rho), F.pmod(key, F.lit(rho)))
    pair = F.struct(F.lit("pair").alias("kind"), i.alias("i"), j.alias("j"), none.alias("k"))
    i, j, k = parts(F.floor(low / (rho * rho)), F.pmod(F.floor(low / rho), F.lit(rho)), F.pmod(low, F.lit(rho)))
    triple = F.struct(F.lit("triple").alias("kind"), i.alias("i"), j.alias("j"), k.alias("k"))
    return F.when(key < 0, solo).when(key < rho * rho, pair).otherwise(triple)


def _sorted_triple(r: Column, rho: int) -> Column:
    low, high = F.least("pu", "pv", r), F.greatest("pu", "pv", r)
    return triple_key(low, F.col("pu") + F.col("pv") + r - low - high, high, rho)


def type_split_emit(edges: DataFrame, part: Partitioner, type1: str = "pair") -> DataFrame:
    """Every edge rho - 1 times: an inner edge to each pair with its partition; an outer edge to its own pair and to each
    triple with its partitions.

    An edge is dealt one row for each partition r but one: an inner edge not for its own; an outer edge not for pv, and the
    row of pu is that of its own pair. So keys are made from the edge by plain arithmetic within generated code, without
    trying subsets. type1 = "solo" sends inner edges to a key of their partition alone as well, where the triangles within
    are counted."""
    rho = part.rho
    if rho < 2:
        raise ValueError("the type-split method needs two partitions or more")
    pu, pv, r = F.col("pu"), F.col("pv"), F.col("r")
    inner, solo = pu == pv, r == rho
    dealt = part.parts(edges).select("u", "v", "pu", "pv", F.explode(F.sequence(F.lit(0), F.lit(rho if type1 == "solo" else rho - 1))).alias("r"))
    dealt = dealt.where(F.when(inner, r != pu).otherwise((r != pv) & ~solo))
    other = F.when(inner, r).otherwise(pv)
    key = F.when(inner | (r == pu), pair_key(F.least(pu, other), F.greatest(pu, other), rho)).otherwise(_sorted_triple(r, rho))
    mark = F.when(~inner, 0).when(r == F.when(pu == 0, 1).otherwise(0), 2).otherwise(1)
    if type1 == "solo":
        key, mark = F.when(solo, (-1 - pu).cast("long")).otherwise(key), F.when(solo, 2).otherwise(mark)
    return dealt.select(key.alias("key"), "u", "v", mark.cast("byte").alias("mark"))


def triple_emit(edges: DataFrame, part: Partitioner) -> DataFrame:
    """Every edge to all triples of partitions that hold it: (rho-1 over 2) for an inner one, rho - 2 for an outer one.

    An outer edge is dealt a row for each third partition, an inner one for each pair r < s of others, as one number."""
    rho = part.rho
    if rho < 3:
        raise ValueError("the triple-partition method needs three partitions or more")
    pu, pv, n = F.col("pu"), F.col("pv"), F.col("n")
    inner = pu == pv
    thirds, pairs = F.sequence(F.lit(0), F.lit(rho - 1)), F.lit([r * rho + s for r in range(rho) for s in range(r + 1, rho)])
    dealt = part.parts(edges).select("u", "v", "pu", "pv", F.explode(F.when(inner, pairs).otherwise(thirds)).alias("n"))
    r, s = (n / rho).cast("int"), n % rho
    dealt = dealt.where(F.when(inner, (r != pu) & (s != pu)).otherwise((n != pu) & (n != pv)))
    low, high = F.least(pu, r, s), F.greatest(pu, r, s)
    key = F.when(inner, triple_key(low, pu + r + s - low - high, high, rho)).otherwise(_sorted_triple(n, rho))
    return dealt.select(key.alias("key"), "u", "v", F.when(inner, 1).otherwise(0).cast("byte").alias("mark"))


def measure_emission(edges: DataFrame, part: Partitioner) -> DataFrame:
    """One row: inner and outer edges, and the rows each method emits, from the edges alone."""
    rho = part.rho
    inner = F.count_if(F.col("pu") == F.col("pv"))
    sums = part.parts(edges).agg(F.count("*").alias("edges"), inner.alias("inner_edges"))
    outer = F.col("edges") - F.col("inner_edges")
    return sums.select(F.lit(rho).alias("rho"), "edges", "inner_edges", outer.alias("outer_edges"), (F.col("edges") * (rho - 1)).alias("split_rows"), (F.col("inner_edges") * ((rho - 1) * (rho - 2) // 2) + outer * (rho - 2)).alias("triple_rows"))


def reducer_load(emitted: DataFrame, rho: int) -> DataFrame:
    """kind, keys, rows, largest, mean and 99th percentile of the edges of a subgraph."""
    sizes = emitted.groupBy("key").agg(F.count("*").alias("n")).withColumn("kind", unpacked(F.col("key"), rho)["kind"])
    return sizes.groupBy("kind").agg(F.count("*").alias("keys"), F.sum("n").alias("rows"), F.max("n").alias("largest"), F.round(F.sum("n") / F.count("*"), 6).alias("mean"), F.round(F.percentile("n", F.lit(0.99)), 6).alias("p99"))


def sightings(triangles: DataFrame) -> DataFrame:
    """a, b, c and how often each triangle was found, from a method's raw findings."""
    return triangles.groupBy("a", "b", "c").agg(F.count("*").alias("sightings"))
