"""Raw pairs to the edges of a simple undirected graph."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trigraph.functions.components import checkpointed


def canonical_edges(raw: DataFrame, src: str = "src", dst: str = "dst", attrs: dict[str, Column] | None = None) -> DataFrame:
    """u < v, distinct: any direction present makes one edge; loops and null ends are dropped.

    attrs: aggregates to carry for each edge, for example {"first": F.min("ts")}. Duplicates fold before the one shuffle."""
    pairs = raw.where(F.col(src) != F.col(dst)).withColumns({"u": F.least(src, dst), "v": F.greatest(src, dst)})
    if attrs:
        return pairs.groupBy("u", "v").agg(*[c.alias(n) for n, c in attrs.items()])
    return pairs.select("u", "v").distinct()


def edge_defects(raw: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """One row: null ends, loops, rows with src > dst, and rows beyond the first of each undirected pair."""
    a, b = F.col(src), F.col(dst)
    flat = raw.agg(F.count("*").alias("pairs"), F.count_if(a.isNull() | b.isNull()).alias("nulls"), F.count_if(a == b).alias("loops"), F.count_if(a > b).alias("reversed"))
    simple = raw.where(a != b).groupBy(F.least(a, b).alias("u"), F.greatest(a, b).alias("v")).count()
    repeats = simple.agg(F.coalesce(F.sum(F.col("count") - 1), F.lit(0)).alias("repeats"))
    return flat.crossJoin(repeats)


#: Bytes of a dictionary up to which it is broadcast; they are counted.
DICTIONARY_BYTES = 64 << 20


def build_dictionary(raw: DataFrame, src: str = "src", dst: str = "dst") -> tuple[DataFrame, DataFrame]:
    """(name, id) with ids dense from 0 in name order, and the distinct raw pairs by id.

    raw is read once: names come from its distinct pairs. They are sorted into ranges and numbered within each; only the
    ranges' counts and bytes reach the driver. A dictionary of few bytes is broadcast to the pairs, a larger one is joined."""
    distinct = checkpointed(raw.select(F.col(src).alias("s_name"), F.col(dst).alias("d_name")).distinct())
    names = distinct.select(F.explode(F.array("s_name", "d_name")).alias("name")).where("name is not null").distinct()
    ranged = checkpointed(names.repartitionByRange("name").sortWithinPartitions("name").select("name", F.spark_partition_id().alias("part"), F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1).alias("place")))
    parts = ranged.groupBy("part").agg(F.count("*").alias("n"), F.sum(F.octet_length(F.col("name").cast("string"))).alias("bytes")).collect()
    begins, total = [], 0
    for row in sorted(parts, key=lambda r: r["part"]):
        begins.append((row["part"], total))
        total += row["n"]
    starts = raw.sparkSession.createDataFrame(begins, "part int, start long")
    dictionary = ranged.join(F.broadcast(starts), "part").select("name", (F.col("start") + F.col("place")).alias("id"))
    few = F.broadcast if sum(r["bytes"] + 64 * r["n"] for r in parts) <= DICTIONARY_BYTES else lambda df: df
    left, right = (few(dictionary.select(F.col("name").alias(f"{c}_name"), F.col("id").alias(f"{c}_id"))) for c in ("s", "d"))
    pairs = distinct.where("s_name is not null and d_name is not null")
    return dictionary, pairs.join(left, "s_name").join(right, "d_name").select(F.col("s_id").alias("src"), F.col("d_id").alias("dst"))
