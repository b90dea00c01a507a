"""Loading the given tables, and reading and writing edge lists."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import types as T

TABLES = tuple("region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split())
RAW = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])


def load(spark: SparkSession, sf_dir: str, name: str, columns: Sequence[str] | None = None, where: Column | str | None = None) -> DataFrame:
    """A table with only the columns asked for; the filter reaches the Parquet scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if where is not None:
        df = df.where(where)
    return df.select(*columns) if columns else df


def read_edge_list(spark: SparkSession, path: str, sep: str = "\t", comment: str = "#") -> DataFrame:
    """Raw pairs from delimited text; comment lines are skipped, anything but two integers is a null."""
    return spark.read.schema(RAW).option("sep", sep).option("comment", comment).option("ignoreLeadingWhiteSpace", True).csv(path)


def write_edges(edges: DataFrame, path: str, format: str = "parquet", by: Sequence[str] = (), sep: str = "\t") -> None:
    """Writes an edge table as parquet, orc, json or csv; `by` names the columns of its folders (for example a cell)."""
    out = edges.repartition(*by) if by else edges
    writer = out.write.mode("overwrite").format(format)
    if format == "csv":
        writer = writer.option("sep", sep)
    (writer.partitionBy(*by) if by else writer).save(path)


def write_bucketed(edges: DataFrame, name: str, buckets: int, key: Sequence[str] = ("u",), path: str | None = None) -> None:
    """Saves a table bucketed and sorted by its key, so that later joins on it need no exchange; path: not in the warehouse but there."""
    writer = edges.repartition(buckets, *key).write.mode("overwrite").bucketBy(buckets, *key).sortBy(*key)
    (writer.option("path", path) if path else writer).saveAsTable(name)


def register_views(spark: SparkSession, sf_dir: str) -> None:
    """All given tables as temporary views."""
    for name in TABLES:
        load(spark, sf_dir, name).createOrReplaceTempView(name)
