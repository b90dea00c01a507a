"""Preferential-attachment graphs, any edge computable alone: as a frame and as a Python data source."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

#: The modulus and the two multipliers of the slot hash. Beyond WIDE slots positions are made of two such hashes.
MODULUS, FIRST, SECOND, WIDE = 2147483647, 48271, 69621, 1 << 30


def levels(slots: int) -> int:
    """How often an odd position is looked up again: chains are about ln(slots) long, this leaves thrice as much and more."""
    return 16 + 3 * max(1, slots).bit_length()


def pref_attach(spark: SparkSession, n: int, d: int, seed: int = 42, nodes: DataFrame | None = None, slots: DataFrame | None = None) -> DataFrame:
    """Raw pairs of a graph of n nodes with d edge slots each; no shuffle.

    Slot k belongs to node k div d and copies a uniform earlier position of the flat list of ends; an odd position is a
    target, so it is looked up again, until an even one (a source) is met. Unsettled slots after levels() look-ups stop the
    query. nodes: a column of the nodes that there are, all below n; slots: a column of the slots; others are left out."""
    def hashed(k, salt):
        x = (k + 1) % MODULUS * FIRST % MODULUS
        x = (x * x + salt) % MODULUS
        return x * SECOND % MODULUS

    def position(k):
        return (hashed(k, seed) if n * d <= WIDE else F.pmod(hashed(k, seed) * MODULUS + hashed(k, seed + 1), F.lit((1 << 62) - 1))) % (2 * k + 1)

    step = lambda r, _: F.when(r % 2 == 1, position(F.shiftright(r - 1, 1))).otherwise(r)
    settled = F.aggregate(F.sequence(F.lit(1), F.lit(levels(n * d))), position(F.col("id")), step)
    if slots is not None:
        slots = slots.select(F.col(slots.columns[0]).cast("long").alias("id"))
    else:
        slots = spark.range(n * d) if nodes is None else nodes.select(F.explode(F.sequence(F.col(nodes.columns[0]).cast("long") * d, F.col(nodes.columns[0]).cast("long") * d + d - 1)).alias("id"))
    rows = slots.select(F.col("id").alias("k"), settled.alias("r"))
    target = F.when(F.col("r") % 2 == 0, F.floor(F.shiftright("r", 1) / d)).otherwise(F.raise_error(F.lit("a slot is not settled")).cast("long"))
    return rows.select(F.floor(F.col("k") / d).alias("src"), target.cast("long").alias("dst"))


def slot(k: int, n: int, d: int, seed: int) -> tuple[int, int]:
    """One edge in plain Python: what the data source's readers and the tests use."""
    def hashed(j: int, salt: int) -> int:
        x = (j + 1) % MODULUS * FIRST % MODULUS
        x = (x * x + salt) % MODULUS
        return x * SECOND % MODULUS

    def position(j: int) -> int:
        return (hashed(j, seed) if n * d <= WIDE else (hashed(j, seed) * MODULUS + hashed(j, seed + 1)) % ((1 << 62) - 1)) % (2 * j + 1)

    r = position(k)
    while r % 2:
        r = position((r - 1) // 2)
    return k // d, r // 2 // d


class PrefAttachSource(DataSource):
    """spark.read.format("pref_attach").options(n=..., d=..., seed=..., partitions=...)"""

    @classmethod
    def name(cls) -> str:
        return "pref_attach"

    def schema(self) -> str:
        return "src long, dst long"

    def reader(self, schema) -> DataSourceReader:
        return _Reader({k: int(self.options.get(k, v)) for k, v in {"n": "1000", "d": "4", "seed": "42", "partitions": "8"}.items()})


class _Reader(DataSourceReader):
    def __init__(self, options: dict[str, int]):
        self.options = options

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(k) for k in range(self.options["partitions"])]

    def read(self, partition: InputPartition) -> Iterator[tuple[int, int]]:
        total, parts = self.options["n"] * self.options["d"], self.options["partitions"]
        for k in range(partition.value * total // parts, (partition.value + 1) * total // parts):
            yield slot(k, self.options["n"], self.options["d"], self.options["seed"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(PrefAttachSource)
