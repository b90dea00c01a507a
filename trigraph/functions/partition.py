"""Partitioners: total, deterministic functions of a node into 0 .. rho - 1, as Spark expressions or small joined tables."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class Partitioner:
    """parts() adds pu and pv to an edge table; of() is the partition of a node column where it is an expression."""

    rho: int

    def of(self, x: Column) -> Column:
        raise NotImplementedError

    def parts(self, edges: DataFrame) -> DataFrame:
        return edges.withColumns({"pu": self.of(F.col("u")).cast("int"), "pv": self.of(F.col("v")).cast("int")})


@dataclass
class Mod(Partitioner):
    """The id modulo rho."""

    rho: int

    def of(self, x: Column) -> Column:
        return F.pmod(x, F.lit(self.rho))


@dataclass
class Hashed(Partitioner):
    """A 64-bit hash modulo rho: breaks patterns of the ids."""

    rho: int
    salt: int = 0

    def of(self, x: Column) -> Column:
        return F.pmod(F.xxhash64(x, F.lit(self.salt)), F.lit(self.rho))


@dataclass
class Mixed(Partitioner):
    """A multiplicative hash in plain integer arithmetic, the same in any SQL; for ids in 0 .. 2**31."""

    rho: int
    salt: int = 0

    def of(self, x: Column) -> Column:
        return F.pmod(F.pmod(x * F.lit(2654435761) + F.lit(self.salt), F.lit(4294967291)), F.lit(self.rho))


@dataclass
class Block(Partitioner):
    """Ranges of `width` ids from `first` on; the last range takes what is beyond."""

    rho: int
    width: int
    first: int = 0

    def of(self, x: Column) -> Column:
        return F.least(F.greatest(F.floor((x - self.first) / self.width), F.lit(0)), F.lit(self.rho - 1))


@dataclass
class Attribute(Partitioner):
    """An expression of the node that is a kind already, for example x mod 3."""

    rho: int
    expression: object

    def of(self, x: Column) -> Column:
        return self.expression(x)


class Joined(Partitioner):
    """A table (x, p) of the nodes' partitions, joined to both ends."""

    def __init__(self, rho: int, table: DataFrame):
        self.rho, self.table = rho, table

    def parts(self, edges: DataFrame) -> DataFrame:
        left, right = (self.table.select(F.col("x").alias(c), F.col("p").cast("int").alias(f"p{c}")) for c in ("u", "v"))
        return edges.join(left, "u").join(right, "v").select(*edges.columns, "pu", "pv")


def balanced(rho: int, edges: DataFrame) -> Joined:
    """Nearly equal node counts: a node's place in the order of ids, modulo rho."""
    from trigraph.functions.canonical import build_dictionary

    nodes = edges.select(F.explode(F.array("u", "v")).alias("x")).distinct()
    ids = build_dictionary(nodes.select(F.col("x").alias("src"), F.col("x").alias("dst")))[0]
    return Joined(rho, ids.select(F.col("name").alias("x"), F.pmod("id", F.lit(rho)).alias("p")))


class DegreeBalanced(Partitioner):
    """Nearly equal sums of degrees: the `heavy` nodes of largest degree are dealt to the lightest partition, the rest hashed (Mixed).

    The map of heavy nodes has at most `heavy` rows, whatever the graph."""

    def __init__(self, rho: int, edges: DataFrame, heavy: int = 1000):
        from trigraph.functions.prep import degrees

        self.rho = rho
        loads, self.map = [0] * rho, {}
        for row in degrees(edges).orderBy(F.desc("deg"), "x").limit(heavy).collect():
            p = min(range(rho), key=lambda k: (loads[k], k))
            loads[p] += row["deg"]
            self.map[row["x"]] = p
        self.spark = edges.sparkSession

    def parts(self, edges: DataFrame) -> DataFrame:
        table = self.spark.createDataFrame([*self.map.items()], "x long, p int")
        out = edges
        for c in ("u", "v"):
            one = F.broadcast(table.select(F.col("x").alias(c), F.col("p").alias(f"h{c}")))
            out = out.join(one, c, "left").withColumn(f"p{c}", F.coalesce(f"h{c}", Mixed(self.rho).of(F.col(c)).cast("int")))
        return out.select(*edges.columns, "pu", "pv")
