"""Closed forms of the methods' costs, with constants that add up, and simpler ones for comparison."""

from __future__ import annotations

from math import ceil, comb, isqrt, sqrt

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trigraph.functions.partition import Partitioner
from trigraph.operators.emit import reducer_load, triple_emit, type_split_emit

#: Edges that a subgraph receives, times rho ** 2 / m, and what counting each pair of partitions in one direction only would give.
LOADS = {"type_split": {"pair": 4, "triple": 6}, "triple": {"triple": 9}}
SIMPLE_LOADS = {"type_split": {"pair": 3, "triple": 3}, "triple": {"triple": 6}}


def predict_emission(m: int, rho: int, method: str) -> float:
    """Rows that the map side emits: exact for type_split, the expectation under a uniform partitioner for triple."""
    return float(m * (rho - 1)) if method == "type_split" else 3 * (rho - 1) * (rho - 2) * m / (2 * rho)


def emission_gap(m: int, rho: int) -> float:
    """triple less type_split: negative below six partitions, zero at six, growing with m and rho beyond."""
    return (rho - 6) * (rho - 1) * m / (2 * rho)


def reduce_instances(rho: int, method: str) -> int:
    return comb(rho, 3) + (comb(rho, 2) if method == "type_split" else 0)


def predicted_load(m: int, rho: int, method: str, constants: str = "corrected") -> dict[str, float]:
    return {k: c * m / rho**2 for k, c in (LOADS if constants == "corrected" else SIMPLE_LOADS)[method].items()}


def equal_memory_rho(rho: float, constants: str = "corrected") -> float:
    """The rho of the triple-partition method whose largest subgraphs are as large as those of type-split with `rho`."""
    return rho * sqrt(1.5 if constants == "corrected" else 2.0)


def equal_memory_gap(m: int, rho: int, constants: str = "corrected") -> float:
    return predict_emission(m, equal_memory_rho(rho, constants), "triple") - predict_emission(m, rho, "type_split")


def choose_rho(m: int, row_bytes: int, memory_bytes: int, method: str = "type_split") -> int:
    """The fewest partitions with which the largest expected subgraph fits in memory, at most sqrt(m)."""
    least = 2 if method == "type_split" else 3
    need = ceil(sqrt(max(LOADS[method].values()) * m * row_bytes / memory_bytes)) if m else least
    return max(least, min(need, max(least, isqrt(m))))


def min_feasible_rho(m: int, row_bytes: int, memory_bytes: int, method: str) -> int:
    """The smallest rho that doesn't overflow a reducer, without the bound by sqrt(m)."""
    rho = 2 if method == "type_split" else 3
    while max(predicted_load(m, rho, method).values()) * row_bytes > memory_bytes:
        rho += 1
    return rho


def choose_method(m: int, ordered_wedges: int, rho: int) -> str:
    """The method that ships least: the wedge join ships each ordered wedge and each edge thrice, type-split m (rho - 1) rows."""
    return "wedge_join" if ordered_wedges + 3 * m < predict_emission(m, rho, "type_split") else "type_split"


def work_bound(edges: DataFrame, part: Partitioner, method: str = "type_split") -> DataFrame:
    """keys, rows, sum of (edges of a subgraph) ** 1.5, and m ** 1.5."""
    emitted = type_split_emit(edges, part) if method == "type_split" else triple_emit(edges, part)
    per = emitted.groupBy("key").agg(F.count("*").alias("n"))
    sums = per.agg(F.count("*").alias("keys"), F.sum("n").alias("rows"), F.round(F.sum(F.pow("n", F.lit(1.5))), 2).alias("work"))
    return sums.crossJoin(edges.agg(F.round(F.pow(F.count("*"), F.lit(1.5)), 2).alias("bound")))


def space_profile(edges: DataFrame, parts: list[Partitioner]) -> DataFrame:
    """rho, rows shuffled, edges of the largest subgraph: what one gains and loses by rho."""
    out = None
    for part in parts:
        load = reducer_load(type_split_emit(edges, part), part.rho)
        one = load.agg(F.sum("rows").alias("rows"), F.max("largest").alias("largest")).select(F.lit(part.rho).alias("rho"), "rows", "largest")
        out = one if out is None else out.union(one)
    return out
