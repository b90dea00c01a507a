"""Running a partitioned count in waves over a stored graph, so that shuffle space is bounded."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trigraph.functions.partition import Partitioner
from trigraph.operators.blocks import run_blocks
from trigraph.operators.count import divisors, ttype
from trigraph.operators.emit import triple_emit, type_split_emit
from trigraph.operators.kernels import join_triangles, kernel_counts


@dataclass
class Choice:
    """A plan and the figures behind it."""

    method: str
    rho: int
    waves: int
    emitted_rows: float
    largest_group: float
    reason: str


def explain_choice(m: int, ordered_wedges: int, row_bytes: int, memory_bytes: int, shuffle_bytes: int) -> Choice:
    """Method, rho and waves for a graph of m edges on executors with that memory for a group and that space for a shuffle."""
    from trigraph.plans.cost import choose_method, choose_rho, predict_emission, predicted_load

    rho = choose_rho(m, row_bytes, memory_bytes)
    method = choose_method(m, ordered_wedges, rho)
    rows = predict_emission(m, rho, "type_split") if method == "type_split" else float(ordered_wedges + 3 * m)
    waves = max(1, -int(-rows * row_bytes // shuffle_bytes)) if method == "type_split" else 1
    return Choice(method, rho, waves, rows, max(predicted_load(m, rho, "type_split").values()), f"type-split ships {m * (rho - 1)} rows, the wedge join {ordered_wedges + 3 * m}")


def wave_counts(edges: DataFrame, part: Partitioner, waves: int, kernel: str = "compact_forward", method: str = "type_split"):
    """Sightings by type, one wave of keys after the other: a wave emits only its keys, its counts add to the others'.

    Yields (wave, s1, s2, s3); a failed wave can be run again alone."""
    emit = type_split_emit if method == "type_split" else triple_emit
    for w in range(waves):
        some = emit(edges, part).where(F.pmod(F.xxhash64("key"), F.lit(waves)) == w)
        seen = kernel_counts(some, kernel) if kernel != "join" else join_triangles(some).select("inner", F.lit(1).alias("n"))
        row = seen.groupBy(ttype().alias("t")).agg(F.sum("n").alias("n")).agg(*[F.coalesce(F.sum(F.when(F.col("t") == k, F.col("n"))), F.lit(0)).alias(f"s{k}") for k in (1, 2, 3)]).first()
        yield w, row["s1"], row["s2"], row["s3"]


def count_in_waves(edges: DataFrame, part: Partitioner, waves: int, kernel: str = "compact_forward", method: str = "type_split") -> tuple[int, int, int, int]:
    """t1, t2, t3, total; divides once at the end, where a remainder would show a lost wave. kernel="blocks": waves of blocks' keys, that many or more."""
    if kernel == "blocks":
        seen = {r["ttype"]: r["n"] for r in run_blocks(edges, "count", part, waves=waves).select(ttype().alias("ttype"), "n").where("n > 0").collect()}
        parts = [seen.get(k, 0) for k in (1, 2, 3)]
        return *parts, sum(parts)
    sums = [0, 0, 0]
    for _, *seen in wave_counts(edges, part, waves, kernel, method):
        sums = [a + b for a, b in zip(sums, seen, strict=True)]
    parts = []
    for s, d in zip(sums, divisors(method, part.rho), strict=True):
        if s % d:
            raise ArithmeticError(f"{s} sightings don't divide by {d}")
        parts.append(s // d)
    return *parts, sum(parts)


def write_cells(edges: DataFrame, part: Partitioner, path: str) -> None:
    """Stores each edge once, in the folder of its pair of partitions: a subgraph is then a few folders, not a shuffle."""
    cells = part.parts(edges).select("u", "v", F.least("pu", "pv").alias("cell_low"), F.greatest("pu", "pv").alias("cell_high"))
    cells.repartition("cell_low", "cell_high").sortWithinPartitions("cell_low", "cell_high", "u").write.mode("overwrite").partitionBy("cell_low", "cell_high").parquet(path)


def read_cells(spark, path: str, ids: tuple[int, ...], outer_only: bool = False) -> DataFrame:
    """The edges of the subgraph on those partitions, by directory pruning."""
    cells = spark.read.parquet(path).where(F.col("cell_low").isin(*ids) & F.col("cell_high").isin(*ids))
    return (cells.where("cell_low <> cell_high") if outer_only else cells).select("u", "v")
