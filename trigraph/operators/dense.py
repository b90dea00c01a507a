"""Triangles of dense graphs from rows of bits: an edge takes a bit of a cell between two groups of nodes, not a row.

The graphs are those of sources.graphs.together(): members that share a group. Their pairs, many times the edges where members meet
again and again, are never rows either: a task sets the bits of a cell from the lists of its two groups of nodes. Each group
of nodes lies in one partition, so a key of three groups has triangles of one type; every triangle is found once."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from math import ceil

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from trigraph.functions.components import checkpoint_folder, stored, swept
from trigraph.functions.partition import Partitioner
from trigraph.functions.prep import FEW_NODES
from trigraph.operators.blocks import WAVE_BYTES, WIDTH, small_batches

#: Nodes of a group, as far as they hash evenly: a cell has at most about 8 MB of bits, 64 MB before they are packed.
WIDE = 1 << 13
#: Members that a task holds of a group of nodes; pairs that it sets at a time; bytes of a packed row; rows of bits counted at a time.
HELD, PAIRS, ROW_BYTES, ROWS = 1 << 22, 1 << 21, 1 << 18, 256


def members_of(rows: DataFrame, group: str, member: str) -> DataFrame:
    """g, x: the different members of each group, stored."""
    return stored(rows.select(F.col(group).alias("g"), F.col(member).cast("long").alias("x")).where("g is not null and x is not null").distinct())


def is_dense(members: DataFrame) -> bool:
    """Whether a bit for each two nodes takes less than the pairs of members as packed edges."""
    pairs = members.groupBy("g").agg(F.count("*").alias("n")).agg(F.sum(F.col("n").cast("double") * (F.col("n") - 1) / 2)).first()[0] or 0
    nodes = members.agg(F.count_distinct("x")).first()[0]
    return pairs > 0 and nodes * nodes / 16 <= pairs * WIDTH


def placed(members: DataFrame, part: Partitioner) -> tuple[DataFrame, int, int]:
    """x, grp, at: the nodes' groups (a partition's, one after the other) and places in them; groups of a partition, and nodes."""
    nodes = members.select("x").distinct()
    parted = stored(part.parts(nodes.select(F.col("x").alias("u"), F.col("x").alias("v"))).select(F.col("u").alias("x"), F.col("pu").alias("p")))
    sizes = [r["count"] for r in parted.groupBy("p").count().collect()]
    each = max(1, ceil(max(sizes) / WIDE))
    grouped = parted.select("x", (F.col("p") * each + F.pmod(F.xxhash64("x", F.lit(7)), F.lit(each)).cast("int")).alias("grp"))
    return stored(grouped.select("x", "grp", (F.row_number().over(W.partitionBy("grp").orderBy("x")) - 1).alias("at"))), each, sum(sizes)


def bits_between(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray], rows: int, columns: int, same: bool) -> np.ndarray:
    """Rows of bits of a cell, as bytes: whether the members a (group, place, sorted by group) and b share a group; above the diagonal if same."""
    out = np.zeros((rows, -(-columns // 64) * 64), bool)
    begin, stop = np.searchsorted(b[0], a[0], "left"), np.searchsorted(b[0], a[0], "right")
    many = stop - begin
    total, done = np.cumsum(many), 0
    while done < len(many):
        end = max(done + 1, int(np.searchsorted(total, (total[done - 1] if done else 0) + PAIRS, side="right")))
        n = many[done:end]
        place = np.arange(int(n.sum())) + np.repeat(begin[done:end] - (np.cumsum(n) - n), n)
        out[np.repeat(a[1][done:end], n), b[1][place]] = True
        done = end
    if same:
        out[np.tril_indices(rows, 0, columns)] = False
    return np.packbits(out, axis=1, bitorder="little")


def closed_by(ij: np.ndarray, ik: np.ndarray, jk: np.ndarray) -> int:
    """Triangles x-y-z from three cells, rows of words: for each edge x-y the bits that x's row of ik and y's of jk have in common."""
    words, total = jk.shape[1], 0
    both, mine = np.empty(ROWS * words, np.uint64), np.empty(ROWS * words, np.uint64)
    rows, held = mine.reshape(-1, words), pa.py_buffer(both)
    for x in np.flatnonzero(ij.any(1) & ik.any(1)):
        ys = np.flatnonzero(np.unpackbits(ij[x].view(np.uint8), bitorder="little"))
        rows[: len(ys)] = ik[x]  # repeated: two flat arrays meet faster than a table and a row
        for s in range(0, len(ys), ROWS):
            some = ys[s : s + ROWS]
            n = len(some) * words
            np.take(jk, some, axis=0, out=both[:n].reshape(-1, words), mode="clip")
            np.bitwise_and(both[:n], mine[:n], out=both[:n])
            total += pa.Array.from_buffers(pa.bool_(), n * 64, [None, held]).true_count
    return total


def run_bits(members: DataFrame, part: Partitioner, wave_bytes: int = WAVE_BYTES, held: int = HELD) -> DataFrame:
    """inner, n: the triangles by their number of edges within a partition, as run_blocks(..., "count") has them.

    members: g, x, of members_of(). Cells are stored; keys of three groups get theirs in waves that shuffle about wave_bytes each. held:
    members of a group of nodes at a time; the groups of members are dealt into ranges for that, whose bits are joined in the key."""
    spark = members.sparkSession
    folder = f"{checkpoint_folder(spark)}/bits-{uuid.uuid4()}"
    nodes, each, count = placed(members, part)
    few = F.broadcast if count <= FEW_NODES else lambda d: d
    numbers = stored(members.select("g").distinct().select("g", F.monotonically_increasing_id().alias("s")))
    sizes = {r["grp"]: r["n"] for r in nodes.groupBy("grp").agg(F.count("*").alias("n")).collect()}
    entries = members.join(few(nodes), "x").join(numbers, "g").select("grp", "s", "at")
    ranges = max(1, ceil(members.count() / max(1, len(sizes)) / held))

    def lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            grp, r, s, at = (batch[c].to_numpy() for c in ("grp", "r", "s", "at"))
            order = np.lexsort((s, r, grp))
            grp, r, s, at = grp[order], r[order], s[order], at[order]
            cuts = np.flatnonzero(np.append(np.append(True, (grp[1:] != grp[:-1]) | (r[1:] != r[:-1])), True))
            yield pa.RecordBatch.from_arrays([pa.array(grp[cuts[:-1]]), pa.array(r[cuts[:-1]]), *(pa.array([c[a:b].tobytes() for a, b in zip(cuts[:-1], cuts[1:], strict=True)], pa.binary()) for c in (s, at))], names=["grp", "r", "s", "at"])

    def cell(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        i, j, _ = (v.as_py() for v in key)
        parts: dict[int, list] = {i: [], j: []}
        for batch in batches:
            for grp, s, at in zip(*(batch[c] for c in ("grp", "s", "at")), strict=True):
                parts[grp.as_py()].append((np.frombuffer(s.as_buffer(), np.int64), np.frombuffer(at.as_buffer(), np.int32)))
        if not (parts[i] and parts[j]):
            return
        sides = []
        for g in (i, j):
            s, at = (np.concatenate(c) for c in zip(*parts[g], strict=True))
            order = np.argsort(s, kind="stable")
            sides.append((s[order], at[order]))
        bits = bits_between(*sides, sizes[i], sizes[j], i == j)
        step = max(1, ROW_BYTES // bits.shape[1])
        for first in range(0, len(bits), step):
            some = bits[first : first + step]
            yield pa.RecordBatch.from_arrays([pa.array([i], pa.int32()), pa.array([j], pa.int32()), pa.array([first], pa.int32()), pa.array([some.tobytes()], pa.binary())], names=["p", "q", "first", "bits"])

    def triangles(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        i, j, k = (v.as_py() for v in key)
        width = lambda g: -(-sizes[g] // 64)
        cells = {c: np.zeros((sizes[c[0]], width(c[1])), np.uint64) for c in ((i, j), (i, k), (j, k))}
        for batch in batches:
            for p, q, first, bits in zip(*(batch[c] for c in ("p", "q", "first", "bits")), strict=True):
                to, n = cells[p.as_py(), q.as_py()], first.as_py()
                some = np.frombuffer(bits.as_buffer(), np.uint64).reshape(-1, to.shape[1])
                to[n : n + len(some)] |= some
        inner = sum(a // each == b // each for a, b in ((i, j), (i, k), (j, k)))
        yield pa.RecordBatch.from_arrays([pa.array([inner], pa.int32()), pa.array([closed_by(cells[i, j], cells[i, k], cells[j, k])], pa.int64())], names=["inner", "n"])

    present = F.array(*[F.lit(g) for g in sorted(sizes)])
    dealt = entries.select("grp", F.pmod(F.xxhash64("s"), F.lit(ranges)).cast("int").alias("r"), "s", F.col("at").cast("int").alias("at"))
    with small_batches(spark):
        swept(dealt.repartition("grp", "r").mapInArrow(lists, "grp int, r int, s binary, at binary"), lambda d: d.write.parquet(f"{folder}/lists"))
    sent = spark.read.parquet(f"{folder}/lists").withColumn("o", F.explode(present))
    sent = sent.select(F.least("grp", "o").alias("i"), F.greatest("grp", "o").alias("j"), "r", "grp", "s", "at")
    with small_batches(spark):
        swept(sent.groupBy("i", "j", "r").applyInArrow(cell, "p int, q int, first int, bits binary"), lambda d: d.write.option("compression", "lz4").parquet(f"{folder}/cells"))
    cells = spark.read.parquet(f"{folder}/cells")
    size = cells.agg(F.sum(F.length("bits"))).first()[0] or 0
    waves = max(1, ceil(size * len(sizes) / wave_bytes))
    three = F.transform(present, lambda r: F.sort_array(F.array(F.col("p"), F.col("q"), r)))
    for w in range(waves):
        mine = F.filter(three, lambda t: F.pmod(F.xxhash64(t), F.lit(waves)) == w)
        rows = cells.withColumn("t", F.explode(mine)).select(F.col("t")[0].alias("i"), F.col("t")[1].alias("j"), F.col("t")[2].alias("k"), "p", "q", "first", "bits")
        found = rows.groupBy("i", "j", "k").applyInArrow(triangles, "inner int, n long").groupBy("inner").agg(F.sum("n").alias("n"))
        with small_batches(spark):
            swept(found, lambda d: d.write.mode("append").parquet(f"{folder}/found"))
    hadoop = spark._jvm.org.apache.hadoop.fs
    for name in ("lists", "cells"):
        path = hadoop.Path(f"{folder}/{name}")
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    return spark.read.schema("inner int, n long").parquet(f"{folder}/found")
