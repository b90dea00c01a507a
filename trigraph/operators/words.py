"""The word graph in blocks, without a shuffle of word pairs as strings.

A node is the place of its word's hash among the sorted hashes of all words, which are as many as the words or are made anew
by another seed. So the tasks that read the texts name the nodes themselves, and ship their distinct edges as packed bytes."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import count

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from trigraph.functions.components import stored
from trigraph.operators.blocks import EDGES, ROW, run_blocks, run_cells, small_batches
from trigraph.sources.graphs import edges_of, word_lists

#: Words up to whose number the hashes are sent to all tasks, 8 bytes each; more take the dictionary's joins.
HASHES = 1 << 24
#: Words that a task holds before it sends the distinct ones on.
WORDS = 1 << 20
#: Rows of an Arrow batch of packed rows; bytes of copies that a wave shuffles.
ROWS, WAVE = 512, 1 << 29


def hashed(word: Column | str, seed: int) -> Column:
    """64 bits. The seed comes first, since xxhash64() goes on from what it has: words that were equal before it would stay equal."""
    return F.xxhash64(F.lit(seed), word)


def distinct_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """word: those of word_lists(), stored."""

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.Array] = []
        for batch in batches:
            held.append(pc.unique(batch["w"].flatten()))
            if sum(map(len, held)) > 2 * WORDS:
                held = [pc.unique(pa.concat_arrays(held))]
                if len(held[0]) > WORDS:
                    yield from parts(held.pop())
        if held:
            yield from parts(pc.unique(pa.concat_arrays(held)))

    def parts(words: pa.Array) -> Iterator[pa.RecordBatch]:
        for k in range(0, len(words), 1 << 16):
            yield pa.RecordBatch.from_arrays([words[k : k + (1 << 16)]], names=["word"])

    with small_batches(spark):
        return stored(word_lists(spark, sf_dir).mapInArrow(own, "word string").distinct())


def word_hashes(words: DataFrame) -> tuple[int, np.ndarray]:
    """A seed, and the sorted hashes by it of the distinct words, which differ for all of them."""
    for seed in count():
        hashes = np.sort(words.select(hashed("word", seed).alias("h")).toArrow()["h"].to_numpy())
        if not (hashes[1:] == hashes[:-1]).any():
            return seed, hashes


def word_cells(spark: SparkSession, sf_dir: str, seed: int, hashes, blocks: int) -> DataFrame:
    """p <= q, n, x, y, mark: the edges of word_bigram, packed as by blocks.packed(). hashes: a broadcast of word_hashes().

    A node's block is the remainder of its place; an edge within a cell is one integer, made of the two quotients."""
    n = len(hashes.value)
    wide = -(-max(n, 1) // blocks)
    kind = np.uint32 if wide * wide <= 1 << 32 else np.int64
    rows = word_lists(spark, sf_dir).select(F.transform("w", lambda w: hashed(w, seed)).alias("w"))

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, known = [], 0, hashes.value
        for batch in batches:
            words, ends = batch["w"].flatten().dictionary_encode(), np.cumsum(batch["w"].value_lengths().to_numpy())
            if not len(words):
                continue
            ids = np.searchsorted(known, words.dictionary.to_numpy())[words.indices.to_numpy()]
            within = ids[1:] != ids[:-1]
            within[ends[:-1] - 1] = False
            a, b = ids[:-1][within], ids[1:][within]
            (la, pa_), (lb, pb) = np.divmod(a, blocks), np.divmod(b, blocks)
            turned = (pa_ > pb) | (pa_ == pb) & (la > lb)
            x, y = np.where(turned, lb, la), np.where(turned, la, lb)
            held.append(((np.minimum(pa_, pb) * blocks + np.maximum(pa_, pb)) * wide + x) * wide + y)
            size += len(a)
            if size >= 2 * EDGES:
                yield from sent(held)
                held, size = [], 0
        if size:
            yield from sent(held)

    def sent(held: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        codes = _distinct(np.concatenate(held))
        cell, code = np.divmod(codes, wide * wide)
        code = code.astype(kind)
        heads = np.flatnonzero(np.append(True, cell[1:] != cell[:-1]))
        offsets = (np.append(heads, len(cell)) * code.itemsize).astype(np.int32)
        column = pa.Array.from_buffers(pa.binary(), len(heads), [None, pa.py_buffer(offsets), pa.py_buffer(code)])
        batch = pa.RecordBatch.from_arrays([pa.array(cell[heads].astype(np.int32)), column], names=["cell", "codes"])
        for k in range(0, len(heads), ROWS):
            yield batch.slice(k, ROWS)

    def merged(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes = _distinct(np.concatenate([np.frombuffer(c.as_buffer(), kind) for batch in batches for c in batch["codes"]]))
        p, q = divmod(key[0].as_py(), blocks)
        x, y = np.divmod(codes, kind(wide))
        x, y = ((a.astype(np.int64) * blocks + r).astype(np.int32) for a, r in ((x, p), (y, q)))
        for k in range(0, len(codes), ROW):
            some = [a[k : k + ROW] for a in (x, y)]
            m = len(some[0])
            yield pa.RecordBatch.from_arrays([pa.array([p], pa.int32()), pa.array([q], pa.int32()), pa.array([m], pa.int64()), *(pa.array([a.tobytes()], pa.binary()) for a in some), pa.array([bytes(m)], pa.binary())], names=["p", "q", "n", "x", "y", "mark"])

    return rows.mapInArrow(own, "cell int, codes binary").groupBy("cell").applyInArrow(merged, "p int, q int, n long, x binary, y binary, mark binary")


def _distinct(codes: np.ndarray) -> np.ndarray:
    codes.sort()
    return codes[np.append(True, codes[1:] != codes[:-1])] if len(codes) else codes


def count_word_wedges(spark: SparkSession, sf_dir: str, most_words: int = HASHES, **sizes: int) -> DataFrame:
    """total: the triangles of word_bigram by the wedge join, each wedge made and closed in the task that has its three edges.

    A wedge's pivot is the node of the smaller degrees among that task's edges, so no table of degrees is made either."""
    words = distinct_words(spark, sf_dir)
    sizes = {"wave_bytes": WAVE} | sizes
    if words.count() > most_words:
        seen = run_blocks(edges_of(spark, sf_dir, "word_bigram"), "local", **sizes)
    else:
        seed, hashes = word_hashes(words)
        shared = spark.sparkContext.broadcast(hashes)
        seen = run_cells(spark, lambda blocks: word_cells(spark, sf_dir, seed, shared, blocks), "local", **sizes)
        shared.unpersist()
    return seen.agg(F.coalesce(F.sum(F.when(F.col("closed") == 1, F.col("n"))), F.lit(0)).alias("total"))
