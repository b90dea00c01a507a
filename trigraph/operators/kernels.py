"""Finding the triangles of each keyed subgraph: as joins, or in Arrow groups by an in-memory kernel."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Candidate pairs that a kernel holds at a time.
CHUNK = 1 << 20
#: Rows of keyed edges that small subgraphs are put together to.
BLOCK = 1 << 18


def oriented(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Nodes by rank of (degree, id); edges from lower to higher rank, sorted; where each node's forward list begins; the edges' places."""
    nodes, ends = np.unique(np.concatenate([u, v]), return_inverse=True)
    degree = np.bincount(ends, minlength=len(nodes))
    order = np.lexsort((nodes, degree))
    rank = np.empty(len(nodes), np.int64)
    rank[order] = np.arange(len(nodes))
    a, b = rank[ends[: len(u)]], rank[ends[len(u) :]]
    low, high = np.minimum(a, b), np.maximum(a, b)
    place = np.lexsort((high, low))
    low, high = low[place], high[place]
    return nodes[order], low, high, np.searchsorted(low, np.arange(len(nodes) + 1)), place


def compact_forward(u: np.ndarray, v: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Chunks of triangles as the places of their three edges: for each edge x-y, those of y's forward list that x has too.

    Nodes are ranked by degree, so forward lists are short (at most sqrt(2 m)); time O(m ** 1.5), memory O(m) and a chunk."""
    if len(u) < 3:
        return
    nodes, low, high, begin, place = oriented(u, v)
    code = low * len(nodes) + high
    lists = begin[high + 1] - begin[high]
    live = np.flatnonzero((lists > 0) & (begin[low + 1] - begin[low] > 1))
    ends = np.cumsum(lists[live])
    at = 0
    while at < len(live):
        stop = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + CHUNK, side="right")))
        some = live[at:stop]
        edge = np.repeat(some, lists[some])
        inner = np.arange(len(edge)) - np.repeat(np.cumsum(lists[some]) - lists[some], lists[some])
        second = begin[high[edge]] + inner
        wanted = low[edge] * len(nodes) + high[second]
        third = np.minimum(np.searchsorted(code, wanted), len(code) - 1)
        hit = code[third] == wanted
        yield place[edge[hit]], place[second[hit]], place[third[hit]]
        at = stop


def node_iterator(u: np.ndarray, v: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """The same by pairs of neighbours of every node, in id order and without ranks: more pairs where degrees are large."""
    if len(u) < 3:
        return
    order = np.lexsort((v, u))
    low, high = u[order], v[order]
    starts = np.flatnonzero(np.append(True, low[1:] != low[:-1]))
    stops = np.append(starts[1:], len(low))
    known = {(int(a), int(b)): k for k, (a, b) in enumerate(zip(low, high, strict=True))}
    for s, e in zip(starts, stops, strict=True):
        found = [(i, j, known[int(high[i]), int(high[j])]) for i in range(s, e) for j in range(i + 1, e) if (int(high[i]), int(high[j])) in known]
        if found:
            i, j, k = np.array(found).T
            yield order[i], order[j], order[k]


def edge_intersection(u: np.ndarray, v: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """The same by meeting the sorted neighbour lists of each edge's two ends."""
    if len(u) < 3:
        return
    order = np.lexsort((v, u))
    low, high = u[order], v[order]
    span = {int(x): (int(s), int(e)) for x, s, e in zip(*_runs(low), strict=True)}
    for k in range(len(low)):
        (a, b), (c, d) = span[int(low[k])], span.get(int(high[k]), (0, 0))
        _, i, j = np.intersect1d(high[a:b], high[c:d], assume_unique=True, return_indices=True)
        if len(i):
            yield np.full(len(i), order[k]), order[a + i], order[c + j]


def _runs(values: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    starts = np.flatnonzero(np.append(True, values[1:] != values[:-1]))
    return values[starts], starts, np.append(starts[1:], len(values))


def ranked_forward(group: np.ndarray, pair: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Compact-forward where ids are ranks by degree already (see prep.ranked()): nothing is counted or renumbered.

    group: small numbers of the subgraphs, rising; pair: u and v of each edge in one integer, u < v, both below 2**31. One sort;
    for each edge u-v, those of v's forward list that u has too are found by their places."""
    order = np.argsort(pair, kind="stable")
    order = order[np.argsort(group[order].astype(np.uint16) if group[-1] < 1 << 16 else group[order], kind="stable")]
    pair, group = pair[order], group[order].astype(np.int64)
    low, high = pair >> 32, pair & 0xFFFFFFFF
    start = group << 32 | low
    first = np.append(True, start[1:] != start[:-1])
    lists = np.flatnonzero(first)  # where each node's forward list begins
    number = np.cumsum(first) - 1
    heads, stops = start[lists], np.append(lists[1:], len(pair))
    code = number << 32 | high
    asked = group << 32 | high
    at = np.minimum(np.searchsorted(heads, asked), len(heads) - 1)
    live = np.flatnonzero((heads[at] == asked) & (stops[number] - lists[number] > 1))
    begin, length = lists[at[live]], (stops - lists)[at[live]]
    ends = np.cumsum(length)
    done = 0
    while done < len(live):
        stop = max(done + 1, int(np.searchsorted(ends, (ends[done - 1] if done else 0) + CHUNK, side="right")))
        many = length[done:stop]
        edge = np.repeat(live[done:stop], many)
        second = np.repeat(begin[done:stop] - (np.cumsum(many) - many), many) + np.arange(len(edge))
        wanted = number[edge] << 32 | high[second]
        third = np.minimum(np.searchsorted(code, wanted), len(code) - 1)
        hit = np.flatnonzero(code[third] == wanted)
        yield order[edge[hit]], order[second[hit]], order[third[hit]]
        done = stop


KERNELS = {"compact_forward": compact_forward, "node_iterator": node_iterator, "adjacency": edge_intersection}


def join_triangles(emitted: DataFrame) -> DataFrame:
    """key, a < b < c and the sum and least of the marks, by two joins within the key; spills, needs no memory for a group.

    With spark.sql.requireAllClusterKeysForCoPartition off, both joins and all three sides share one exchange."""
    e = emitted.repartition(F.col("key"))
    one, two, three = (e.select(F.col("key").alias(f"k{n}"), F.col("u").alias(f"u{n}"), F.col("v").alias(f"v{n}"), F.col("mark").alias(f"m{n}")) for n in "123")
    wedges = one.join(two, (F.col("k1") == F.col("k2")) & (F.col("u1") == F.col("u2")) & (F.col("v1") < F.col("v2")))
    closed = wedges.join(three, (F.col("k1") == F.col("k3")) & (F.col("v1") == F.col("u3")) & (F.col("v2") == F.col("v3")))
    inner = sum((F.col(f"m{n}") > 0).cast("int") for n in "123")
    return closed.select(F.col("k1").alias("key"), F.col("u1").alias("a"), F.col("v1").alias("b"), F.col("v2").alias("c"), inner.alias("inner"), F.least("m1", "m2", "m3").alias("owned"))


def _blocks(batches: Iterator[pa.RecordBatch], least: int, names: tuple[str, ...], shift: int) -> Iterator[tuple[np.ndarray, ...]]:
    """The named columns of whole keys together, from rows sorted by the first of them, whose lowest bits (shift) are no part of
    the key: blocks of about `least` rows, or of one larger key.

    Many small subgraphs so share one call of a kernel."""
    held: list[pa.RecordBatch] = []
    rows = 0

    def columns(parts: list[pa.RecordBatch]) -> tuple[np.ndarray, ...]:
        whole = pa.Table.from_batches(parts)
        return tuple(whole[c].to_numpy() for c in names)

    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        rows += batch.num_rows
        if rows >= least:
            keys = batch[names[0]].to_numpy() >> shift
            first = int(np.searchsorted(keys, keys[-1]))  # where the last key begins, which may go on in the next batch
            if first or len(held) > 1 and held[-2][names[0]][-1].as_py() >> shift != int(keys[0]):
                yield columns([*held[:-1], batch.slice(0, first)])
                held, rows = [batch.slice(first)], batch.num_rows - first
    if held:
        yield columns(held)


def _apart(key: np.ndarray, u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ends of the edges renumbered so that each key's subgraph has nodes of its own."""
    ends, keys = np.concatenate([u, v]), np.concatenate([key, key])
    order = np.lexsort((ends, keys))
    new = np.append(False, (ends[order][1:] != ends[order][:-1]) | (keys[order][1:] != keys[order][:-1]))
    numbers = np.empty(len(ends), np.int64)
    numbers[order] = np.cumsum(new)
    return numbers[: len(u)], numbers[len(u) :]


def _sorted(emitted: DataFrame) -> DataFrame:
    return emitted.select("key", "u", "v", "mark").repartition(F.col("key")).sortWithinPartitions("key")


def _within(group: np.ndarray, most: int | None) -> None:
    """Stops the query if a subgraph has more edges than a task's memory is meant for."""
    if most is not None and (largest := int(np.diff(np.flatnonzero(np.append(np.append(True, group[1:] != group[:-1]), True))).max())) > most:
        raise MemoryError(f"a subgraph of {largest} edges exceeds {most}: choose more partitions")


def _found(emitted: DataFrame, kernel: str, block: int, answer, most: int | None = None) -> tuple[DataFrame, object]:
    """What mapInArrow runs over: rows sorted by key, and the function that gives answer(key, u, v, mark, places) for each chunk of triangles.

    For "ranked_forward" a row is two integers only, key and mark, u and v: less to shuffle, one column to sort by."""
    if kernel == "ranked_forward":
        key = (F.col("key") * 4 + F.col("mark")).alias("key")
        packed = emitted.select(key, F.shiftleft(F.col("u").cast("long"), 32).bitwiseOR(F.col("v").cast("long")).alias("pair"))
        rows = packed.repartition(F.shiftright("key", 2)).sortWithinPartitions("key")

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for marked, pair in _blocks(batches, block, ("key", "pair"), 2):
                key, mark = marked >> 2, (marked & 3).astype(np.int8)
                group = np.cumsum(np.append(False, key[1:] != key[:-1]))
                _within(group, most)
                yield from answer(key, pair >> 32, pair & 0xFFFFFFFF, mark, ranked_forward(group, pair))

        return rows, run
    find = KERNELS[kernel]

    def general(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for key, u, v, mark in _blocks(batches, block, ("key", "u", "v", "mark"), 0):
            _within(key, most)
            yield from answer(key, u, v, mark, find(*_apart(key, u, v)))

    return _sorted(emitted), general


def kernel_triangles(emitted: DataFrame, kernel: str = "compact_forward", block: int = BLOCK) -> DataFrame:
    """As join_triangles(), each key's subgraph in one task's memory: choose rho so that it fits (see plans.choose_rho)."""

    def answer(key, u, v, mark, chunks) -> Iterator[pa.RecordBatch]:
        for edges in chunks:
            ends = np.sort(np.concatenate([np.stack([u[e], v[e]]) for e in edges]), axis=0)
            marks = np.stack([mark[e] for e in edges])
            yield pa.RecordBatch.from_arrays([pa.array(key[edges[0]]), *[pa.array(ends[k]) for k in (0, 2, 4)], pa.array((marks > 0).sum(0).astype(np.int32)), pa.array(marks.min(0).astype(np.int8))], names=["key", "a", "b", "c", "inner", "owned"])

    rows, run = _found(emitted, kernel, block, answer)
    return rows.mapInArrow(run, "key long, a long, b long, c long, inner int, owned byte")


def kernel_counts(emitted: DataFrame, kernel: str = "compact_forward", block: int = BLOCK, most: int | None = None) -> DataFrame:
    """solo, inner, owned, n: counts of each block of keys, apart for keys of one partition; only they leave the kernel.

    most: the edges of a subgraph that a task's memory is meant for; a larger one stops the query rather than the executor."""

    def answer(key, u, v, mark, chunks) -> Iterator[pa.RecordBatch]:
        n = np.zeros((2, 4, 3), np.int64)
        alone = (key < 0).astype(np.int8) * 12
        for x, y, z in chunks:
            a, b, c = mark[x], mark[y], mark[z]
            kinds = alone[x] + ((a > 0).view(np.int8) + (b > 0).view(np.int8) + (c > 0).view(np.int8)) * np.int8(3) + np.minimum(np.minimum(a, b), c)
            n += np.bincount(kinds, minlength=24).reshape(2, 4, 3)
        s, i, o = np.nonzero(n)
        if len(i):
            yield pa.RecordBatch.from_arrays([pa.array(s > 0), pa.array(i.astype(np.int32)), pa.array(o.astype(np.int8)), pa.array(n[s, i, o])], names=["solo", "inner", "owned", "n"])

    rows, run = _found(emitted, kernel, block, answer, most)
    return rows.mapInArrow(run, "solo boolean, inner int, owned byte, n long")
