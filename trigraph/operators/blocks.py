"""Triangles from blocks of packed edges: bounded memory of a task and bounded shuffle space, whatever partitions are asked for.

Edges are stored once, packed by the pair of hashed blocks that their ends lie in. A key is a triple i <= j <= k of groups of
blocks; it gets the (at most three) cells between them and finds the triangles with one node in each, so every triangle is
found once. The number of groups follows from the counted edges, not from rho: the partitions that a method asks for only
mark the edges within one of them, which gives each triangle its type. Keys run in waves, whose shuffles are deleted."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from math import ceil, sqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trigraph.functions.components import checkpoint_folder, swept
from trigraph.functions.partition import Partitioner
from trigraph.operators.emit import pair_key, triple_key

#: Blocks that nodes are hashed into at least; edges of a key's subgraph; bytes of copies that a wave shuffles, before compression.
BLOCKS, EDGES, WAVE_BYTES = 120, 1 << 21, 3 << 29
#: Edges of a packed row, which stays below half a region of G1's heap, and their bytes each; edges of a batch of packed rows.
ROW, WIDTH, BATCH = 1 << 15, 9, 1 << 18
#: Ends in a task are below this, so that a sorted edge (x, y, mark) is one integer; others are renumbered there.
SHIFT = 30
#: Candidates that a task holds at a time.
CHUNK = 1 << 18
#: Ends below which a task counts its degrees in a plain table; others are renumbered there.
COUNTED = 1 << 22
#: Nodes of the largest degrees among a key's edges, between which a plain table tells the edges.
HUBS = 1 << 12
#: Bytes of an Arrow batch that goes to a task: else a whole key is one batch, which the JVM holds twice beside its heap.
BATCH_SETTING, BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", 2 << 20


def packed(edges: DataFrame, part: Partitioner | None, blocks: int, each: int = 0) -> DataFrame:
    """p <= q, n, x, y, mark: the edges between two blocks, x in p and y in q, as bytes; ends of four bytes where they fit.

    mark is 1 for edges within a partition of part, plus 2 where y is the end that was given first. each: so many hashed blocks
    of every partition, one partition's after the other's, instead of blocks that partitions share."""
    parted = part.parts(edges) if part else edges.withColumns({"pu": F.lit(0), "pv": F.lit(1)})
    hashed = lambda c, n: F.pmod(F.xxhash64(F.col(c).cast("long"), F.lit(7)), F.lit(n)).cast("int")
    bu, bv = (F.col(f"p{c}") * each + hashed(c, each) if each else hashed(c, blocks) for c in ("u", "v"))
    rows = parted.select(F.col("u").cast("long").alias("u"), F.col("v").cast("long").alias("v"), (F.col("pu") == F.col("pv")).cast("int").alias("inner"), bu.alias("bu"), bv.alias("bv"))
    turned = F.col("bu") > F.col("bv")
    mark = (F.col("inner") + F.when(turned, 2).otherwise(0)).cast("byte")
    rows = rows.select((F.least("bu", "bv") * blocks + F.greatest("bu", "bv")).alias("cell"), F.when(turned, F.col("v")).otherwise(F.col("u")).alias("x"), F.when(turned, F.col("u")).otherwise(F.col("v")).alias("y"), mark.alias("mark"))
    names = ["p", "q", "n", "x", "y", "mark"]

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0

        def answer() -> Iterator[pa.RecordBatch]:
            cell, x, y, mark = (np.concatenate([b[c].to_numpy() for b in held]) for c in ("cell", "x", "y", "mark"))
            held.clear()
            order = np.lexsort((x, cell))
            cell, x, y, mark = cell[order], x[order], y[order], mark[order]
            if min(x.min(), y.min()) >= 0 and max(x.max(), y.max()) < 1 << 31:
                x, y = x.astype(np.int32), y.astype(np.int32)
            cuts = np.flatnonzero(np.append(np.append(True, cell[1:] != cell[:-1]), True))
            spans = [(s, min(s + ROW, e)) for a, e in zip(cuts[:-1], cuts[1:], strict=True) for s in range(a, e, ROW)]
            done = 0
            while done < len(spans):
                some, size = [], 0
                while done < len(spans) and size < BATCH:
                    some.append(spans[done])
                    size += spans[done][1] - spans[done][0]
                    done += 1
                of = cell[[s for s, _ in some]].astype(np.int32)
                columns = [pa.array(of // blocks), pa.array(of % blocks), pa.array([int(e - s) for s, e in some], pa.int64()), *(pa.array([c[s:e].tobytes() for s, e in some], pa.binary()) for c in (x, y, mark))]
                yield pa.RecordBatch.from_arrays(columns, names=names)

        for batch in batches:
            if batch.num_rows:
                held.append(batch)
                n += batch.num_rows
            if n >= EDGES:
                yield from answer()
                n = 0
        if n:
            yield from answer()

    return rows.repartition("cell").mapInArrow(pack, "p int, q int, n long, x binary, y binary, mark binary")


def _coded(x: np.ndarray, y: np.ndarray, mark: np.ndarray, same: bool) -> np.ndarray:
    """Edges as integers that sort by (x, y), the mark in the last two bits; within one group the smaller end first."""
    x, y = x.astype(np.int64, copy=False), y.astype(np.int64, copy=False)
    if same:
        turned = x > y
        x, y, mark = np.where(turned, y, x), np.where(turned, x, y), mark ^ (turned * np.int8(2))
    return x << (SHIFT + 3) | y << 2 | mark


def _sorted(coded: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """x, y, mark and code, by (x, y)."""
    coded.sort()
    mark, code = (coded & 3).astype(np.int8), coded >> 2
    return code >> (SHIFT + 1), code & ((1 << SHIFT + 1) - 1), mark, code


class _Members:
    """Whether codes are among sorted ones, and where: most others fail at a table of hashes."""

    def __init__(self, code: np.ndarray):
        self.code, self.shift = code, np.uint64(64 - min(24, max(10, (8 * len(code)).bit_length())))
        self.table = np.zeros(1 << (64 - int(self.shift)), bool)
        self.table[self._hash(code)] = True

    def _hash(self, code: np.ndarray) -> np.ndarray:
        return ((code.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).view(np.int64)

    def __call__(self, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        maybe = np.flatnonzero(self.table[self._hash(wanted)])
        asked = wanted[maybe]
        at = np.minimum(np.searchsorted(self.code, asked), len(self.code) - 1)
        hit = self.code[at] == asked
        return maybe[hit], at[hit]


def _lists(first: np.ndarray, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the list of each node begins in `first`, which is sorted, and how long it is. nodes may be in any order."""
    heads = np.flatnonzero(np.append(True, first[1:] != first[:-1]))
    names, length = first[heads], np.diff(np.append(heads, len(first)))
    at = np.minimum(np.searchsorted(names, nodes), len(names) - 1)
    found = names[at] == nodes
    return np.where(found, heads[at], 0), np.where(found, length[at], 0)


def triangles_between(xy, xz, yz) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Chunks of triangles as places in the three sorted cells: for each edge x-y the shorter of the two lists is tried against the other."""
    if not (len(xy[0]) and len(xz[0]) and len(yz[0])):
        return
    of_x, of_y = _lists(xz[0], xy[0]), _lists(yz[0], xy[1])
    in_x, in_y = _Members(xz[3]), _Members(yz[3])
    both = (of_x[1] > 0) & (of_y[1] > 0)
    for by_x in (True, False):
        begin, length = of_x if by_x else of_y
        live = np.flatnonzero(both & ((of_x[1] <= of_y[1]) == by_x))
        lists, other, known = (xz[1], xy[1], in_y) if by_x else (yz[1], xy[0], in_x)
        ends = np.cumsum(length[live])
        done = 0
        while done < len(live):
            stop = max(done + 1, int(np.searchsorted(ends, (ends[done - 1] if done else 0) + CHUNK, side="right")))
            some = live[done:stop]
            many = length[some]
            place = np.arange(int(many.sum())) + np.repeat(begin[some] - (np.cumsum(many) - many), many)
            which, at = known(np.repeat(other[some] << (SHIFT + 1), many) | lists[place])
            edge = some[np.searchsorted(np.cumsum(many), which, side="right")]
            yield (edge, place[which], at) if by_x else (edge, at, place[which])
            done = stop


def by_local_degree(cells: dict) -> tuple[dict, np.ndarray, np.ndarray]:
    """The cells of a key, each edge from the end of smaller (degree, id) among the key's edges: an order that only this key needs to
    know, since the three edges of a triangle meet in one key alone. Also the slot of each node among the HUBS of largest degree
    (-1: none), and whether two hubs x, y are joined, at slot of x * HUBS + slot of y."""
    ends = [a for v in cells.values() for a in v[:2]]
    most = max(int(a.max()) for a in ends)
    degree = sum(np.bincount(a, minlength=most + 1) for a in ends)
    hubs = np.argpartition(degree, -HUBS)[-HUBS:] if len(degree) > HUBS else np.arange(len(degree))
    slot, joined = np.full(len(degree), -1, np.int32), np.zeros(HUBS * HUBS, bool)
    slot[hubs[np.argsort(-degree[hubs])]] = np.arange(len(hubs))
    out = {}
    for c, (x, y, _, code) in cells.items():
        dx, dy, sx, sy = degree[x], degree[y], slot[x].astype(np.int64), slot[y].astype(np.int64)
        out[c] = x, y, ((dx > dy) | (dx == dy) & (x > y)).astype(np.int8) << 1, code
        both = (sx >= 0) & (sy >= 0)
        joined[sx[both] * HUBS + sy[both]] = True
    return out, slot, joined


def wedges_between(xy, xz, yz, groups: tuple[int, int, int], middle: bool, slot: np.ndarray | None = None, joined: np.ndarray | None = None) -> tuple[int, int]:
    """Wedges with a node in each group, one after the other, and how many of them their third edge closes.

    A wedge is a pair of edges that have their first end in common; with middle, one edge's second end, the other's first.
    A pair of ends in one group is taken once, in order: the key of three, two or one group sees each wedge once.
    slot, joined: of by_local_degree(); wedges between two hubs are looked up there, most of which are closed."""
    tried = closed = 0
    i, j, k = groups
    # The pivot among x, y and z in turn: its two cells, which column it is in, the cell that closes, whether the ends share a group.
    for one, at_one, two, at_two, other, same in ((xy, 0, xz, 0, yz, j == k), (xy, 1, yz, 0, xz, i == k), (xz, 1, yz, 1, xy, i == j)):
        if not (len(one[0]) and len(two[0])):
            continue
        known = _Members(other[3]) if len(other[0]) else None
        for flip in ((1, 0), (0, 1)) if middle else ((0, 0),):
            sides = []
            for cell, at, turn in ((one, at_one, flip[0]), (two, at_two, flip[1])):
                mine = np.flatnonzero((cell[2] >> 1 == at) != bool(turn))  # mark's 2: the first end is y
                pivot, end = cell[at][mine], cell[1 - at][mine]
                order = np.argsort(pivot, kind="stable") if at else slice(None)
                sides.append((pivot[order], end[order]))
            pairs = [(*sides, False)]
            if slot is not None:
                hub = [slot[end] >= 0 for _, end in sides]
                only = lambda n, is_hub: tuple(a[hub[n] == is_hub] for a in sides[n])
                pairs = [(only(0, True), only(1, True), True), (only(0, False), sides[1], False), (only(0, True), only(1, False), False)]
            for (pivot, end), (first, ends), hubs in pairs:
                if not (len(pivot) and len(first)):
                    continue
                begin, length = _lists(first, pivot)
                total, done = np.cumsum(length), 0
                rows, columns = (slot[end].astype(np.int64) * HUBS, slot[ends].astype(np.int64)) if hubs else (None, None)
                while done < len(pivot):
                    stop = max(done + 1, int(np.searchsorted(total, (total[done - 1] if done else 0) + CHUNK, side="right")))
                    many = length[done:stop]
                    place = np.arange(int(many.sum())) + np.repeat(begin[done:stop] - (np.cumsum(many) - many), many)
                    if hubs and not same:
                        tried += len(place)
                        closed += int(np.count_nonzero(joined[np.repeat(rows[done:stop], many) + columns[place]]))
                    else:
                        a, b = np.repeat(end[done:stop], many), ends[place]
                        if same:
                            up = a < b
                            a, b = a[up], b[up]
                        tried += len(a)
                        if hubs:
                            closed += int(np.count_nonzero(joined[slot[a] * HUBS + slot[b]]))
                        elif known:
                            closed += len(known(a << (SHIFT + 1) | b)[0])
                    done = stop
    return tried, closed


SCHEMAS = {"count": "inner int, n long", "list": "a long, b long, c long, inner int", "node": "x long, n long", "edge": "u long, v long, n long", "wedge": "closed int, n long", "middle": "closed int, n long", "local": "closed int, n long"}


def _held(batches: Iterator[pa.RecordBatch], more: tuple[str, ...] = ()) -> dict[tuple[int, int], list]:
    """x, y, mark (and more) of a key's packed rows, by their groups p and q."""
    held: dict[tuple[int, int], list] = {}
    for batch in batches:
        for p, q, x, y, mark, *rest in zip(*(batch[c] for c in ("p", "q", "x", "y", "mark", *more)), strict=True):
            mark = np.frombuffer(mark.as_buffer(), np.int8)
            x, y = (np.frombuffer(b, np.int32 if b.size == 4 * len(mark) else np.int64) for b in (x.as_buffer(), y.as_buffer()))
            held.setdefault((p.as_py(), q.as_py()), []).append((x, y, mark, *(v.as_py() for v in rest)))
    return held


def _numbered(held: dict[tuple[int, int], list], most: int) -> np.ndarray | None:
    """The key's ends in order, by whose places they are renumbered; None where all are below `most` as they are."""
    every = [a for rows in held.values() for x, y, *_ in rows for a in (x, y)]
    return np.unique(np.concatenate(every)) if any(a.min() < 0 or a.max() >= most for a in every) else None


def kernel(answer: str):
    """The function of a key's packed rows (k0, k1, p, q, x, y, mark), p and q being groups of blocks already."""
    names = [c.split()[0] for c in SCHEMAS[answer].split(", ")]

    def run(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        i, j, k = (v.as_py() for v in key)
        held = _held(batches)
        wedges = answer in ("wedge", "middle", "local")
        if answer not in ("wedge", "middle") and any(c not in held for c in ((i, j), (i, k), (j, k))):
            return
        ids = _numbered(held, COUNTED if answer == "local" else 1 << SHIFT)
        place = (lambda a: a) if ids is None else (lambda a: np.searchsorted(ids, a))
        cells = {}
        for c in ((i, j), (i, k), (j, k)):
            if c not in cells:
                rows = held.pop(c, [])
                cells[c] = _sorted(np.concatenate([np.empty(0, np.int64), *(_coded(place(x), place(y), mark, c[0] == c[1]) for x, y, mark in rows)]))
        rows = None
        hubs = ()
        if answer == "local":
            cells, *hubs = by_local_degree(cells)
        xy, xz, yz = cells[i, j], cells[i, k], cells[j, k]
        real = (lambda a: a) if ids is None else (lambda a: ids[a])
        batch = lambda *columns: pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=names)
        if wedges:
            tried, closed = wedges_between(xy, xz, yz, (i, j, k), answer == "middle", *hubs)
            yield batch(np.arange(2, dtype=np.int32), np.array([tried - closed, closed], np.int64))
            return
        inner = {c: v[2] & 1 for c, v in cells.items()}
        within = lambda e, f, g: inner[i, j][e] + inner[i, k][f] + inner[j, k][g]
        kinds, seen = np.zeros(4, np.int64), {c: np.zeros(len(v[0]), np.int64) for c, v in cells.items()} if answer in ("node", "edge") else {}
        for e, f, g in triangles_between(xy, xz, yz):
            if answer == "list":
                ends = np.sort(np.stack([real(xy[0][e]), real(xy[1][e]), real(xz[1][f])]), axis=0)
                yield batch(*ends, within(e, f, g).astype(np.int32))
            elif answer == "count":
                kinds += np.bincount(within(e, f, g), minlength=4)
            else:
                for c, places in (((i, j), e), ((i, k), f), ((j, k), g)):
                    seen[c] += np.bincount(places, minlength=len(seen[c]))
        if answer == "count":
            yield batch(np.arange(4, dtype=np.int32), kinds)
        elif answer == "edge":
            for c, n in seen.items():
                at = np.flatnonzero(n)
                x, y = real(cells[c][0][at]), real(cells[c][1][at])
                yield batch(np.minimum(x, y), np.maximum(x, y), n[at])
        elif answer == "node":  # a triangle has two edges at each node
            nodes, of = np.unique(np.concatenate([a for v in cells.values() for a in v[:2]]), return_inverse=True)
            n = np.bincount(of, weights=np.concatenate([a for c in cells for a in (seen[c], seen[c])]), minlength=len(nodes)).astype(np.int64) // 2
            at = np.flatnonzero(n)
            yield batch(real(nodes[at]), n[at])

    return run


def sightings_of_key(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """solo, inner, owned, n of the triangles of one key of split_sightings()."""
    of, i, j, k = (v.as_py() for v in key)
    held = _held(batches, ("own",))
    wanted = ((i, j), (i, k), (j, k))
    if any(c not in held for c in wanted):
        return
    ids = _numbered(held, 1 << SHIFT)
    place = (lambda a: a) if ids is None else (lambda a: np.searchsorted(ids, a))
    cells = {}
    for c in wanted:
        if c not in cells:  # own in the mark's second bit, where packed() has the direction
            rows = [(place(x), place(y), mark & 1 | (own and 2)) for x, y, mark, own in held.pop(c)]
            ordered = ((np.minimum(x, y), np.maximum(x, y), mark) for x, y, mark in rows) if c[0] == c[1] else rows
            cells[c] = _sorted(np.concatenate([_coded(*row, False) for row in ordered]))
    rows = ordered = None
    xy, xz, yz = (cells[c] for c in wanted)
    n = np.zeros(8, np.int64)
    for e, f, g in triangles_between(xy, xz, yz):
        a, b, c = xy[2][e], xz[2][f], yz[2][g]
        n += np.bincount(((a & 1) + (b & 1) + (c & 1)) * 2 + ((a & b & c) >> 1), minlength=8)
    at = np.flatnonzero(n)
    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), of < 0)), pa.array((at // 2).astype(np.int32)), pa.array(np.where(at // 2 == 3, 1 + at % 2, 0).astype(np.int8)), pa.array(n[at])], names=["solo", "inner", "owned", "n"])


def split_groups(inner: int, outer: int, most: int) -> tuple[int, int, int]:
    """Groups of nodes that a pair of partitions, a partition alone and each partition of a triple are cut into, so that no three
    groups have more than `most` edges between them; inner and outer: the most edges of a partition and between two."""
    cut = lambda edges, per: max(1, ceil(sqrt(per * edges / most)))
    return cut(2 * inner + outer, 6), cut(inner, 6), cut(3 * outer, 1)


def split_sightings(edges: DataFrame, part: Partitioner, type1: str = "pair", least: int = BLOCKS, most: int = EDGES, wave_bytes: int = WAVE_BYTES) -> DataFrame:
    """solo, inner, owned, n: every sighting of the type-split method, as kernel_counts() of type_split_emit() has them.

    Each edge goes to the pairs and triples of partitions that type_split_emit() sends it to (type1="solo": an inner edge to its
    partition alone too) and a triangle is found in every one of them that has its edges. What bounds memory is a cut within each of
    these subgraphs: into groups of hashed blocks, whose triples are the keys; the subgraphs of all waves stay those of the method."""
    rho, spark = part.rho, edges.sparkSession
    if rho < 2:
        raise ValueError("the type-split method needs two partitions or more")
    folder = f"{checkpoint_folder(spark)}/blocks-{uuid.uuid4()}"
    path, each = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/cells"), max(1, least // rho)
    a, b = (F.floor(F.col(c) / F.lit(each)).cast("int") for c in ("p", "q"))
    while True:
        with small_batches(spark):
            swept(packed(edges, part, rho * each, each), lambda d: d.write.mode("overwrite").parquet(f"{folder}/cells"))
        cells = spark.read.parquet(f"{folder}/cells")
        sums = {r["within"]: r for r in cells.groupBy(a.alias("a"), b.alias("b")).agg(F.sum("n").alias("n")).groupBy((F.col("a") == F.col("b")).alias("within")).agg(F.max("n").alias("most"), F.sum("n").alias("n")).collect()}
        inner, outer = (sums[k]["most"] if k in sums else 0 for k in (True, False))
        groups = split_groups(inner, outer, most)
        if max(groups) <= each:
            break
        each = max(groups)
        a, b = (F.floor(F.col(c) / F.lit(each)).cast("int") for c in ("p", "q"))
    per = [each // g for g in groups]  # blocks of a group: as many in all but the last
    pairs, alone, thirds = (ceil(each / n) for n in per)
    m_inner, m_outer = (sums[k]["n"] if k in sums else 0 for k in (True, False))
    sent = m_inner * ((rho - 1) * pairs + (alone if type1 == "solo" else 0)) + m_outer * (pairs + (rho - 2) * thirds)
    waves = max(1, ceil(sent * WIDTH / wave_bytes))
    whole = lambda c: c.cast("int")
    group = lambda c, n: whole(F.floor(F.pmod(F.col(c), F.lit(each)) / F.lit(n)))
    first = lambda n: F.transform(F.sequence(F.lit(0), F.lit(n - 1)), whole)

    def key(of, p, q, r, own):
        three = F.sort_array(F.array(p, q, r))
        return F.struct(of.cast("long").alias("of"), three[0].alias("i"), three[1].alias("j"), three[2].alias("k"), F.least(p, q).alias("p"), F.greatest(p, q).alias("q"), (p > q).alias("turned"), own.cast("boolean").alias("own"))

    def to_pair(other):
        own = (F.col("a") == F.col("b")) & (other == F.when(F.col("a") == 0, 1).otherwise(0))
        return F.transform(first(pairs), lambda r: key(pair_key(F.least("a", other), F.greatest("a", other), rho), group("p", per[0]), group("q", per[0]), r, own))

    def to_triple(c):
        at = lambda x, g: whole(x * thirds + g)
        low, high = F.least("a", "b", c), F.greatest("a", "b", c)
        of = triple_key(low, F.col("a") + F.col("b") + c - low - high, high, rho)
        return F.transform(first(thirds), lambda r: key(of, at(F.col("a"), group("p", per[2])), at(F.col("b"), group("q", per[2])), at(c, r), F.lit(False)))

    others = F.filter(first(rho), lambda r: (r != F.col("a")) & (r != F.col("b")))
    within = F.flatten(F.transform(others, to_pair))
    if type1 == "solo":
        within = F.concat(within, F.transform(first(alone), lambda r: key(-1 - F.col("a"), group("p", per[1]), group("q", per[1]), r, F.lit(True))))
    across = F.concat(to_pair(F.col("b")), F.flatten(F.transform(others, to_triple)))
    keys = F.when(F.col("a") == F.col("b"), within).otherwise(across)
    held = cells.withColumns({"a": a, "b": b})
    made = "solo boolean, inner int, owned byte, n long"
    for w in range(waves):
        mine = F.filter(keys, lambda t: F.pmod(F.xxhash64(t["of"], t["i"], t["j"], t["k"]), F.lit(waves)) == w)
        rows = held.withColumn("t", F.explode(mine)).select("t.of", "t.i", "t.j", "t.k", "t.p", "t.q", F.when(F.col("t.turned"), F.col("y")).otherwise(F.col("x")).alias("x"), F.when(F.col("t.turned"), F.col("x")).otherwise(F.col("y")).alias("y"), "mark", "t.own")
        found = rows.groupBy("of", "i", "j", "k").applyInArrow(sightings_of_key, made).groupBy("solo", "inner", "owned").agg(F.sum("n").alias("n"))
        with small_batches(spark):
            swept(found, lambda d: d.write.mode("append").parquet(f"{folder}/found"))
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    return spark.read.schema(made).parquet(f"{folder}/found")


@contextmanager
def small_batches(spark: SparkSession):
    """Within it, Spark's Arrow batches have about BATCH_BYTES, also those of one key."""
    before = spark.conf.get(BATCH_SETTING, None)
    spark.conf.set(BATCH_SETTING, str(BATCH_BYTES))
    try:
        yield
    finally:
        spark.conf.unset(BATCH_SETTING) if before is None else spark.conf.set(BATCH_SETTING, before)


def grouped(m: int, blocks: int, most: int) -> tuple[int, int]:
    """Groups, and blocks of each: as many in all but the last, since larger groups would make larger keys. 0: more blocks are needed."""
    least = max(1, ceil(sqrt(6 * m / most)))
    each = blocks // least
    return (ceil(blocks / each), each) if each else (least, 0)


def run_blocks(edges: DataFrame, answer: str, part: Partitioner | None = None, least: int = BLOCKS, most: int = EDGES, wave_bytes: int = WAVE_BYTES, waves: int = 1) -> DataFrame:
    """run_cells() of an edge table, packed()."""
    return run_cells(edges.sparkSession, lambda blocks: packed(edges, part, blocks), answer, least, most, wave_bytes, waves)


def run_cells(spark: SparkSession, pack: Callable[[int], DataFrame], answer: str, least: int = BLOCKS, most: int = EDGES, wave_bytes: int = WAVE_BYTES, waves: int = 1) -> DataFrame:
    """The rows of SCHEMAS[answer] over all triangles: "count" (by the number of edges within a partition), "list", "node", "edge"; counts are added up.

    "wedge" and "middle" try every wedge instead, and count the open and the closed ones: pairs of edges from one first end (u), or
    through a middle node (v of one, u of the other); "local" takes for u the end of the smaller degree within the key. pack(blocks)
    gives the edges as packed() does. The subgraphs of `most` edges at most, as far as nodes hash evenly, are run in waves that
    shuffle about wave_bytes each; a wave's rows are stored."""
    folder = f"{checkpoint_folder(spark)}/blocks-{uuid.uuid4()}"
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/cells")
    m, blocks = 0, least
    while True:
        with small_batches(spark):
            swept(pack(blocks), lambda d: d.write.mode("overwrite").parquet(f"{folder}/cells"))
        cells = spark.read.parquet(f"{folder}/cells")
        m = cells.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
        groups, each = grouped(m, blocks, most)
        if each:
            break
        blocks = groups
    waves = max(waves, ceil(m * groups * WIDTH / wave_bytes))
    group = lambda c: F.floor(F.col(c) / F.lit(each)).cast("int")
    third = lambda r: F.sort_array(F.array(F.col("p"), F.col("q"), r.cast("int")))
    held = cells.select(group("p").alias("p"), group("q").alias("q"), "x", "y", "mark")
    made, keys = SCHEMAS[answer], [c.split()[0] for c in SCHEMAS[answer].split(", ")[:-1]]
    for w in range(waves):
        mine = F.filter(F.transform(F.sequence(F.lit(0), F.lit(groups - 1)), third), lambda t: F.pmod(F.xxhash64(t), F.lit(waves)) == w)
        sent = held.withColumn("t", F.explode(mine)).select(F.col("t")[0].alias("i"), F.col("t")[1].alias("j"), F.col("t")[2].alias("k"), "p", "q", "x", "y", "mark")
        found = sent.groupBy("i", "j", "k").applyInArrow(kernel(answer), made)
        if answer != "list":
            found = found.groupBy(*keys).agg(F.sum("n").alias("n"))
        with small_batches(spark):
            swept(found, lambda d: d.write.mode("append").parquet(f"{folder}/found"))
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    out = spark.read.schema(made).parquet(f"{folder}/found")
    return out if answer == "list" or waves == 1 else out.groupBy(*keys).agg(F.sum("n").alias("n"))
