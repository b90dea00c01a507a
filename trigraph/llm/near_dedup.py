"""Near-duplicate groups by a signature-coordinate inverted join.

Documents are posted under each coordinate-value pair of their MinHash signature. A pair's collisions are the coordinates on
which it agrees; pairs with enough of them are confirmed on their full shingle sets, and linked documents form groups. The
signature has COORDINATES minima under functions of their own, which are posted, and COUNTED ones under one function, one of
each slice of its range, on which the collisions of a pair are counted. What keeps this linear in practice and whole:

* Documents of one shingle set are one class from the start; only a class's smallest doc_id is posted.
* A class can have a partner only if enough of its postings are shared at all; all others leave after one count.
* Prefix: two classes that agree on `least` of their shared postings agree on one of the rarest n - least + 1, so only these
  are posted, and frequent postings (common passages) drop out of the candidate search. For the pairs found so, the rest of
  the two signatures is merged and the collisions are counted; only pairs at the match threshold or above go on.
* Skip: each posting list first sends every member to a few heads; confirmed links make components, and only members of
  different components are merged further. A group of g near copies costs about g comparisons.
* The rest is whole: members of different components that share a list and have sizes that allow the similarity are
  merged, all of them, in blocks. Where a list joins very many components, its members must share a second posting too:
  two classes that agree on `least` postings agree on two of the rarest n - least + 2.

Chances to overlook a pair come from the two thresholds only: MISSED for the postings, five deviations (3e-7) for the count,
both at the very similarity asked for and less above it. With exact=True the postings are the shingles themselves, the count
is not asked for, and nothing is left to chance."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from math import comb, log

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trigraph.functions.components import HOT, connected_components, hot_keys, look_up
from trigraph.llm import common

#: Coordinates of a signature that are posted, coordinates on which collisions are counted, members of a block of a posting list.
COORDINATES, COUNTED, BLOCK = 32, 1024, 512
#: Components of a cell beyond which a second shared posting costs less than blocks: a member has about 17, a cell's blocks are more.
MANY = 32 * BLOCK
#: Heads that each posting list offers in each round of stars.
HEADS = (3,)
#: Chance that a pair at the very threshold agrees on fewer coordinates than asked for, at most.
MISSED = 1e-6
_SEEDS = common.mixed(np.arange(101, 101 + 2 * COORDINATES, dtype=np.uint64)) | np.uint64(1)


def least_matches(similarity: float, coordinates: int = COORDINATES, missed: float = MISSED) -> int:
    """The match threshold: the largest count that a pair of that similarity misses with chance `missed` at most."""
    chance, k = 0.0, 0
    while True:
        chance += comb(coordinates, k) * similarity**k * (1 - similarity) ** (coordinates - k)
        if chance > missed:
            return k
        k += 1


def set_digest(shingles: np.ndarray) -> bytes | None:
    return hashlib.blake2b(shingles.tobytes(), digest_size=16).digest() if len(shingles) else None


def minima(sets: list[np.ndarray]) -> np.ndarray:
    """A row of COORDINATES for each set: its smallest hash, of 32 bits, under each function; zeros for the empty set."""
    sizes = np.array([len(s) for s in sets], np.int64)
    full = np.flatnonzero(sizes)
    out = np.zeros((len(sets), COORDINATES), np.uint32)
    if len(full):
        every = np.concatenate([sets[k] for k in full])
        begins = np.append(0, np.cumsum(sizes[full])[:-1])
        for k in range(COORDINATES):
            scrambled = every * _SEEDS[2 * k] + _SEEDS[2 * k + 1]
            scrambled ^= scrambled >> np.uint64(32)
            scrambled *= _SEEDS[2 * k + 1]
            out[full, k] = np.minimum.reduceat(scrambled >> np.uint64(32), begins).astype(np.uint32)
    return out


def slice_minima(shingles: np.ndarray) -> bytes:
    """The COUNTED coordinates of a sorted set: a byte, never 0, of the smallest hash in each slice of the hashes' range; 0 for none."""
    out = np.zeros(COUNTED, np.uint8)
    at = np.searchsorted(shingles, np.arange(COUNTED, dtype=np.uint64) << np.uint64(64 - COUNTED.bit_length() + 1))
    held = np.append(at[1:], len(shingles)) > at
    out[held] = (shingles[at[held]] >> np.uint64(8)).astype(np.uint8) | np.uint8(1)
    return out.tobytes()


def enough(x: np.ndarray, y: np.ndarray, sizes_x: np.ndarray, sizes_y: np.ndarray, percent: int) -> np.ndarray:
    """Which pairs of rows (counted coordinates) collide often enough.

    The match threshold: the similarity's share of the coordinates that either has, less five deviations. These are a sample
    without return of the union's shingles, so small sets, which have few coordinates in common use, are judged almost exactly."""
    collisions = ((x == y) & (x > 0)).sum(-1, dtype=np.int32)
    either = ((x > 0) | (y > 0)).sum(-1, dtype=np.int32)
    s = percent / 100
    union = (sizes_x + sizes_y) / (1 + s)
    spread = either * s * (1 - s) * np.clip(1 - either / union, 0.02, 1)
    return collisions >= s * either - 5 * np.sqrt(spread) - 1


def signatures(docs: DataFrame, width: int) -> DataFrame:
    """doc_id, row_key, n_shingles, digest of the shingle set, signature (32-bit minima) of whole texts.

    One narrow pass. A text without words has no digest, so that it is linked with nothing."""

    def work(batch: pa.RecordBatch) -> dict:
        sets = [common.shingle_hashes(t.encode("utf-8"), width) for t in batch["text"].to_pylist()]
        return {"doc_id": batch["doc_id"], "row_key": batch["row_key"], "n_shingles": [len(s) for s in sets], "digest": [set_digest(s) for s in sets], "signature": [s.tobytes() for s in minima(sets)]}

    schema = pa.schema([("doc_id", pa.int64()), ("row_key", pa.string()), ("n_shingles", pa.int64()), ("digest", pa.binary()), ("signature", pa.binary())])
    return _texts(docs).withColumn("row_key", row_key()).mapInArrow(common.by_chunks(lambda: work, schema), "doc_id long, row_key string, n_shingles long, digest binary, signature binary")


def row_key():
    """One key for the rows that repeat in doc_id and text; empty for rows without doc_id."""
    one = F.sha2(F.concat_ws("/", F.col("doc_id").cast("long").cast("string"), common.whole_text()), 256)
    return F.coalesce(F.when(F.col("doc_id").isNotNull(), one), F.lit(""))


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), common.whole_text().alias("text"))


def full_sets(docs: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """doc_id, n_shingles, shingles (sorted 64-bit hashes), marks (the counted coordinates) of the classes in wanted (doc_id,
    rep, digest): the texts of the document rep that have that digest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in common.pieces(batch):
                sets = [common.shingle_hashes(t.encode("utf-8"), width) for t in part["text"].to_pylist()]
                same = pa.array([set_digest(s) == d for s, d in zip(sets, part["digest"].to_pylist(), strict=True)])
                columns = [part["doc_id"], pa.array([len(s) for s in sets]), pa.array([s.tobytes() for s in sets], pa.binary()), pa.array([slice_minima(s) for s in sets], pa.binary())]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_shingles", "shingles", "marks"]).filter(same)

    texts = _texts(docs).withColumnRenamed("doc_id", "rep")
    return texts.join(wanted, "rep").select("doc_id", "text", "digest").mapInArrow(run, "doc_id long, n_shingles long, shingles binary, marks binary").dropDuplicates(["doc_id"])


def postings(classes: DataFrame) -> DataFrame:
    """doc_id, key for each coordinate of each class; the key holds the coordinate and its value."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            values = np.frombuffer(b"".join(batch["signature"].to_pylist()), np.uint32).reshape(-1, COORDINATES).astype(np.int64)
            keys = (values + (np.arange(COORDINATES, dtype=np.int64) << 32)).ravel()
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(batch["doc_id"].to_numpy(), COORDINATES)), pa.array(keys)], names=["doc_id", "key"])

    return classes.select("doc_id", "signature").mapInArrow(run, "doc_id long, key long")


def shingle_postings(sets: DataFrame) -> DataFrame:
    """doc_id, key for each shingle of each class."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for doc_id, shingles in zip(batch["doc_id"].to_pylist(), batch["shingles"], strict=True):
                keys = np.frombuffer(shingles.as_buffer(), np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keys), doc_id)), pa.array(keys)], names=["doc_id", "key"])

    return sets.select("doc_id", "shingles").mapInArrow(run, "doc_id long, key long")


def prefix_postings(every: DataFrame, least: DataFrame | int) -> DataFrame:
    """doc_id, key, extra: the postings that can bring a class a partner with `least` matches, in lists of two or more.

    Each class's shared postings, rarest first (ties by key), but for its least - 1 most frequent ones; and, marked extra, the
    next one: two partners share one of the former, and two of all. least: one number, or a table doc_id, least."""
    shared = every.groupBy("key").agg(F.count("*").alias("often")).where("often > 1")
    own = every.join(shared, "key").groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("often", "key"))).alias("lists"))
    own = own.withColumn("least", F.lit(least)) if isinstance(least, int) else own.join(least, "doc_id")
    count = F.size("lists") - F.col("least") + 1
    kept = own.where(count > 0).select("doc_id", count.alias("count"), F.posexplode(F.slice("lists", F.lit(1), count + 1)).alias("place", "one"))
    return kept.select("doc_id", "one.key", (F.col("place") >= F.col("count")).alias("extra"))


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """a, b of the pairs whose full shingle sets reach the similarity: 100 * common >= percent * union."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fits = []
            for x, y in zip(batch["x"], batch["y"], strict=True):
                one, other = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                few, many = (one, other) if len(one) <= len(other) else (other, one)
                if 100 * len(few) < percent * len(many):
                    fits.append(False)
                    continue
                at = np.searchsorted(many, few)
                both = int((many[np.minimum(at, len(many) - 1)] == few).sum())
                fits.append(100 * both >= percent * (len(one) + len(other) - both))
            yield pa.RecordBatch.from_arrays([batch["a"], batch["b"]], names=["a", "b"]).filter(pa.array(fits, pa.bool_()))

    left, right = (sets.select(F.col("doc_id").alias(name), F.col("shingles").alias(value)) for name, value in (("a", "x"), ("b", "y")))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInArrow(run, "a long, b long")


def colliding(pairs: DataFrame, classes: DataFrame, percent: int, counted: bool = True) -> DataFrame:
    """The pairs a, b whose sizes allow the similarity and (counted) whose signatures, merged whole, collide often enough."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                n, m = batch["n"].to_numpy(), batch["m"].to_numpy()
                fits = 100 * np.minimum(n, m) >= percent * np.maximum(n, m)
                if counted:
                    fits &= enough(*(np.frombuffer(b"".join(batch[c].to_pylist()), np.uint8).reshape(-1, COUNTED) for c in "xy"), n, m, percent)
                yield pa.RecordBatch.from_arrays([batch["a"], batch["b"]], names=["a", "b"]).filter(pa.array(fits))

    left, right = (classes.select(F.col("doc_id").alias(e), F.col("n_shingles").alias(n), F.col("marks").alias(v)) for e, n, v in (("a", "n", "x"), ("b", "m", "y")))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "n", "x", "m", "y").mapInArrow(run, "a long, b long")


def stars(members: DataFrame, heads: int, turn: int) -> DataFrame:
    """a < b: every member of a list with up to `heads` of its members of other components, drawn by a hash that the turn changes.

    Heads come one from each of `heads` hash classes of the list, by aggregates that combine before the shuffle."""
    draw = F.xxhash64(F.lit(turn), "doc_id")
    one = members.groupBy(F.col("key").alias("list")).agg(*[F.min_by(F.struct("doc_id", "component"), F.when(F.pmod(draw, F.lit(heads)) == k, draw)).alias(f"h{k}") for k in range(heads)])
    met = look_up(members, "key", one, "list", hot_keys(members, "key")).select("doc_id", "component", F.explode(F.array(*[f"h{k}" for k in range(heads)])).alias("h"))
    met = met.where((F.col("component") != F.col("h.component")) & F.col("h").isNotNull())
    return met.select(F.least("doc_id", "h.doc_id").alias("a"), F.greatest("doc_id", "h.doc_id").alias("b")).distinct()


def across(members: DataFrame, classes: DataFrame, percent: int, counted: bool = True) -> DataFrame:
    """a, b: the pairs of one list and different components whose sizes allow the similarity and (counted) that collide often
    enough, from members (key, doc_id, component) and classes (doc_id, keys, wide, n_shingles, marks).

    A list's members are parted by size into bands so wide that a pair lies in one band or in two that adjoin: each member
    stands in its own and visits the next. Such a cell of more than MANY components is parted by a second posting that a
    pair must share (wide: a document's keys and the extra one). A long cell is cut into blocks by a hash; each block meets
    each other block in a task of its own. A pair comes from the first list, and second posting, that its documents share
    only (keys: a document's lists)."""
    own_band = F.floor(F.log(F.col("n_shingles")) / log(100 / percent)).cast("int")
    stands = F.struct(own_band.alias("band"), F.lit(False).alias("visits"))
    visits = F.struct((own_band + 1).alias("band"), F.lit(True).alias("visits"))

    def placed(df: DataFrame) -> DataFrame:
        return df.withColumn("at", F.explode(F.array(stands, visits))).select("*", F.concat_ws("/", "key", "at.band").alias("cell"), "at.visits")

    def sized(df: DataFrame) -> tuple[DataFrame, list]:
        """of, long, kinds (about how many components) of the cells that have something to compare, and the hot ones."""
        found = df.groupBy(F.col("cell").alias("of")).agg(F.count("*").alias("long"), F.approx_count_distinct("component").alias("kinds"), F.min("component").alias("low"), F.max("component").alias("high"), F.min("visits").alias("empty"))
        sizes = common.cut(found.where("low <> high and not empty").select("of", "long", "kinds"))
        most = max(BLOCK, (sizes.agg(F.sum("long")).first()[0] or 0) // HOT)
        return sizes, [r["of"] for r in sizes.where(F.col("long") > most).collect()]

    sizes, hot = sized(placed(members.join(classes.select("doc_id", "n_shingles"), "doc_id")))
    kept = ["cell", "key", "doc_id", "component", "keys", "wide", "n_shingles", "marks", "visits"]
    held = look_up(placed(members.join(classes, "doc_id")).select(*kept), "cell", sizes, "of", hot).withColumn("second", F.lit(None).cast("long"))
    if percent > 50 and not sizes.where(F.col("kinds") > MANY).isEmpty():
        apart = held.where(F.col("kinds") > MANY).select(*kept, F.explode(F.array_except("wide", F.array("key"))).alias("second")).withColumn("cell", F.concat_ws("/", "cell", "second"))
        parted, hot = sized(apart.select("cell", "component", "visits"))
        held = held.where(F.col("kinds") <= MANY).unionByName(look_up(apart, "cell", parted, "of", hot))
    blocks = F.ceil(F.col("long") / BLOCK).cast("int")
    held = held.withColumn("blocks", blocks).withColumn("own", F.pmod(F.hash("doc_id"), blocks))
    met = held.select(*kept, "second", "own", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    met = met.select(*kept, "second", "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))

    def compare(group: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches))
        _, i, j = (x.as_py() for x in group)
        key, second = table["key"][0].as_py(), table["second"][0].as_py()
        ids, parts, sizes, owns = (table[c].to_numpy() for c in ("doc_id", "component", "n_shingles", "own"))
        if (parts == parts[0]).all():
            return
        guest = table["visits"].to_numpy()
        marks = np.frombuffer(b"".join(table["marks"].to_pylist()), np.uint8).reshape(-1, COUNTED)
        earlier = [{k for k in x if k < key} for x in table["keys"].to_pylist()]
        before = None if second is None else [{k for k in x if k < second and k != key} for x in table["wide"].to_pylist()]
        out: list[np.ndarray] = []
        for k in np.flatnonzero(owns == i):
            near = np.flatnonzero((owns == j) & (parts != parts[k]) & ~(guest & guest[k]) & (100 * np.minimum(sizes, sizes[k]) >= percent * np.maximum(sizes, sizes[k])))
            if i == j:
                near = near[near > k]
            if len(near):
                near = near[enough(marks[near], marks[k], sizes[near], sizes[k], percent)] if counted else near
                near = np.array([n for n in near if earlier[k].isdisjoint(earlier[n]) and (before is None or before[k].isdisjoint(before[n]))], np.int64)
                out.append(np.stack([np.minimum(ids[near], ids[k]), np.maximum(ids[near], ids[k])]))
        if out:
            pairs = np.concatenate(out, axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[0]), pa.array(pairs[1])], names=["a", "b"])

    return met.groupBy("cell", "i", "j").applyInArrow(compare, "a long, b long").distinct()


def groups(docs: DataFrame, width: int = 5, percent: int = 80, exact: bool = False) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every document.

    Texts with A-Z lower-cased are sets of their distinct width-word shingles (all words as one if fewer). Sets are linked
    when 100 * common >= percent * union, confirmed on the full sets; component_id is the smallest doc_id reachable, kept
    marks it. Null and empty texts and those without words have an empty set and stand alone. Rows that repeat in doc_id
    and text share a component, a doc_id's different texts each have their own. Rows without doc_id stand alone with a null
    component and are kept. A text or word of any length is read whole. Other columns are ignored; an empty table gives no
    rows. exact: no link is left to chance, at the cost of a posting for each shingle."""
    return members_of(docs, width, percent, exact).select("doc_id", "n_shingles", "component_id", "kept")


def members_of(docs: DataFrame, width: int = 5, percent: int = 80, exact: bool = False) -> DataFrame:
    """groups() with each row's row_key and cluster, a number of its group; null for rows that stand alone by contract.

    Classes are numbered by 64 bits of their set's digest, as shingles are."""
    common.ready(docs.sparkSession)
    rows = common.cut(signatures(docs, width))
    node = F.conv(F.substring(F.hex("digest"), 1, 16), 16, -10).cast("long")
    with_id = rows.where("digest is not null and doc_id is not null")
    heads_of = with_id.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.first("signature").alias("signature")).withColumn("doc_id", node)
    classes = heads_of.select("doc_id", "rep", "digest", "signature")
    wanted = classes.select("doc_id", "rep", "digest")
    if exact:
        sets = common.cut(full_sets(docs, wanted, width))
        posted = common.cut(prefix_postings(shingle_postings(sets), sets.select("doc_id", F.ceil(F.col("n_shingles") * percent / 100).cast("int").alias("least"))))
    else:
        posted = common.cut(prefix_postings(postings(classes), least_matches(percent / 100)))
        sets = common.cut(full_sets(docs, wanted.join(posted.select("doc_id").distinct(), "doc_id", "left_semi"), width))
    tested = sets.select("doc_id", "n_shingles", "marks")

    def linked(pairs: DataFrame) -> DataFrame:
        return common.cut(confirmed(colliding(pairs, tested, percent, not exact), sets, percent))

    # Every member of a list against a few heads, in rounds: each takes up only lists whose members aren't all linked yet.
    lists_of = posted.where("not extra").select("doc_id", "key")
    members, labels = lists_of.withColumn("component", F.col("doc_id")), None
    for turn, heads in enumerate(HEADS):
        found = linked(stars(members, heads, turn))
        known = found if labels is None else found.union(labels.select(F.col("node").alias("a"), F.col("component").alias("b")))
        labels = connected_components(known, "a", "b")
        named = lists_of.join(labels, lists_of["doc_id"] == labels["node"], "left").select("key", "doc_id", F.coalesce("component", "doc_id").alias("component"))
        lists = named.groupBy("key").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("key")
        members = common.cut(named.join(lists, "key", "left_semi"))
    # What is left between components that share a list, all of it.
    own = posted.groupBy("doc_id").agg(F.collect_list(F.when(~F.col("extra"), F.col("key"))).alias("keys"), F.collect_list("key").alias("wide"))
    crossing = common.cut(confirmed(across(members, tested.join(own, "doc_id"), percent, not exact), sets, percent))
    labels = connected_components(crossing.union(labels.select(F.col("node").alias("a"), F.col("component").alias("b"))), "a", "b")
    named = common.cut(heads_of.join(labels, heads_of["doc_id"] == labels["node"], "left").select("digest", "rep", F.coalesce("component", "doc_id").alias("cluster")))
    least_of = named.groupBy(F.col("cluster").alias("group")).agg(F.min("rep").alias("component_id"))
    reps = common.cut(look_up(named, "cluster", least_of, "group", hot_keys(named, "cluster")).select(F.col("digest").alias("of"), "cluster", "component_id"))
    own_digest = F.when(F.col("doc_id").isNotNull(), F.col("digest")).alias("own_digest")
    mine = rows.select("doc_id", "row_key", "n_shingles", "digest", own_digest)
    alone = mine.where("own_digest is null").select("*", F.lit(None).cast("long").alias("cluster"), F.lit(None).cast("long").alias("component_id"))
    joined = look_up(mine.where("own_digest is not null"), "own_digest", reps, "of", hot_keys(mine, "own_digest"))
    found = joined.select(*alone.columns).unionByName(alone)
    component = F.when(F.col("digest").isNull(), F.col("doc_id")).otherwise(F.col("component_id"))
    return found.select("doc_id", "row_key", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"), "cluster")


def op7_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return groups(common.table(spark, sf_dir, "documents"), width=3, percent=85)
