"""Mixing sources to target weights by entropy balancing."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from trigraph.functions.canonical import build_dictionary
from trigraph.llm import common

#: Rows, and words, of a source that are rounded together on average at most.
BLOCK_ROWS, BLOCK_WORDS = 2_000, 2_000_000
#: Tables of up to so many sources, which have been counted, are broadcast; larger ones are joined.
FEW_SOURCES = 50_000


def sources(compact: DataFrame, weights: Sequence[float], most: float, share: float) -> tuple[DataFrame, int]:
    """key, number, source_size, rows, target of every source, and their number; compact: source, size, n (documents of that size).

    Numbers go by code point, null last; target is the source's share by weight of all sizes, `most` times its size at most,
    the excess shared again: the least of cap and level * weight, where the level is raised until the targets add up. Each
    raising is one aggregate; sources at their cap stay there, so it ends when no further one reaches it."""
    per = common.cut(compact.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size"), F.sum("n").alias("rows")))
    named = per.where("source is not null").select(F.col("source").alias("src"), F.col("source").alias("dst"))
    order = build_dictionary(named)[0]
    last = named.count()
    ids = per.join(order, F.col("source") == F.col("name"), "left").withColumn("number", F.coalesce("id", F.lit(last)).cast("int"))
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), F.pmod("number", F.lit(len(weights))) + 1)
    rows = common.cut(ids.select(F.col("source").alias("key"), "number", "source_size", "rows", weight.alias("weight"), (F.lit(float(most)) * F.col("source_size")).alias("cap")))
    level, capped = 0.0, -1
    total = share * float(rows.agg(F.sum("source_size")).first()[0] or 0)
    while True:
        at_cap = F.col("cap") <= level * F.col("weight")
        one = rows.agg(F.count_if(at_cap).alias("capped"), F.sum(F.when(at_cap, F.col("cap").cast("decimal(30,6)"))).cast("double").alias("held"), F.sum(F.when(~at_cap, F.col("weight").cast("decimal(30,6)"))).cast("double").alias("free")).first()
        if one["capped"] == capped or not one["free"]:
            break
        capped, level = one["capped"], (total - (one["held"] or 0.0)) / one["free"]
    return rows.select("key", "number", "source_size", "rows", F.least(F.col("cap"), F.lit(level) * F.col("weight")).alias("target")), last + 1


def tilts(counts: DataFrame, aims: DataFrame, few: bool, most: float, rounds: int = 60, close: float = 1e-5) -> DataFrame:
    """The dual's solution: aims (number, source_size, target, mean) with the tilt that makes each source's words meet its target.

    Entropy balancing keeps the rates as near to 1 as the constraint allows (in relative entropy, rates at most `most`): a
    document of size x has rate min(most, exp(tilt * x / mean size)). The dual is convex and one-dimensional per source.
    Each round is one distributed aggregate over (number, size, n) = counts, the gradient and curvature of all sources, and a
    Newton step for each, held within the bracket that the signs so far leave. Sums are decimals, so that reruns agree. The
    state is a table as well: the driver learns only whether a source is left. few: the table of sources may be broadcast."""
    spread = F.broadcast if few else lambda df: df
    ceiling = F.col("target") >= most * F.col("source_size") * (1 - 1e-12)
    nothing = F.lit(None).cast("double")
    state = common.cut(aims.withColumns({"tilt": F.when(ceiling, 1e6).otherwise(0.0), "low": nothing, "high": nothing, "live": (F.col("source_size") > 0) & (F.col("target") > 0) & ~ceiling}))
    for _ in range(rounds):
        if state.where("live").isEmpty():
            break
        x = F.col("size") / F.col("mean")
        raw = F.exp(F.least(F.col("tilt") * x, F.lit(50.0)))
        words = F.col("size") * F.col("n")
        exact = lambda c: F.sum(c.cast("decimal(38,9)")).cast("double")
        met = counts.join(spread(state.where("live").select("number", "tilt", "mean")), "number")
        found = met.groupBy("number").agg(exact(F.least(raw, F.lit(float(most))) * words).alias("got"), exact(F.when(raw < most, raw * words * x).otherwise(0.0)).alias("curve"))
        gap = F.col("target") - F.col("got")
        going = F.col("live") & F.col("got").isNotNull() & (F.abs(gap) > close * F.col("target"))
        low, high = F.when(going & (gap > 0), F.col("tilt")).otherwise(F.col("low")), F.when(going & (gap < 0), F.col("tilt")).otherwise(F.col("high"))
        step = F.greatest(F.lit(-4.0), F.least(F.lit(4.0), F.when(F.col("curve") > 0, gap / F.col("curve")).otherwise(F.signum(gap))))
        tried = state.join(spread(found), "number", "left").withColumns({"going": going, "new_low": low, "new_high": high, "new": F.col("tilt") + step})
        outside = F.coalesce((F.col("new") <= F.col("new_low")) | (F.col("new") >= F.col("new_high")), F.lit(False)) & F.col("new_low").isNotNull() & F.col("new_high").isNotNull()
        settled = F.when(F.col("going"), F.when(outside, (F.col("new_low") + F.col("new_high")) / 2).otherwise(F.col("new"))).otherwise(F.col("tilt"))
        state = common.cut(tried.select(*aims.columns, settled.alias("tilt"), F.col("new_low").alias("low"), F.col("new_high").alias("high"), F.col("going").alias("live")))
    return state.select(*aims.columns, "tilt")


#: What mixed() adds to a row: name within this module and type.
ADDED = ("size", "source_size", "target", "rate", "number", "block", "order")


def mixed(docs: DataFrame, weights: Sequence[float] = (5, 2, 1), share: float = 1.0, most: int = 3, seed: int = 29) -> tuple[DataFrame, dict[str, str]]:
    """All rows and columns of docs with what the rounding needs, and the names of those columns, which no column of docs has.

    Sizes are words of ASCII non-white-space; sources go by code point, null last, and weigh `weights` in turn. The driver
    holds nothing but counts, neither documents nor sources. Rates become whole copies
    in blocks of rows of one source (BLOCK_ROWS, BLOCK_WORDS), drawn by a hash of doc_id and text, so that a hot source has more
    blocks, none larger: within a block, rows go from long to short, ties by that hash and doc_id, and each gets the number
    of copies that brings the words so far nearest to what the rates ask (from a start offset drawn by the block). So reruns
    on the same rows agree, however they are dealt, and a retried task gives what the lost one gave; rows that repeat in
    doc_id and text are told apart by nothing, and which of them gets a copy more does not matter. Documents of size 0 are
    never copied more than once: their rate is 1. Null texts count as empty; a text of any length is
    counted whole."""
    spark = docs.sparkSession
    common.ready(spark)
    names = dict(zip(ADDED, common.fresh(docs, *(f"mix_{x}" for x in ADDED)), strict=True))
    size = F.coalesce(F.regexp_count("text", F.lit(common.WORD)), F.lit(0)).cast("long")
    compact = common.cut(docs.select(F.col("source").cast("string").alias("source"), size.alias("size")).groupBy("source", "size").agg(F.count("*").alias("n")))
    aims, many = sources(compact, weights, most, share)
    few = many <= FEW_SOURCES
    mean, blocks = F.greatest(F.lit(1.0), F.col("source_size") / F.col("rows")), F.greatest(F.lit(1), F.ceil(F.col("rows") / BLOCK_ROWS), F.ceil(F.col("source_size") / BLOCK_WORDS)).cast("long")
    aims = aims.select("key", "number", "source_size", "target", mean.alias("mean"), blocks.alias("blocks"))
    table = F.broadcast(aims) if few else aims
    counts = common.cut(compact.join(table.select("key", "number"), F.col("source").eqNullSafe(F.col("key"))).select("number", "size", "n"))
    solved = tilts(counts, aims, few, most)
    inner = dict(zip(solved.columns, common.fresh(docs, *(f"of_{x}" for x in solved.columns)), strict=True))
    full = solved.select(*[F.col(x).alias(n) for x, n in inner.items()])
    full = F.broadcast(full) if few else full
    of = {x: F.col(n) for x, n in inner.items()}
    own = F.col(names["size"])
    rate = F.when(own == 0, 1.0).when(of["target"] <= 0, 0.0).otherwise(F.least(F.exp(F.least(of["tilt"] * own / of["mean"], F.lit(50.0))), F.lit(float(most))))
    drawn = F.col(names["order"])
    sized = docs.withColumn(names["size"], size).withColumn(names["order"], F.xxhash64(F.lit(seed), F.col("doc_id"), common.whole_text()))
    joined = sized.join(full, F.col("source").cast("string").eqNullSafe(of["key"]))
    added = {"size": own, "source_size": of["source_size"], "target": of["target"], "rate": rate, "number": of["number"], "block": F.pmod(drawn, of["blocks"]), "order": drawn}
    return joined.select(*[F.col(f"`{c}`") for c in docs.columns], *[added[x].alias(names[x]) for x in ADDED]), names


def round_block(sizes: np.ndarray, rates: np.ndarray, most: int, start: float) -> np.ndarray:
    """Whole copies for rows from long to short: each brings the words so far as near as it can to those of the rates.

    start, between -1/2 and 1/2 of the longest row, is where the count begins: without it, blocks of few rows would all
    err to one side."""
    copies = np.zeros(len(sizes), np.int64)
    owed = start
    for k in range(len(sizes)):
        size = float(sizes[k])
        if size <= 0:
            copies[k] = 1
            continue
        owed += rates[k] * size
        low = int(rates[k])
        copies[k] = min(most, max(low, min(low + 1, round(owed / size)))) if rates[k] > low else low
        owed -= copies[k] * size
    for _ in range(most):  # what is still owed, which few rows may leave, moves single copies, from long rows to short
        for k in range(len(sizes)):
            step = 1 if owed > 0 and copies[k] < most else -1 if owed < 0 and copies[k] > 0 else 0
            if sizes[k] > 0 and step and abs(owed - step * float(sizes[k])) < abs(owed):
                copies[k] += step
                owed -= step * float(sizes[k])
    return copies


def copies_of(docs: DataFrame, most: int = 3, seed: int = 29, **options) -> DataFrame:
    """doc_id, size, source_size, target, copies for every row of docs; see mixed()."""
    rated, names = mixed(docs, most=most, seed=seed, **options)
    done, copies = _rounded(rated.select(F.col("doc_id").cast("long").alias("doc_id"), *names.values()), names, most, seed)
    return done.select("doc_id", *[F.col(names[x]).alias(x) for x in ("size", "source_size", "target")], F.col(copies).alias("copies"))


def _rounded(rated: DataFrame, names: dict[str, str], most: int, seed: int) -> tuple[DataFrame, str]:
    """The rows with a column of copies, and its name: one Arrow group per block of a source."""
    copies = common.fresh(rated, "mix_copies")[0]
    schema = T.StructType([*rated.schema.fields, T.StructField(copies, T.LongType())])
    size, rate, order = (names[x] for x in ("size", "rate", "order"))

    def one(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = pa.Table.from_batches(list(batches))
        held = held.take(pa.compute.sort_indices(held, [(size, "descending"), (order, "ascending"), ("doc_id", "ascending")]))
        sizes, rates = held[size].to_numpy(), held[rate].to_numpy()
        draw = np.random.Generator(np.random.PCG64([seed, int(key[0].as_py()), int(key[1].as_py())])).uniform(-0.5, 0.5)
        small = sizes[sizes > 0]
        found = round_block(sizes, rates, most, draw * float(small[-1] if len(small) > 1 else small[0]) if len(small) else 0.0)
        yield from held.append_column(copies, pa.array(found)).combine_chunks().to_batches()

    return rated.groupBy(names["number"], names["block"]).applyInArrow(one, schema), copies


def mix(docs: DataFrame, most: int = 3, seed: int = 29, **options) -> DataFrame:
    """The mix itself: the rows of docs, all their columns, each as often as it has copies.

    Whole rows go through the rounding; a block of them fits in memory by its bounds on rows and words."""
    rated, names = mixed(docs, most=most, seed=seed, **options)
    done, copies = _rounded(rated, names, most, seed)
    turn = common.fresh(done, "mix_turn")[0]
    return done.where(F.col(copies) > 0).withColumn(turn, F.explode(F.sequence(F.lit(1), F.col(copies).cast("int")))).select(*[F.col(f"`{c}`") for c in docs.columns])


def op10_entropy_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = copies_of(common.table(spark, sf_dir, "documents"))
    return found.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))
