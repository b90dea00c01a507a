"""Graphs built from the given tables. Each builder returns raw pairs (src, dst); canonical_edges() makes edges of them."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from trigraph.functions.canonical import build_dictionary, canonical_edges
from trigraph.sources.tables import load


def together(rows: DataFrame, group: str, member: str) -> DataFrame:
    """Pairs of different members that share a group, smaller first."""
    rows = rows.select(F.col(group).alias("g"), F.col(member).alias("x")).where("g is not null and x is not null").distinct()
    return rows.alias("a").join(rows.alias("b"), (F.col("a.g") == F.col("b.g")) & (F.col("a.x") < F.col("b.x"))).select(F.col("a.x").alias("src"), F.col("b.x").alias("dst"))


def part_basket(spark: SparkSession, sf_dir: str) -> DataFrame:
    return together(load(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey"]), "l_orderkey", "l_partkey")


def supp_basket(spark: SparkSession, sf_dir: str) -> DataFrame:
    return together(load(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey"]), "l_orderkey", "l_suppkey")


def order_part_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst"))


def event_next(spark: SparkSession, sf_dir: str, minutes: int = 10) -> DataFrame:
    """A user to the next event's user, within a day.

    The order is made within the slots of a day, so that no task sorts a whole day; a slot's last event is followed by the
    first of the day's next slot that has any, from a table of a row for each slot."""
    slot = F.floor((F.hour("ts") * 60 + F.minute("ts")) / minutes).cast("int")
    events = load(spark, sf_dir, "events", ["ts", "event_id", "user_id"]).select("ts", "event_id", "user_id", F.to_date("ts").alias("day"), slot.alias("slot"))
    firsts = events.groupBy("day", "slot").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first"))
    after = firsts.select("day", "slot", F.lead("first").over(W.partitionBy("day").orderBy("slot")).alias("after"))
    within = events.select("day", "slot", "user_id", F.lead("user_id").over(W.partitionBy("day", "slot").orderBy("ts", "event_id")).alias("next"))
    return within.join(after, ["day", "slot"]).select(F.col("user_id").alias("src"), F.coalesce("next", "after").alias("dst"))


def event_slots(spark: SparkSession, sf_dir: str) -> DataFrame:
    """slot, user_id: the type and the ten-minute window of each event, and its user."""
    slot = F.struct("event_type", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 600_000_000).alias("w"))
    return load(spark, sf_dir, "events", ["ts", "user_id", "event_type"]).select(slot.alias("slot"), "user_id")


def event_window(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users with events of one type in one ten-minute window."""
    return together(event_slots(spark, sf_dir), "slot", "user_id")


def page_nav(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages that link to one address."""
    links = F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))))
    return together(load(spark, sf_dir, "pages", ["page_id", "html"]).select("page_id", links.alias("href")), "href", "page_id")


def word_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    """w: the words of each document of two or more, in order: lower-case runs of letters."""
    words = F.filter(F.split(F.lower("text"), r"[^\p{L}]+"), lambda w: w != "")
    return load(spark, sf_dir, "documents", ["text"]).select(words.alias("w")).where(F.size("w") > 1)


def word_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A word to the next of the same document, as strings."""
    rows = word_lists(spark, sf_dir)
    pairs = F.arrays_zip(F.slice("w", F.lit(1), F.size("w") - 1).alias("src"), F.slice("w", F.lit(2), F.size("w") - 1).alias("dst"))
    return rows.select(F.explode(pairs).alias("p")).select(F.col("p.src").alias("src"), F.col("p.dst").alias("dst"))


def word_bigram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """word_pairs() by dictionary ids."""
    return build_dictionary(word_pairs(spark, sf_dir))[1]


def doc_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that share a line of 20 characters or more."""
    lines = F.explode(F.array_distinct(F.transform(F.split("text", "\n"), F.trim)))
    return together(load(spark, sf_dir, "documents", ["doc_id", "text"]).select("doc_id", lines.alias("line")).where(F.length("line") >= 20), "line", "doc_id")


def emb_cos(spark: SparkSession, sf_dir: str, least: float = 0.2, block: int = 1024) -> DataFrame:
    """Vectors with a cosine of at least 0.2: blocks of vectors meet block by block, each pair of blocks in one product."""
    rows = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    blocks = max(1, -(-rows.count() // block))
    own = F.pmod(F.hash("vec_id"), F.lit(blocks))
    met = rows.withColumn("own", own).select("vec_id", "embedding", "own", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("other"))
    met = met.select("vec_id", "embedding", "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))

    def product(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = pa.Table.from_batches(list(batches))
        ids, owns = held["vec_id"].to_numpy(), held["own"].to_numpy()
        vectors = np.array(held["embedding"].to_pylist(), np.float64)
        vectors /= np.linalg.norm(vectors, axis=1, keepdims=True)
        left, right = np.flatnonzero(owns == key[0].as_py()), np.flatnonzero(owns == key[1].as_py())
        a, b = np.nonzero(vectors[left] @ vectors[right].T >= least)
        a, b = ids[left[a]], ids[right[b]]
        kept = a < b if key[0].as_py() == key[1].as_py() else a != b
        yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)[kept]), pa.array(np.maximum(a, b)[kept])], names=["src", "dst"])

    return met.groupBy("i", "j").applyInArrow(product, "src long, dst long")


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    return load(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey"]).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


def cust_part_supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer, part and supplier of each line, all three linked; ids 3k, 3k+1, 3k+2."""
    c, p, s = F.col("o_custkey") * 3, F.col("l_partkey") * 3 + 1, F.col("l_suppkey") * 3 + 2
    pairs = F.array(*[F.struct(a.alias("src"), b.alias("dst")) for a, b in ((c, p), (p, s), (c, s))])
    return _lines(spark, sf_dir).select(F.inline(pairs))


def cust_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bipartite: customers 2k, parts 2k+1."""
    return _lines(spark, sf_dir).select((F.col("o_custkey") * 2).alias("src"), (F.col("l_partkey") * 2 + 1).alias("dst"))


def supp_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bipartite: suppliers 2k, parts 2k+1."""
    return load(spark, sf_dir, "lineitem").select((F.col("l_suppkey") * 2).alias("src"), (F.col("l_partkey") * 2 + 1).alias("dst"))


def cust_copart(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers who bought one part."""
    return together(_lines(spark, sf_dir), "l_partkey", "o_custkey")


GRAPHS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (part_basket, supp_basket, order_part_ids, event_next, event_window, page_nav, word_bigram, doc_line, emb_cos, cust_part_supp, cust_part, supp_part, cust_copart)
}


#: The tables that each graph is read from.
TABLES_OF = {name: ("lineitem",) for name in GRAPHS} | dict.fromkeys(("event_next", "event_window"), ("events",)) | dict.fromkeys(("word_bigram", "doc_line"), ("documents",)) | dict.fromkeys(("cust_part_supp", "cust_part", "cust_copart"), ("lineitem", "orders")) | {"page_nav": ("pages",), "emb_cos": ("embeddings",)}


def edges_of(spark: SparkSession, sf_dir: str, graph: str) -> DataFrame:
    return canonical_edges(GRAPHS[graph](spark, sf_dir))
