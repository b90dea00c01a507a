"""Exact deduplication by skew-safe combining, with DataFrame functions only."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from trigraph.llm import common

#: Doc ids below this power of ten, counted down from the largest, leave room for the length above them in one decimal.
_ROOM = "20000000000000000000"
_TOP = "9223372036854775807"


def normalised(text: Column) -> Column:
    return F.regexp_replace(text, r"[ \t-\r]+", "")


def _keyed(docs: DataFrame, digest: Callable[[Column], Column]) -> DataFrame:
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), common.whole_text().alias("text")).withColumn("content", normalised(F.col("text")))
    return rows.withColumn("digest", digest(F.col("content")))


def classes(docs: DataFrame, salts: int = 64, digest: Callable[[Column], Column] | None = None) -> DataFrame:
    """digest, content, keep_id, keep_length, group_size: one row per distinct normalised text.

    Rows combine in three stages, each of which compares digest and whole content: within each input partition before
    anything moves, among the partitions that share a salt, and at last among the salts' winners. So a group of any size
    sends one row per partition to one of the salts' tasks, and one row per salt to the last."""
    rows = _keyed(docs, digest or (lambda c: F.sha2(c, 256)))
    back = F.expr(f"CAST({_TOP} AS DECIMAL(20,0)) - CAST(coalesce(doc_id, {_TOP}) AS DECIMAL(20,0))")
    rank = F.char_length("text").cast("decimal(10,0)") * F.expr(f"CAST('{_ROOM}' AS DECIMAL(20,0))") + back
    local = rows.select("digest", "content", rank.cast("decimal(38,0)").alias("rank"), F.pmod(F.spark_partition_id(), F.lit(salts)).alias("salt"))
    salted = local.groupBy("digest", "salt", "content").agg(F.max("rank").alias("rank"), F.count("*").alias("n"))
    last = salted.groupBy("digest", "content").agg(F.max("rank").alias("rank"), F.sum("n").alias("group_size"))
    keep = F.expr(f"CAST(CAST({_TOP} AS DECIMAL(20,0)) - CAST(rank % CAST('{_ROOM}' AS DECIMAL(20,0)) AS DECIMAL(20,0)) AS BIGINT)")
    return last.select("digest", "content", F.nullif(keep, F.lit((1 << 63) - 1)).alias("keep_id"), F.expr(f"CAST(rank DIV CAST('{_ROOM}' AS DECIMAL(20,0)) AS BIGINT)").alias("keep_length"), "group_size")


def _key(digest: Column, content: Column) -> Column:
    return F.concat_ws("/", digest, F.hex(F.xxhash64(content)), F.octet_length(content))


def _names(docs: DataFrame, salts: int, digest: Callable[[Column], Column]) -> DataFrame:
    """name, keep_id, keep_length, group_size of each class; two contents with one name stop the query."""
    found = classes(docs, salts, digest).select(_key(F.col("digest"), F.col("content")).alias("name"), "keep_id", "keep_length", "group_size")
    single = found.groupBy("name").agg(*[F.max(c).alias(c) for c in ("keep_id", "keep_length", "group_size")], F.count("*").alias("contents"))
    size = F.when(F.col("contents") == 1, F.col("group_size")).otherwise(F.raise_error(F.lit("two contents share a digest, a second hash and a length")))
    return single.select(F.concat(F.lit("="), "name").alias("name"), "keep_id", "keep_length", size.alias("group_size"))  # a new key: the join deals both sides itself, so a hot one can be split


def survivors(docs: DataFrame, salts: int = 64) -> DataFrame:
    """One whole row of docs for each class of equal texts: of the rows that carry the winning doc_id and length the smallest.

    Rows alone in their class go through as they are; winners of the others combine before they are dealt by class. Columns of
    any names stay as they are; an empty table gives no rows."""
    digest = lambda c: F.sha2(c, 256)
    own, name, keep_id, keep_length, row = common.fresh(docs, "own_name", "of_name", "of_keep_id", "of_keep_length", "of_row")
    classes = _names(docs, salts, digest).where("group_size > 1")
    many = common.cut(classes.select(F.col("name").alias(name), F.col("keep_id").alias(keep_id), F.col("keep_length").alias(keep_length)))
    text = common.whole_text()
    content = normalised(text)
    rows = docs.withColumn(own, F.concat(F.lit("="), _key(digest(content), content)))
    whole = [F.col(f"`{c}`") for c in docs.columns]
    alone = rows.join(many.select(name), F.col(own) == F.col(name), "left_anti").select(*whole)
    # The condition stays within the aggregate, so that no filter or key of its own reaches docs: both joins share one exchange of it.
    wins = F.col("doc_id").cast("long").eqNullSafe(F.col(keep_id)) & F.char_length(text).eqNullSafe(F.col(keep_length))
    won = rows.join(many, F.col(own) == F.col(name)).groupBy(F.concat(F.lit("="), own)).agg(F.min(F.when(wins, F.struct(*whole))).alias(row)).select(f"{row}.*")
    return alone.union(won)


def membership(docs: DataFrame, salts: int = 64, digest: Callable[[Column], Column] | None = None) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 of every document, dropped ones too.

    Texts are equal when identical without ASCII white space; null counts as empty, and all empty texts are one group. The
    row with the most code points stays, then the smallest doc_id; a row without doc_id stays only among its like, keep_id being null then. Of rows that repeat in
    doc_id too, all that carry the winning doc_id are marked kept. Other columns are ignored, an empty table gives no rows, a
    text of any length is compared whole.

    Rows find their class by digest, a second hash and the length of the content. That this key names one content is
    checked over all classes: two contents with one key stop the query rather than merge."""
    digest = digest or (lambda c: F.sha2(c, 256))
    names = _names(docs, salts, digest).drop("keep_length")
    rows = _keyed(docs, digest).select("doc_id", F.concat(F.lit("="), _key(F.col("digest"), F.col("content"))).alias("name"), F.sha2("content", 256).alias("text_sha256"))
    joined = rows.join(names, "name")
    return joined.select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return membership(common.table(spark, sf_dir, "documents"))


ORACLE = r"""
WITH n AS (
  SELECT doc_id, length(coalesce(text, '')) AS len, regexp_replace(coalesce(text, ''), '[ \t\n\x0b\f\r]', '', 'g') AS content FROM documents
), w AS (
  SELECT content, count(*) AS group_size, arg_min(doc_id, (-len, doc_id)) AS keep_id FROM n GROUP BY content
)
SELECT n.doc_id, w.keep_id, CAST(w.group_size AS BIGINT) AS group_size, n.doc_id = w.keep_id AS kept, sha256(n.content) AS text_sha256
FROM n JOIN w ON n.content = w.content
"""
