"""The corpus pipeline: quality filter, exact and near deduplication, mixing, BPE encoding.

Each stage takes (spark, docs, sf_dir) and works on all rows of docs; run() writes each stage's rows as Parquet into the
shared folder of spark.checkpoint.dir and reads them again as the next stage's documents."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trigraph.llm import bpe_codec, common, exact_dedup, mixing, near_dedup, quality


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose quality score is 0.5 or more; without any label, all."""
    scored = quality.classify(docs, common.table(spark, sf_dir, "labels"))
    return scored.where(F.col(scored.columns[-1]) >= 0.5).select(*docs.columns)


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The row that stays of each group of equal texts, one also where rows repeat or have no doc_id."""
    return exact_dedup.survivors(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of each near-duplicate group (five words, similarity 0.8), in one row.

    Rows without doc_id stay."""
    return _kept(docs, common.cut(near_dedup.members_of(docs, width=5, percent=80)))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it."""
    return mixing.mix(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every row of the mix."""
    return bpe_codec.encode_digests(docs)


def _kept(docs: DataFrame, members: DataFrame) -> DataFrame:
    """The rows of docs that members keeps, by row_key; where several rows of one group carry its doc_id, the smallest of them.

    Dropped and doubled rows are the smaller side of the join. Columns of any names stay as they are."""
    own, key, group, row = common.fresh(docs, "own_key", "of_key", "of_group", "of_row")
    # Texts without words are no group; their rows meet only where they repeat.
    cluster = F.coalesce(F.col("cluster").cast("string"), F.concat(F.lit("="), "row_key")).alias("group")
    staying = members.where("kept and row_key <> ''").select("row_key", cluster)
    doubled = staying.groupBy("group").agg(F.count("*").alias("n")).where("n > 1").select("group")
    doubled = staying.join(doubled, "group").select("row_key", "group").distinct()
    dropped = members.where("not kept").select("row_key", F.lit(None).cast("string").alias("group")).distinct()
    marked = common.cut(dropped.union(doubled).select(F.col("row_key").alias(key), F.col("group").alias(group)))
    rows = docs.withColumn(own, near_dedup.row_key())
    columns = [F.col(f"`{c}`") for c in docs.columns]
    whole = rows.join(marked.select(key), F.col(own) == F.col(key), "left_anti").select(*columns)
    one = rows.join(marked.where(F.col(group).isNotNull()), F.col(own) == F.col(key)).groupBy(group).agg(F.min(F.struct(*columns)).alias(row)).select(f"{row}.*")
    return whole.union(one)


STAGES = [("quality", keep_quality), ("exact_dedup", drop_exact_copies), ("near_dedup", drop_near_copies), ("mix", mix_sources), ("encode", encode)]

#: No stage but the second has an SQL form.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage; a stage's written rows are deleted as soon as the next one's are complete."""
    docs = common.table(spark, sf_dir, "documents")
    common.ready(spark)
    folder = f"{spark.sparkContext.getCheckpointDir()}/pipeline-{uuid.uuid4()}"
    before = None
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
        if before:
            path = spark._jvm.org.apache.hadoop.fs.Path(before)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
        before = f"{folder}/{name}"
    return STAGES[-1][1](spark, docs, sf_dir)
