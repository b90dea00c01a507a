"""Sharding by a two-pass external shuffle."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from trigraph.functions.components import hot_keys
from trigraph.llm import common

#: Least and most bytes of text that a bucket holds on average, and how many buckets there are between: a bucket is shuffled in one task's memory.
BUCKET_BYTES, BUCKETS = (1 << 20, 64 << 20), 4096
#: Rows that repeat in doc_id and text as often as this, and more than one in components.HOT of all, are dealt to all buckets.
REPEATED = 1000


def shuffled(docs: DataFrame, shards: int = 16, seed: int = 17, bucket_bytes: int | None = None) -> DataFrame:
    """All columns of docs, and size, shard, slot: a uniform random order of all rows, dealt to the shards in turn.

    Pass one scatters rows into buckets by a seeded hash of doc_id and text, enough of them that a bucket fits in memory
    and so that a source or a group of copies spreads over all. Pass two orders each bucket by content, so that a retry
    gives the same, shuffles it (Fisher-Yates), and numbers its rows from where the buckets before it end. Row g of the
    whole order is slot g div shards of shard g mod shards: the shards' counts differ by one at most and slots have no
    gaps. The driver holds one count for each bucket (1 to 64 MB of text), nothing of the rows. Null texts have size 1; rows
    that repeat in doc_id and text share a bucket, but for those that are a good part of all rows: these are dealt to all buckets
    once, in a checkpoint, so that a retry finds them where they were counted. An empty table gives no rows. Where docs has columns of the names size, shard
    or slot, the new ones get underscores before theirs: they are the last three columns in any case."""
    spark = docs.sparkSession
    common.ready(spark)
    named = common.fresh(docs, "size", "shard", "slot")
    bucket_name, size_name = common.fresh(docs, "own_bucket", "own_size")
    rows = docs.withColumn(size_name, F.octet_length(common.whole_text()).cast("long") + 1)
    total = rows.agg(F.sum(size_name)).first()[0] or 0
    each = bucket_bytes or min(BUCKET_BYTES[1], max(BUCKET_BYTES[0], total // BUCKETS))
    buckets = max(1, -(-total // each))
    code = F.xxhash64(F.lit(seed), F.col("doc_id"), F.crc32(common.whole_text().cast("binary")))
    dealt = rows.withColumn(bucket_name, F.pmod(code, F.lit(buckets)).cast("int"))
    often = hot_keys(docs.select(code.alias("code")), "code", REPEATED)
    if often:
        spread = F.pmod(F.xxhash64(F.lit(seed), F.monotonically_increasing_id()), F.lit(buckets)).cast("int")
        dealt = dealt.where(~code.isin(often)).union(common.cut(rows.where(code.isin(often)).withColumn(bucket_name, spread)))
    counts = np.zeros(buckets + 1, np.int64)
    for row in dealt.groupBy(bucket_name).count().toLocalIterator():
        counts[row[bucket_name] + 1] = row["count"]
    begins = spark.sparkContext.broadcast(np.cumsum(counts))
    fields = [f for f in dealt.schema.fields if f.name != bucket_name]
    out = T.StructType([*fields[:-1], *[T.StructField(n, t) for n, t in zip(named, (T.LongType(), T.IntegerType(), T.LongType()), strict=True)]])
    names = [f.name for f in fields]

    def one(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bucket = int(key[0].as_py())
        held = pa.Table.from_batches(list(batches)).select(names)
        held = held.take(pa.compute.sort_indices(held, [(n, "ascending") for n in ("doc_id", "text", *[n for n in names if n not in ("doc_id", "text")]) if not pa.types.is_nested(held.schema.field(n).type)]))
        order = fisher_yates(held.num_rows, seed, bucket)
        place = begins.value[bucket] + np.arange(held.num_rows)
        for at in range(0, held.num_rows, 1024):
            part = held.take(pa.array(order[at : at + 1024])).combine_chunks()
            now = place[at : at + 1024]
            yield from pa.table([*part.columns, pa.array((now % shards).astype(np.int32)), pa.array(now // shards)], names=[*names[:-1], *named]).to_batches()

    return dealt.groupBy(bucket_name).applyInArrow(one, out)


def fisher_yates(n: int, seed: int, bucket: int) -> np.ndarray:
    """A uniform order of n rows, the same for the same seed and bucket (numpy's shuffle is Fisher-Yates)."""
    order = np.arange(n)
    np.random.Generator(np.random.PCG64([seed, bucket])).shuffle(order)
    return order


def write_shards(docs: DataFrame, path: str, shards: int = 16, seed: int = 17, bucket_bytes: int | None = None) -> None:
    """Writes the shards as folders shard=k of Parquet files, one of each bucket, in slot order: straight from the buckets, without another shuffle."""
    done = shuffled(docs, shards, seed, bucket_bytes=bucket_bytes)
    shard, slot = done.columns[-2:]
    done.sortWithinPartitions(shard, slot).write.mode("overwrite").partitionBy(shard).parquet(path)


def op6_external_shuffle(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Law rows: counts of the shards differ by one at most; grown_shard is null."""
    done = shuffled(common.table(spark, sf_dir, "documents").select("doc_id", "text"))
    return done.select(F.col("doc_id").cast("long"), "size", F.crc32(common.whole_text().cast("binary")).alias("text_crc32"), F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
