"""The corpus queries and their DuckDB oracles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trigraph.llm import bpe_codec, exact_dedup, html_extract, merkle, mixing, near_dedup, quality, sharding, token_counts, toxicity


def corpus_edited_digests(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can say of op3: lengths, and digests of the edited texts."""
    return merkle.op3_merkle_fingerprints(spark, sf_dir).select("doc_id", "n_chars", "edited_sha256")


def corpus_shard_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can say of op6: the rows, first and last slot of each shard; the shards' bytes depend on the order drawn."""
    done = sharding.op6_external_shuffle(spark, sf_dir)
    return done.groupBy("shard").agg(F.count("*").alias("n_rows"), F.count_distinct("slot").alias("slots"), F.min("slot").alias("first_slot"), F.max("slot").alias("last_slot"))


def corpus_shard_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.op6_external_shuffle(spark, sf_dir).select("doc_id", "size", "law")


def corpus_mix_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can say of op10: sizes, and the sources' targets."""
    return mixing.op10_entropy_mixing(spark, sf_dir).select("doc_id", "size", "source_size", F.round("target", 3).alias("target"))


def corpus_text_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can say of op1: the texts' bytes."""
    return token_counts.op1_token_counts(spark, sf_dir).select("doc_id", "n_bytes")


QUERIES = {
    "op1_token_counts": token_counts.op1_token_counts,
    "op2_quality_co_training": quality.op2_quality_co_training,
    "op3_merkle_fingerprints": merkle.op3_merkle_fingerprints,
    "op4_bpe_codec": bpe_codec.op4_bpe_codec,
    "op5_host_path_extraction": html_extract.op5_host_path_extraction,
    "op6_external_shuffle": sharding.op6_external_shuffle,
    "op7_near_dedup": near_dedup.op7_near_dedup,
    "op8_exact_dedup": exact_dedup.op8_exact_dedup,
    "op9_crf_toxicity": toxicity.op9_crf_toxicity,
    "op10_entropy_mixing": mixing.op10_entropy_mixing,
    "corpus_edited_digests": corpus_edited_digests,
    "corpus_shard_counts": corpus_shard_counts,
    "corpus_shard_sizes": corpus_shard_sizes,
    "corpus_mix_targets": corpus_mix_targets,
    "corpus_text_bytes": corpus_text_bytes,
}

#: The others have no SQL form; their tests hold them against brute force, round trips or held-out labels.
ORACLES = {
    "op8_exact_dedup": exact_dedup.ORACLE,
    "corpus_edited_digests": """
WITH n AS (
  SELECT doc_id, coalesce(text, '') AS own, lead(coalesce(text, '')) OVER (ORDER BY doc_id DESC) AS ahead, first_value(coalesce(text, '')) OVER (ORDER BY doc_id DESC) AS first FROM documents
)
SELECT doc_id, CAST(length(own) AS BIGINT) AS n_chars,
  sha256(substring(own, 1, length(own) - length(own) // 2) || substring(coalesce(ahead, first), 1, length(own) // 2)) AS edited_sha256
FROM n
""",
    "corpus_shard_counts": """
SELECT CAST(shard AS INT) AS shard, CAST((n - shard + 15) // 16 AS BIGINT) AS n_rows, CAST((n - shard + 15) // 16 AS BIGINT) AS slots,
  CAST(0 AS BIGINT) AS first_slot, CAST((n - shard + 15) // 16 - 1 AS BIGINT) AS last_slot
FROM (SELECT count(*) AS n FROM documents), (SELECT unnest(range(16)) AS shard) WHERE shard < n
""",
    "corpus_shard_sizes": "SELECT doc_id, CAST(strlen(coalesce(text, '')) + 1 AS BIGINT) AS size, 'rows' AS law FROM documents",
    "corpus_mix_targets": r"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS DOUBLE) AS total, CAST([5, 2, 1][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3] AS DOUBLE) AS w FROM d GROUP BY source),
r AS (
  SELECT *, 3 * total AS cap, (sum(total) OVER () - (sum(3 * total) OVER o - 3 * total)) / (sum(w) OVER () - (sum(w) OVER o - w)) AS level
  FROM s WINDOW o AS (ORDER BY 3 * total / w, source NULLS LAST ROWS UNBOUNDED PRECEDING)
),
l AS (SELECT coalesce(max(level) FILTER (level * w <= cap), 1e300) AS level FROM r)
SELECT doc_id, CAST(size AS BIGINT) AS size, CAST(total AS BIGINT) AS source_size, round(least(cap, l.level * w), 3) AS target
FROM d JOIN r ON d.source IS NOT DISTINCT FROM r.source, l
""",
    "corpus_text_bytes": "SELECT doc_id, CAST(strlen(coalesce(text, '')) AS BIGINT) AS n_bytes FROM documents",
}
