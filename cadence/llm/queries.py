"""One query for each operator, with production parameters, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import common

SHARD_BYTES = 16 << 20


def tokenizer_path(name: str) -> str:
    from cadence import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .token_counts import token_counts

    return token_counts(common.table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"))


def op2_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .jaccard import join

    return join(common.table(spark, sf_dir, "documents"))


def op3_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .url_filter import judge, labelled_urls

    return judge(common.table(spark, sf_dir, "pages"), labelled_urls(spark))


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import quality

    return quality(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels"))


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .suffix_dedup import report

    return report(common.table(spark, sf_dir, "documents"))


def op6_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .pieces import roundtrip

    return roundtrip(common.table(spark, sf_dir, "documents"), tokenizer_path("piece_bpe_32k.model"))


def op7_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .warc import roundtrip

    return roundtrip(common.table(spark, sf_dir, "pages"))


def op8_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .sharding import shards

    return shards(common.table(spark, sf_dir, "documents"), SHARD_BYTES)


def op9_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .fingerprints import edited_likeness

    return edited_likeness(common.table(spark, sf_dir, "documents"))


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontaminate import hits

    return hits(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))


def queries() -> dict:
    return {name: f for name, f in globals().items() if name.startswith("op") and callable(f)}


def oracle_sql() -> dict[str, str]:
    from . import oracles, suffix_dedup

    return {
        "op2_jaccard_join": oracles.JACCARD_JOIN,
        "op5_suffix_dedup": oracles.suffix_dedup(suffix_dedup.SPAN),
        "op7_warc": oracles.WARC,
        "op8_sharding": f"""
            WITH sized AS (
              SELECT doc_id, ('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '')), 1, 15))::BIGINT AS h,
                     coalesce(strlen(text), 0)::BIGINT AS n_bytes FROM documents),
            tall AS (
              SELECT s.*, d.depth::INTEGER AS depth, h >> (60 - d.depth)::INTEGER AS prefix,
                     sum(n_bytes) OVER (PARTITION BY d.depth, h >> (60 - d.depth)::INTEGER) AS shard_bytes,
                     min(h) OVER (PARTITION BY d.depth, h >> (60 - d.depth)::INTEGER) AS least,
                     max(h) OVER (PARTITION BY d.depth, h >> (60 - d.depth)::INTEGER) AS most
              FROM sized s, generate_series(0, 40) d(depth)),
            best AS (
              SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY depth) AS rn FROM tall
              WHERE shard_bytes <= {SHARD_BYTES} OR least = most)
            SELECT doc_id, n_bytes, CASE WHEN depth = 0 THEN '' ELSE lpad(bin(prefix), depth, '0') END AS shard,
                   0::BIGINT AS page, depth, shard_bytes::BIGINT AS shard_bytes, n_bytes > {SHARD_BYTES} AS oversize
            FROM best WHERE rn = 1""",
    }
