"""Queries of the training-data operators and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import jaccard_join, language_id, line_dedup, media, mixing, packing, quality_rules, token_store, url_filters, warc


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = _table(spark, sf_dir, "pages").select("page_id", "url")
    return url_filters.judge(pages).select("page_id", "host", "path", "rule", "verdict", "pattern")


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = quality_rules.judge(_table(spark, sf_dir, "documents"))
    return judged.withColumn("host_rate", F.round("host_rate", 6))


def op3_wavelet_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_store.store(_table(spark, sf_dir, "documents"))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    kept = line_dedup.apply(docs, line_dedup.drop_common(docs))
    return kept.select("doc_id", "n_lines", "n_dropped", "n_first", F.sha2("kept_text", 256).alias("kept_sha256"))


def op5_warc_capture_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = warc.archive(_table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return found.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url_key", "file", "offset", "length")


def op6_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = media.columns(_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "position", "n_items")


def op7_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.best_fit(_table(spark, sf_dir, "documents"))


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(_table(spark, sf_dir, "documents").select("doc_id", "text", "lang"))


def op9_temperature_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "source", mixing.tokens_of(F.col("text")).alias("n_tokens"))
    return mixing.mix(docs, tokens="n_tokens")


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.components(_table(spark, sf_dir, "documents"), k=3, similarity=90)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_url_filters": op1_url_filters,
        "op2_quality_rules": op2_quality_rules,
        "op3_wavelet_tokens": op3_wavelet_tokens,
        "op4_line_dedup": op4_line_dedup,
        "op5_warc_capture_index": op5_warc_capture_index,
        "op6_media_columns": op6_media_columns,
        "op7_best_fit_packing": op7_best_fit_packing,
        "op8_language_id": op8_language_id,
        "op9_temperature_mixing": op9_temperature_mixing,
        "op10_jaccard_join": op10_jaccard_join,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_url_filters": url_filters.ORACLE_SQL,
        "op2_quality_rules": quality_rules.ORACLE_SQL,
        "op4_line_dedup": line_dedup.ORACLE_SQL,
        "op9_temperature_mixing": mixing.ORACLE_SQL,
        "op10_jaccard_join": jaccard_join.ORACLE_SQL,
    }
