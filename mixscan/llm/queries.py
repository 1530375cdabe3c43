"""The registered queries of this subpackage, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from mixscan import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from mixscan.llm import exact_dedup, license_scan, line_dedup, near_dedup, packing, pii, piece_codec, quality, reshard, vector_links
from mixscan.llm.common import table


def op1_reshard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reshard.assign_shards(table(spark, sf_dir, "documents"))


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan_licenses(table(spark, sf_dir, "documents"))


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.span_digests(table(spark, sf_dir, "documents"))


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.rate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op6_vector_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vector_links.linked_vectors(table(spark, sf_dir, "embeddings"))


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_groups(table(spark, sf_dir, "documents"))


def op8_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.group_digests(table(spark, sf_dir, "documents"))


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.line_digests(table(spark, sf_dir, "documents"))


def op10_piece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_codec.encoding_digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for k, f in globals().items() if k.startswith("op") and callable(f)}


def oracle_sql() -> dict[str, str]:
    return {"op2_license_scan": license_scan.ORACLE_SQL, "op6_vector_links": vector_links.ORACLE_SQL, "op7_exact_dedup": exact_dedup.ORACLE_SQL}
