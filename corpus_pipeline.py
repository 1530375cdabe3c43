"""From raw documents to packed training sequences.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written as Parquet and read again as the
next stage's docs. All but the last return the columns of documents; n_chars follows the text.
"""

from __future__ import annotations

from mixscan import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mixscan.llm import line_dedup, near_dedup, packing, pii, quality
from mixscan.llm.common import stage, table, text_of


def _counted(docs: DataFrame) -> DataFrame:
    return docs.withColumn("n_chars", F.length(text_of("text")).cast("long")) if "n_chars" in docs.columns else docs


def select_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the ordinal model, fitted on ``labels``, does not place in the best grade go."""
    return quality.select_documents(docs, table(spark, sf_dir, "labels"))


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of lines that repeat closely one stays; documents stay, with the lines that are left."""
    return _counted(line_dedup.dedup_lines(docs))


def dedup_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents that share four fifths of their five-word shingles one stays."""
    return near_dedup.keep_one_of_each(docs, words_each=5, percent=80)


def sanitise(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data and the terms that disclose it are replaced."""
    return _counted(pii.sanitise(docs))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row per piece with its sequence and place."""
    return packing.pack_documents(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("quality", select_quality), ("lines", dedup_lines), ("near", dedup_documents), ("pii", sanitise), ("packing", pack)]

#: SQL cannot express these stages; tests compare each with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, step in STAGES:
        docs = stage(step(spark, docs, sf_dir), f"stage-{name}")
    return docs
