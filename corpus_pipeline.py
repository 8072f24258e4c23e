"""From raw documents to token ids: rules, near duplicates, mixing, encoding.

Each stage is a function of (spark, docs, sf_dir); its result is written as Parquet
and read again as the next one's documents. All but the last keep the columns of
``documents``. SQL cannot express the stages, so tests hold the whole against a
brute-force version.
"""

from __future__ import annotations

from obscura import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from obscura.llm import mixing, neardup, pieces, quality
from obscura.llm.common import settle, table

ORACLE_SQL = None


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep."""
    labels = table(spark, sf_dir, "labels")
    return quality.keep(docs, quality.trusted_ids(labels), quality.untrusted_ids(labels))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class."""
    return neardup.deduplicated(docs)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the target weights ask for."""
    return mixing.mix(docs)


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Number and digest of the token ids of each document, and of what they decode to."""
    return pieces.digests(docs, _tokenizer_assets.path("piece_bpe_32k.model"))


STAGES = [("quality_rules", rules), ("near_duplicates", near_duplicates), ("source_mixing", mixture), ("sentencepiece", encoding)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = settle(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
