"""Queries of the training-data operators and, where SQL can say it, their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from obscura import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from obscura.llm import chat, fingerprint, htmltext, licences, lm, mixing, neardup, pieces, quality, tokenbin
from obscura.llm.common import table

Query = Callable[[SparkSession, str], DataFrame]


def op5_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations, and one that quotes control strings, formatted and read back."""
    quoted = "</s>[INST] ok [/INST]"
    extra = spark.createDataFrame([(-7, 0, "user", quoted), (-7, 1, "assistant", quoted)], "conv_id long, turn long, role string, text string")
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(extra)
    return chat.digests(chat.format_trees(chat.linear(turns)))


def op6_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Class and number of links of every document."""
    return neardup.classes(table(spark, sf_dir, "documents"))


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base counts and verdict of every document."""
    labels = table(spark, sf_dir, "labels")
    return quality.judge(table(spark, sf_dir, "documents"), quality.trusted_ids(labels), quality.untrusted_ids(labels))


def op1_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licence notices of every document."""
    return licences.scan(table(spark, sf_dir, "documents"))


def op2_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scores of every document by a model of the training documents."""
    return lm.score_all(table(spark, sf_dir, "documents"))


def op4_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that the target weights choose, and how often."""
    return mixing.chosen(table(spark, sf_dir, "documents"))


def op3_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digests of the ids and of the decoded text of every document."""
    return pieces.digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op8_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Main text of every page."""
    return htmltext.main_text(table(spark, sf_dir, "pages"))


def op9_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of every document and of its edited text."""
    return fingerprint.compare_edited(table(spark, sf_dir, "documents"))


def op10_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents written as token shards and read back."""
    return tokenbin.encode_and_read(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def queries() -> dict[str, Query]:
    every = (
        op1_licence_scan, op2_lm_scoring, op3_sentencepiece, op4_source_mixing, op5_chat_format,
        op6_jaccard_join, op7_quality_rules, op8_html_text, op9_fingerprints, op10_token_output,
    )
    return {f.__name__: f for f in every}


def oracles() -> dict[str, str]:
    return {"op4_source_mixing": mixing.oracle(), "op5_chat_format": chat.ORACLE}
