"""Driver queries of the text operators: each over its whole table, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate as _decontaminate
from .byte_bpe import byte_bpe
from .common import read
from .jaccard_join import jaccard_join
from .license_scan import license_scan
from .oracles import oracle_sql  # noqa: F401
from .pii import pii_spans
from .quality_model import quality_classifier
from .quality_rules import quality_rules
from .secret_scan import secret_scan
from .suffix_dedup import suffix_dedup
from .toxicity import toxicity


def sites(docs: DataFrame) -> tuple[Column, Column]:
    """Host and path of a row of documents: its source, and its language's section there."""
    return docs["source"], docs["lang"]


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _decontaminate.decontaminate(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan(read(spark, sf_dir, "documents"))


def op3_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan(read(spark, sf_dir, "documents"))


def op4_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    return quality_classifier(docs, read(spark, sf_dir, "labels"), *sites(docs))


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


def op6_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe(read(spark, sf_dir, "documents"))


def op7_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join(read(spark, sf_dir, "documents"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules(read(spark, sf_dir, "documents")).withColumn("posterior", F.round("posterior", 6))


def op9_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With what is left of each text."""
    return suffix_dedup(read(spark, sf_dir, "documents"), full=True).drop("kept")


def op10_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii_spans(read(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_decontaminate, op2_license_scan, op3_secret_scan, op4_quality_classifier, op5_toxicity, op6_byte_bpe, op7_jaccard_join, op8_quality_rules, op9_suffix_dedup, op10_pii)}
