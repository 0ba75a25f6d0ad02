"""From raw documents to token counts: five stages, each over all that the one before kept.

Each stage takes (spark, docs, sf_dir), and its result is written as Parquet and read again as the next one's docs. All but the
last return the columns of documents; texts change in one stage only, where personal data is replaced.

Defined results, of every stage: a null or empty text counts as empty (quality judges it by counts of 0; it has no duplicate, no
benchmark item and no personal data; a null text stays null, and so does its n_chars); rows whose id is null or repeated stand for
themselves, but rows of one id are one document among near duplicates, and rows without an id are never dropped there; further
columns are kept as they are, whatever their names (encoding returns its own alone); an empty table gives an empty result.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from terrain.llm.byte_bpe import byte_bpe
from terrain.llm.common import read, shared_dir
from terrain.llm.decontaminate import without_items
from terrain.llm.jaccard_join import one_of_each
from terrain.llm.pii import redact_texts
from terrain.llm.quality_model import good_documents
from terrain.llm.queries import sites


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts."""
    return good_documents(docs, read(spark, sf_dir, "labels"), *sites(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of documents that links of similarity 0.8 or more connect, the one with the smallest id."""
    return one_of_each(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item (0.8 or more of its 5-word shingles)."""
    return without_items(docs, read(spark, sf_dir, "benchmark"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with personal data replaced by its kind in brackets; n_chars follows the text."""
    columns = docs.columns
    return redact_texts(docs).withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)).select(*columns)


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of the ids of each text and of the bytes that they decode to."""
    return byte_bpe(docs)


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("decontamination", decontamination), ("personal_data", personal_data), ("encoding", encoding)]

#: Training a model and tokenizing are beyond SQL; tests hold the rows against the stages' own brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            folder = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}-{name}"
            docs.write.parquet(folder)
            docs = spark.read.parquet(folder)
    return docs
