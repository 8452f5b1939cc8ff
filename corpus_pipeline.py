"""Corpus pipeline: documents to packed training sequences, five stages of the operators in accordant.llm.

Each stage reads what the one before wrote as Parquet.  All but the last return the columns that they are given, whatever
these are called.  Stages that drop rows decide by row and not by id, so null and repeated ids lose no text.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from accordant.llm import bag_minhash, exact_dedup, neighbour_quality, packing, pii_bootstrap
from accordant.llm.common import read_table, stored, unused
from accordant.llm.queries import tokenizer_path

#: SQL has no latent space, signatures or tokenizer; tests hold each stage against brute force instead.
ORACLE_SQL = None


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the labelled neighbours vote for; labels of held-out rows are not learnt from."""
    score, predicted = unused("score", docs.columns), unused("predicted", docs.columns)
    labels = read_table(spark, sf_dir, "labels")
    scored = neighbour_quality.scored(docs, labels, usable=~neighbour_quality.held_out(5, 0), names=(score, predicted))
    return scored.where(F.col(predicted) == 1).select(*docs.columns)


def copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts, the row with the largest id."""
    return exact_dedup.one_of_each_text(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of near duplicates, the row with the least id."""
    return bag_minhash.one_of_each_class(docs)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data replaced by its kind; n_chars follows."""
    clean = pii_bootstrap.redacted(docs)
    if "n_chars" not in docs.columns:
        return clean
    kind = docs.schema["n_chars"].dataType
    return clean.withColumn("n_chars", F.char_length("text").cast(kind)).select(*docs.columns)


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in sequences of 1024 tokens."""
    return packing.packed(docs, tokenizer_path("byte_bpe_50k.json"))


STAGES = [("quality", quality), ("exact dedup", copies), ("near dedup", near_copies), ("personal data", personal_data), ("packing", sequences)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir))
    return docs
