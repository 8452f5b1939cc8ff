"""The queries of the operators, opN_<name>, and the SQL of those that SQL can express on whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bag_minhash, exact_dedup, line_rules, neighbour_quality, packing, pii_bootstrap, sharding, suffix_tree_lm, token_histogram, word_bpe
from .common import read_table


def tokenizer_path(name: str) -> str:
    """Where the public tokenizer files lie on the driver."""
    from accordant import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_neighbour_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = read_table(spark, sf_dir, "documents").select("doc_id", "text"), read_table(spark, sf_dir, "labels")
    aside = neighbour_quality.held_out(5, 0)
    out = neighbour_quality.scored(docs, labels, usable=~aside, keep_text=False)
    return out.select("doc_id", aside.alias("held_out"), "score", "predicted")


def op2_progressive_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_groups(read_table(spark, sf_dir, "documents"), digest_all=True)


def op3_length_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    lengths = token_histogram.token_lengths(read_table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"))
    return token_histogram.length_histogram(lengths)


def op4_bootstrapped_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii_bootstrap.spans(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    joined = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    return found.select("doc_id", *(count(k) for k in pii_bootstrap.KINDS), F.sha2(joined("base"), 256).alias("base_sha256"), joined("spans").alias("spans"))


def op5_hypergeometric_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = sharding.uniform_shards(read_table(spark, sf_dir, "documents"), shards=8)
    return out.withColumn("law", F.lit("rows")).withColumn("grown_shard", F.lit(None).cast("int"))


def op6_rank_array_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return word_bpe.digests(read_table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"))


def op7_suffix_tree_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    aside = neighbour_quality.held_out(7, 2)
    return suffix_tree_lm.scored(read_table(spark, sf_dir, "documents"), ~aside).withColumn("held_out", aside)


def op8_harmonic_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed(read_table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"))


def op9_line_first_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_rules.judged(read_table(spark, sf_dir, "documents"))


def op10_bag_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bag_minhash.near_duplicate_classes(read_table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_neighbour_quality, op2_progressive_dedup, op3_length_histogram, op4_bootstrapped_pii, op5_hypergeometric_shards, op6_rank_array_bpe, op7_suffix_tree_scores, op8_harmonic_packing, op9_line_first_rules, op10_bag_minhash)}

SQL = {
    "op2_progressive_dedup": """
        WITH d AS (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t FROM documents),
        h AS (SELECT doc_id, sha256(t) AS text_sha256 FROM d),
        g AS (SELECT *, max(doc_id) OVER (PARTITION BY text_sha256) AS keep_id, count(*) OVER (PARTITION BY text_sha256) AS group_size FROM h)
        SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM g""",
}
