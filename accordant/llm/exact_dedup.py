"""Exact dedup by progressive refinement: length groups, then prefix hashes, then full hashes.

Each level reads more of a text, and only of texts whose group survived the level before.  All counting is partial
aggregation on short keys, so that a group with a third of all rows costs one row a task.  Texts never move.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, durable, lookup_left, one_of_each, text_or_empty, with_row_keys

PREFIX_BYTES = 256


def _refined(docs: DataFrame, carry: list[str], prefix_bytes: int, digest_all: bool) -> tuple[DataFrame, DataFrame]:
    """Rows (carry..., text_sha256, _open: others share length and prefix) and groups of equal texts (text_sha256, _keep, _n)."""
    text = text_or_empty()
    sized = docs.select(*carry, text.alias("_text"), F.octet_length(text).alias("_len"))

    lengths = durable(sized.groupBy("_len").agg(F.count("*").alias("_n")).where("_n > 1"))
    second = lookup_left(sized, lengths, ["_len"], "doc_id").withColumn("_pre", F.when(F.col("_n").isNotNull(), F.xxhash64(ascii_lower(F.substring("_text", 1, prefix_bytes)))))

    prefixes = durable(second.where("_pre is not null").groupBy("_len", "_pre").agg(F.count("*").alias("_n")).where("_n > 1"))
    third = lookup_left(second.drop("_n"), prefixes, ["_len", "_pre"], "doc_id")
    full = F.sha2(ascii_lower("_text"), 256)
    hashed = durable(third.select(*carry, F.col("_n").isNotNull().alias("_open"), (full if digest_all else F.when(F.col("_n").isNotNull(), full)).alias("text_sha256")))
    return hashed, durable(hashed.where("_open").groupBy("text_sha256").agg(F.max("doc_id").alias("_keep"), F.count("*").alias("_n")).where("_n > 1"))


def exact_groups(docs: DataFrame, prefix_bytes: int = PREFIX_BYTES, digest_all: bool = False) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for each row of `docs` (doc_id, text; other columns are not read).

    Texts are equal when identical after lower-casing A-Z.  A null text counts as empty, so nulls and empty texts are one
    group.  The largest doc_id of a group stays; rows that repeat it are copies as well: all rows with that doc_id are
    `kept` only if it is the largest, so a repeated doc_id with one text is kept as often as it is there.  A null doc_id
    is never the one that stays unless the whole group has none (then keep_id is null and kept is false).
    `digest_all` hashes also the texts that no other can equal; else their text_sha256 is null.  See `one_of_each_text`
    for the rows themselves.
    """
    hashed, groups = _refined(docs, ["doc_id"], prefix_bytes, digest_all)
    out = lookup_left(hashed, groups, ["text_sha256"], "doc_id")
    keep = F.when(F.col("_n").isNull(), F.col("doc_id")).otherwise(F.col("_keep"))
    return out.select("doc_id", keep.alias("keep_id"), F.coalesce("_n", F.lit(1)).cast("long").alias("group_size"), F.coalesce(F.col("doc_id") == keep, F.lit(False)).alias("kept"), "text_sha256")


def one_of_each_text(docs: DataFrame, prefix_bytes: int = PREFIX_BYTES) -> DataFrame:
    """`docs` with one row of each group of equal texts: the one with the largest doc_id, null ids last.

    It is decided by row, so ids may repeat: a text that no other equals stays whatever its id, and of rows that are alike
    in all columns, or that differ in other columns only, one stays.  An empty table stays empty.
    """
    keyed, keys = with_row_keys(docs)
    hashed, groups = _refined(keyed, ["doc_id", *keys], prefix_bytes, False)
    members = lookup_left(hashed.where("_open"), groups, ["text_sha256"], keys[0]).where("_n is not null").select(F.col("text_sha256").alias("group"), *keys, "doc_id")
    top = durable(members.groupBy("group").agg(F.max("doc_id").alias("_top"), F.count("*").alias("_n")))
    members = lookup_left(members, top, ["group"], keys[0]).select("group", *keys, F.when(F.col("doc_id") == F.col("_top"), 0).otherwise(1).alias("_behind"))
    return one_of_each(keyed, keys, members, [F.col("_behind")])
