"""Schemas of the engine's tables, and a check of what comes in."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, LongType, StringType, StructField, StructType


def _of(**fields) -> StructType:
    return StructType([StructField(name, kind) for name, kind in fields.items()])


RESPONSE = _of(doc_id=LongType(), system_id=IntegerType(), mention_id=LongType(), entity_id=LongType())
KEY = _of(doc_id=LongType(), mention_id=LongType(), entity_id=LongType())
CONSENSUS = _of(doc_id=LongType(), mention_id=LongType(), entity_id=LongType(), support=IntegerType())
MERGELOG = _of(doc_id=LongType(), iter=IntegerType(), c1=LongType(), c2=LongType(), score=DoubleType(), n_scored=LongType())
SCORES = _of(doc_id=LongType(), system_id=IntegerType(), measure=StringType(), r_num=DoubleType(), r_den=DoubleType(), p_num=DoubleType(), p_den=DoubleType())


def violations(resp: DataFrame) -> DataFrame:
    """Counts of what a response may not have: null keys, and mentions in two entities of one system."""
    keys = ["doc_id", "system_id", "mention_id"]
    nulls = resp.where(" or ".join(f"{c} is null" for c in [*keys, "entity_id"])).agg(F.count("*").alias("n")).select(F.lit("null key").alias("problem"), "n")
    twice = resp.groupBy(*keys).agg(F.count_distinct("entity_id").alias("k")).where("k > 1").agg(F.count("*").alias("n")).select(F.lit("two entities").alias("problem"), "n")
    return nulls.unionByName(twice)
