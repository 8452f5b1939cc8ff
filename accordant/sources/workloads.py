"""Gold partitions over the given tables: (doc_id, mention_id, entity_id), with the number of gold entities."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@dataclass(frozen=True)
class Workload:
    """How a gold partition is read by Spark and by SQL."""

    key: Callable[[SparkSession, str], DataFrame]
    sql: str
    entities: int


def _key(doc, mention, entity) -> list:
    return [c.cast("long").alias(n) for c, n in ((doc, "doc_id"), (mention, "mention_id"), (entity, "entity_id"))]


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select(*_key(F.col("o_custkey"), F.col("o_orderkey"), F.substring("o_orderpriority", 1, 1).cast("long") - 1))


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    order = Window.partitionBy("l_partkey").orderBy("l_orderkey", "l_linenumber", "l_suppkey", "l_shipdate", "l_extendedprice")
    code = F.when(F.col("l_returnflag") == "A", 0).when(F.col("l_returnflag") == "N", 2).otherwise(4) + F.when(F.col("l_linestatus") == "O", 1).otherwise(0)
    return table(spark, sf_dir, "lineitem").select(*_key(F.col("l_partkey"), F.col("l_partkey") * 1000 + F.row_number().over(order), code))


def nations(spark: SparkSession, sf_dir: str) -> DataFrame:
    first = F.substring("c_mktsegment", 1, 1)
    code = F.when(first == "A", 0).when(first == "B", 1).when(first == "F", 2).when(first == "H", 3).otherwise(4)
    return table(spark, sf_dir, "customer").select(*_key(F.col("c_nationkey"), F.col("c_custkey"), code))


def weeks(spark: SparkSession, sf_dir: str) -> DataFrame:
    kinds = table(spark, sf_dir, "events").select("event_type").distinct()
    kinds = kinds.select("event_type", (F.row_number().over(Window.orderBy("event_type")) - 1).alias("code"))
    week = F.floor(F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")) / 7)
    events = table(spark, sf_dir, "events").join(F.broadcast(kinds), "event_type")
    return events.select(*_key(F.col("user_id") * 100 + week, F.col("event_id"), F.col("code")))


ORDERS = Workload(orders, "SELECT o_custkey::BIGINT doc_id, o_orderkey::BIGINT mention_id, (left(o_orderpriority, 1)::BIGINT - 1) entity_id FROM orders", 5)
LINES = Workload(
    lines,
    """SELECT l_partkey::BIGINT doc_id, (l_partkey * 1000 + row_number() OVER (PARTITION BY l_partkey ORDER BY l_orderkey, l_linenumber, l_suppkey, l_shipdate, l_extendedprice))::BIGINT mention_id,
    (CASE l_returnflag WHEN 'A' THEN 0 WHEN 'N' THEN 2 ELSE 4 END + CASE l_linestatus WHEN 'O' THEN 1 ELSE 0 END)::BIGINT entity_id FROM lineitem""",
    6,
)
NATIONS = Workload(nations, "SELECT c_nationkey::BIGINT doc_id, c_custkey::BIGINT mention_id, (CASE left(c_mktsegment, 1) WHEN 'A' THEN 0 WHEN 'B' THEN 1 WHEN 'F' THEN 2 WHEN 'H' THEN 3 ELSE 4 END)::BIGINT entity_id FROM customer", 5)
WEEKS = Workload(weeks, "SELECT (user_id * 100 + date_diff('day', DATE '2024-01-01', ts::DATE) // 7)::BIGINT doc_id, event_id::BIGINT mention_id, (dense_rank() OVER (ORDER BY event_type) - 1)::BIGINT entity_id FROM events", 5)
