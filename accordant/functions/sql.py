"""Functions of the engine under SQL names: f_measure, pairs_of."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="a bigint, b bigint")
class PairsOf:
    """Every unordered pair of an array's ids."""

    def eval(self, ids: list):
        ids = sorted(set(ids or []))
        for i, a in enumerate(ids):
            for b in ids[i + 1 :]:
                yield a, b


def register(spark: SparkSession) -> None:
    """f_measure(p, r) as a SQL function that stays in the JVM, and pairs_of(array) as a table function."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION f_measure(p DOUBLE, r DOUBLE) RETURNS DOUBLE RETURN CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0 END")
    spark.udtf.register("pairs_of", PairsOf)
