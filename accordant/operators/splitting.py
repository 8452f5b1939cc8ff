"""Connected components of each document's co-entity graph: mentions that some chain of component entities joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .durable import durable


def with_parts(resp: DataFrame) -> DataFrame:
    """`resp` with `part`, the least mention of the component that the mention belongs to.

    Labels pass from mentions to entities and back, each time as a minimum, so a round is two partial aggregations; the
    label of the label shortens chains.  Only link votes with doubled mentions may grow the parts apart.
    """
    keys, entity = ["doc_id", "mention_id"], ["doc_id", "system_id", "entity_id"]
    labels = durable(resp.select(*keys).distinct().withColumn("part", F.col("mention_id")))
    while True:
        least = resp.join(labels, keys).groupBy(*entity).agg(F.min("part").alias("part"))
        met = resp.join(least, entity).groupBy(*keys).agg(F.min("part").alias("new"))
        jump = met.select("doc_id", F.col("mention_id").alias("new"), F.col("new").alias("far"))
        met = met.join(jump, ["doc_id", "new"], "left").select(*keys, F.least("new", F.coalesce("far", "new")).alias("new"))
        step = durable(labels.join(met, keys).select(*keys, F.col("new").alias("part"), (F.col("part") != F.col("new")).alias("moved")))
        labels = step.select(*keys, "part")
        if step.where("moved").isEmpty():
            return resp.join(labels, keys)
