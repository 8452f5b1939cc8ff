"""Link votes as joins: what a pair of entities gets from each component, without running a scorer.

With doubled mentions a component's link F rises when the two entities share one of its entities, and falls when they do
not but it knows both; else it abstains.  So a round of votes is an equi-join on (document, system, entity).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .durable import durable


def _held(state: DataFrame, resp: DataFrame) -> DataFrame:
    return state.join(resp, ["doc_id", "mention_id"]).select("doc_id", "system_id", F.col("entity_id").alias("e"), "cluster").distinct()


def pair_votes(state: DataFrame, resp: DataFrame, up: int = 2, down: int = -1) -> DataFrame:
    """(doc_id, c1, c2, system_id, vote) for pairs of clusters that share an entity in some component, abstentions left out.

    `state` is (doc_id, mention_id, cluster).
    """
    held = _held(state, resp)
    a, b = held.withColumnRenamed("cluster", "c1"), held.withColumnRenamed("cluster", "c2")
    shared = a.join(b, ["doc_id", "system_id", "e"]).where("c1 < c2").select("doc_id", "c1", "c2", "system_id").distinct()
    pairs = shared.select("doc_id", "c1", "c2").distinct()
    knows = held.select("doc_id", "system_id", "cluster").distinct()
    both = pairs.join(knows.withColumnRenamed("cluster", "c1"), ["doc_id", "c1"]).join(knows.withColumnRenamed("cluster", "c2"), ["doc_id", "c2", "system_id"])
    marked = both.join(shared.withColumn("_up", F.lit(True)), ["doc_id", "c1", "c2", "system_id"], "left")
    return marked.select("doc_id", "c1", "c2", "system_id", F.when(F.col("_up"), up).otherwise(down).cast("long").alias("vote"))


def pair_scores(votes: DataFrame, weights: DataFrame | None = None) -> DataFrame:
    """(doc_id, c1, c2, score); `weights` (system_id, weight) is as long as the ensemble, and broadcast."""
    vote = F.col("vote")
    if weights is not None:
        votes, vote = votes.join(F.broadcast(weights), "system_id", "left"), F.col("vote") * F.coalesce("weight", F.lit(1))
    return votes.groupBy("doc_id", "c1", "c2").agg(F.sum(vote).cast("long").alias("score"))


def singles(resp: DataFrame) -> DataFrame:
    return resp.select("doc_id", "mention_id").distinct().withColumn("cluster", F.col("mention_id"))


def step(state: DataFrame, resp: DataFrame, theta: int = 0, up: int = 2, down: int = -1) -> DataFrame:
    """(doc_id, c1, c2, score): the best merge of each document that has one above `theta`; ties go to the least pair."""
    scores = pair_scores(pair_votes(state, resp, up, down)).where(F.col("score") > theta)
    best = scores.groupBy("doc_id").agg(F.min(F.struct((-F.col("score")).alias("s"), "c1", "c2")).alias("b"))
    return best.select("doc_id", "b.c1", "b.c2", (-F.col("b.s")).alias("score"))


def grow_by_rounds(resp: DataFrame, theta: int = 0, up: int = 2, down: int = -1) -> DataFrame:
    """Link growth by DataFrame rounds, a merge in every document each: for documents too large for one task.

    State is cut at each round by a checkpoint.  Documents that have stopped leave the round.
    """
    resp = durable(resp.select("doc_id", "system_id", "mention_id", "entity_id"))
    state, done = durable(singles(resp)), None
    while True:
        best = durable(step(state, resp, theta, up, down))
        if best.isEmpty():
            out = state if done is None else done.unionByName(state)
            return out.select("doc_id", "mention_id", F.col("cluster").alias("entity_id"))
        still = state.join(best.select("doc_id"), "doc_id", "left_anti")
        done = durable(still if done is None else done.unionByName(still))
        moved = state.join(best, "doc_id").select("doc_id", "mention_id", F.when(F.col("cluster") == F.col("c2"), F.col("c1")).otherwise(F.col("cluster")).alias("cluster"))
        state = durable(moved)
        resp = durable(resp.join(best.select("doc_id"), "doc_id", "left_semi"))
