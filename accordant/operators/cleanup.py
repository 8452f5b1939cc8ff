"""Clean-up of a grown partition: nested variants, lone mentions, thin support, singletons."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .grouped import by_group

SPAN = ["doc_id", "mention_id", "start", "end"]


def popularity(resp: DataFrame) -> DataFrame:
    """(doc_id, mention_id, support): components that know the mention."""
    return resp.groupBy("doc_id", "mention_id").agg(F.count_distinct("system_id").cast("int").alias("support"))


def nested_pairs(cons: DataFrame, spans: DataFrame) -> DataFrame:
    """(doc_id, entity_id, outer, inner): mentions of one entity of which one lies in the other."""
    held = cons.join(spans.select(*SPAN), ["doc_id", "mention_id"]).select("doc_id", "entity_id", "mention_id", "start", "end")
    a, b = held.toDF("doc_id", "entity_id", "outer", "s1", "e1"), held.toDF("doc_id", "entity_id", "inner", "s2", "e2")
    return a.join(b, ["doc_id", "entity_id"]).where("outer <> inner and s1 <= s2 and e2 <= e1 and (e1 - s1) > (e2 - s2)").select("doc_id", "entity_id", "outer", "inner")


def nested(cons: DataFrame, spans: DataFrame) -> DataFrame:
    """Of nested mentions in an entity the most popular stays, of equally popular ones the shorter.

    Mentions are taken in that order, then by where they start; one that nests with a mention that stays goes.  `cons`
    has support; `spans` is (doc_id, mention_id, start, end).
    """
    rows = cons.join(spans.select(*SPAN), ["doc_id", "mention_id"], "left")

    def keep(group: tuple, columns: dict[str, list]) -> Iterator[tuple]:
        kept: list[tuple] = []
        for m, support, s, e in zip(*(columns[c] for c in ("mention_id", "support", "start", "end"))):
            if s is None or not any((a <= s and e <= b) or (s <= a and b <= e) for a, b in kept if (a, b) != (s, e)):
                yield group[0], m, group[1], support
                if s is not None:
                    kept.append((s, e))

    ranked = rows.withColumn("_rank", -F.col("support")).withColumn("_length", F.col("end") - F.col("start"))
    return by_group(ranked, ["doc_id", "entity_id"], keep, "doc_id bigint, mention_id bigint, entity_id bigint, support int", order=["_rank", "_length", "start", "mention_id"])


def nested_pairwise(cons: DataFrame, spans: DataFrame) -> DataFrame:
    """As `nested` in one step: a mention goes if any mention it nests with is better, even one that goes as well."""
    pairs = nested_pairs(cons, spans)
    s = cons.select("doc_id", "mention_id", "support")
    ranked = pairs.join(s.toDF("doc_id", "outer", "s_outer"), ["doc_id", "outer"]).join(s.toDF("doc_id", "inner", "s_inner"), ["doc_id", "inner"])
    gone = ranked.select("doc_id", F.when(F.col("s_outer") > F.col("s_inner"), F.col("inner")).otherwise(F.col("outer")).alias("mention_id")).distinct()
    return cons.join(gone, ["doc_id", "mention_id"], "left_anti")


def lone(cons: DataFrame, resp: DataFrame, min_support: int = 2, scope: str = "component") -> DataFrame:
    """Mentions that one component alone knows go, unless they corefer with exactly one popular mention.

    Coreference is judged in that component's own output (`component`) or in the final entity (`consensus`).
    """
    if scope not in ("component", "consensus"):
        raise ValueError(scope)
    known = popularity(resp)
    popular = known.where(F.col("support") >= min_support).select("doc_id", F.col("mention_id").alias("peer"))
    if scope == "component":
        own = resp.join(known.where("support = 1").select("doc_id", "mention_id"), ["doc_id", "mention_id"])
        peers = own.join(resp.withColumnRenamed("mention_id", "peer"), ["doc_id", "system_id", "entity_id"])
    else:
        own = cons.select("doc_id", "mention_id", "entity_id").join(known.where("support = 1").select("doc_id", "mention_id"), ["doc_id", "mention_id"])
        peers = own.join(cons.select("doc_id", "entity_id", F.col("mention_id").alias("peer")), ["doc_id", "entity_id"])
    near = peers.join(popular, ["doc_id", "peer"]).groupBy("doc_id", "mention_id").agg(F.count_distinct("peer").alias("near"))
    judged = cons.join(known.withColumnRenamed("support", "_known"), ["doc_id", "mention_id"], "left").join(near, ["doc_id", "mention_id"], "left")
    return judged.where("_known > 1 or coalesce(near, 0) = 1").select(*cons.columns)


def support(cons: DataFrame, resp: DataFrame, least: int = 2) -> DataFrame:
    """Mentions that at least `least` components know."""
    known = popularity(resp).where(F.col("support") >= least)
    return cons.join(known.select("doc_id", "mention_id"), ["doc_id", "mention_id"], "left_semi")


def drop_singletons(cons: DataFrame) -> DataFrame:
    size = F.count("*").over(Window.partitionBy("doc_id", "entity_id"))
    return cons.withColumn("_size", size).where("_size > 1").drop("_size")


def pooled_support(cons: DataFrame, cleaned: DataFrame, resp: DataFrame, spans: DataFrame) -> DataFrame:
    """`resp` in which components of a removed variant count as knowing the variant that stayed in its place."""
    gone = cons.join(cleaned.select("doc_id", "mention_id"), ["doc_id", "mention_id"], "left_anti").select("doc_id", "mention_id")
    pairs = nested_pairs(cons, spans)
    both = pairs.select("doc_id", F.col("outer").alias("mention_id"), F.col("inner").alias("stays")).union(pairs.select("doc_id", F.col("inner").alias("mention_id"), F.col("outer").alias("stays")))
    heirs = both.join(gone, ["doc_id", "mention_id"], "left_semi").join(cleaned.select("doc_id", F.col("mention_id").alias("stays")), ["doc_id", "stays"], "left_semi")
    more = resp.join(heirs, ["doc_id", "mention_id"]).select("doc_id", "system_id", F.col("stays").alias("mention_id"), "entity_id")
    return resp.unionByName(more).dropDuplicates(["doc_id", "system_id", "mention_id"])


def clean(cons: DataFrame, resp: DataFrame, spans: DataFrame | None = None, scope: str = "component", pool_variants: bool = False) -> DataFrame:
    """Nested variants, then (pooled) support, then lone mentions, then singletons."""
    resp = resp.select("doc_id", "system_id", "mention_id", "entity_id")
    if spans is not None:
        kept = nested(cons, spans)
        resp = pooled_support(cons, kept, resp, spans) if pool_variants else resp
        cons = kept
    return drop_singletons(lone(cons, resp, scope=scope))
