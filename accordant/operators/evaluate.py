"""Scores of systems and ensembles: reports, agreement, tiers, gains, best-pick selection, threshold sweeps."""

from __future__ import annotations

import itertools
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import wide
from .measures import all_parts, f_measure, f_of_parts, ratio

MEASURES = ("link", "b3", "ceafe")


def report(scores: DataFrame, by: tuple[str, ...] = ("system_id",), mode: str = "micro") -> DataFrame:
    """(by..., measure, recall, precision, f): parts summed over documents, or (`macro`) the mean of documents' ratios."""
    if mode == "micro":
        sums = scores.groupBy(*by, "measure").agg(*(F.sum(c).alias(c) for c in ("r_num", "r_den", "p_num", "p_den")))
        out = sums.withColumn("recall", ratio(F.col("r_num"), F.col("r_den"))).withColumn("precision", ratio(F.col("p_num"), F.col("p_den")))
        return out.select(*by, "measure", "recall", "precision", f_measure(F.col("precision"), F.col("recall")).alias("f"))
    each = scores.withColumn("recall", ratio(F.col("r_num"), F.col("r_den"))).withColumn("precision", ratio(F.col("p_num"), F.col("p_den")))
    each = each.withColumn("f", f_measure(F.col("precision"), F.col("recall")))
    return each.groupBy(*by, "measure").agg(*(F.avg(c).alias(c) for c in ("recall", "precision", "f")))


def with_mean(rep: DataFrame, by: tuple[str, ...] = ("system_id",)) -> DataFrame:
    """(by..., link, b3, ceafe, avg3): F of the three measures and their mean."""
    wide = rep.groupBy(*by).agg(*(F.max(F.when(F.col("measure") == m, F.col("f"))).alias(m) for m in MEASURES))
    return wide.withColumn("avg3", (F.col("link") + F.col("b3") + F.col("ceafe")) / 3)


def paired_cells(resp: DataFrame) -> tuple[DataFrame, Column, Column]:
    """Cells of every two systems, one taken as the key, by the number of the pair as `system_id`; and the two of a number.

    Mentions are gathered once, with what each system says of them; pairs of systems are made inside a row.
    """
    systems = sorted(r["system_id"] for r in resp.select("system_id").distinct().collect())  # as long as the ensemble
    pairs = list(itertools.combinations(systems, 2))
    listed = F.array(*(F.struct(F.lit(n).alias("pair"), F.lit(a).alias("s1"), F.lit(b).alias("s2")) for n, (a, b) in enumerate(pairs)))
    said = resp.groupBy("doc_id", "mention_id").agg(F.map_from_entries(F.collect_list(F.struct("system_id", "entity_id"))).alias("said"))
    known = F.filter(listed, lambda p: F.map_contains_key("said", p["s1"]) | F.map_contains_key("said", p["s2"]))
    met = said.select("doc_id", "said", F.explode(known).alias("p"))
    met = met.select("doc_id", F.col("p.pair").alias("system_id"), F.try_element_at("said", "p.s1").alias("k"), F.try_element_at("said", "p.s2").alias("r"))
    first, second = (F.element_at(F.array(*(F.lit(p[i]).cast("int") for p in pairs)), F.col("system_id") + 1) for i in (0, 1))
    return met.groupBy("doc_id", "system_id", "k", "r").agg(F.count("*").alias("n")), first, second


def agreement(resp: DataFrame, measures: tuple[str, ...] = MEASURES) -> DataFrame:
    """(s1, s2, measure, f) for every two systems, one taken as the key of the other."""
    systems = sorted(r["system_id"] for r in resp.select("system_id").distinct().collect())  # as long as the ensemble
    return wide_agreement(wide.wide(resp, systems), systems, measures)


def wide_agreement(rows: DataFrame, systems: Iterable[int], measures: tuple[str, ...] = MEASURES) -> DataFrame:
    """`agreement` of the systems of wide rows: pairs of systems are made, and summed, inside a kernel."""
    systems = sorted(systems)
    pairs = list(itertools.combinations(systems, 2))
    if not pairs:
        return rows.sparkSession.createDataFrame([], "s1 int, s2 int, measure string, f double")
    first, second = (F.element_at(F.array(*(F.lit(p[i]).cast("int") for p in pairs)), F.col("system_id") + 1) for i in (0, 1))
    return report(wide.pair_sums(rows, systems, measures)).select(first.alias("s1"), second.alias("s2"), "measure", "f")


def tiers(rep: DataFrame, measure: str = "link", size: int = 3) -> DataFrame:
    """(system_id, f, rank, tier): neighbours in the ranking, `size` to a tier."""
    ranked = rep.where(F.col("measure") == measure).select("system_id", "f").withColumn("rank", F.row_number().over(Window.orderBy(F.desc("f"), "system_id")))
    return ranked.withColumn("tier", F.floor((F.col("rank") - 1) / size).cast("int") + 1)


def select_systems(resp: DataFrame, ids) -> DataFrame:
    """Only these systems: a filter that reaches the scan."""
    return resp.where(F.col("system_id").isin(*ids))


def f_by_document(scores: DataFrame, by: str = "avg3") -> DataFrame:
    """(doc_id, system_id, f): F of one measure, or the mean of the three."""
    f = f_of_parts(*(F.col(c) for c in ("r_num", "r_den", "p_num", "p_den")))
    rows = scores if by == "avg3" else scores.where(F.col("measure") == by)
    return rows.groupBy("doc_id", "system_id").agg(F.round(F.avg(f), 12).alias("f"))


def best_pick(scores: DataFrame, by: str = "avg3") -> DataFrame:
    """(doc_id, system_id): for each document the component with the best F against the key; the upper bound of a ranker."""
    return f_by_document(scores, by).groupBy("doc_id").agg(F.min(F.struct((-F.col("f")).alias("f"), "system_id")).alias("b")).select("doc_id", F.col("b.system_id").alias("system_id"))


def best_pick_medoid(resp: DataFrame) -> DataFrame:
    """(doc_id, system_id): the component whose link F with the others is largest in all; needs no key."""
    from .measures import link

    pairs = resp.select("doc_id", "system_id").distinct()
    cells, first, second = paired_cells(resp)
    f = link(cells).select("doc_id", first.alias("s1"), second.alias("s2"), f_of_parts(*(F.col(c) for c in ("r_num", "r_den", "p_num", "p_den"))).alias("f"))
    total = f.select("doc_id", F.explode(F.array("s1", "s2")).alias("system_id"), "f").groupBy("doc_id", "system_id").agg(F.round(F.sum("f"), 9).alias("f"))
    total = pairs.join(total, ["doc_id", "system_id"], "left").fillna(0.0, ["f"])
    return total.groupBy("doc_id").agg(F.min(F.struct((-F.col("f")).alias("f"), "system_id")).alias("b")).select("doc_id", F.col("b.system_id").alias("system_id"))


def best_picks(scores: DataFrame, pools: dict[int, Iterable[int]], by: str = "avg3") -> DataFrame:
    """(pool, doc_id, system_id): `best_pick` for several pools of components at once."""
    worse = F.struct((-F.col("f")).alias("f"), "system_id")
    picks = f_by_document(scores, by).groupBy("doc_id").agg(*(F.min(F.when(F.col("system_id").isin(*ss), worse)).alias(str(n)) for n, ss in pools.items()))
    each = F.explode(F.array(*(F.struct(F.lit(n).alias("pool"), F.col(f"`{n}`.system_id").alias("system_id")) for n in pools)))
    return picks.select("doc_id", each.alias("p")).select("p.pool", "doc_id", "p.system_id").where("system_id is not null")


def picked_scores(scores: DataFrame, pick: DataFrame) -> DataFrame:
    """Parts of the picked systems, as one system 0."""
    return scores.join(pick, ["doc_id", "system_id"], "left_semi").withColumn("system_id", F.lit(0))


def win_share(scores: DataFrame, by: str = "avg3") -> DataFrame:
    """(system_id, wins, share): documents in which a component is picked."""
    wins = best_pick(scores, by).groupBy("system_id").agg(F.count("*").alias("wins"))
    return wins.withColumn("share", F.col("wins") / F.sum("wins").over(Window.partitionBy()))


def score_ensembles(key: DataFrame, ensembles: dict[int, DataFrame], measures: tuple[str, ...] = MEASURES) -> DataFrame:
    """SCORES of several partitions at once, each as the system of its number."""
    rows = None
    for number, cons in ensembles.items():
        one = cons.select("doc_id", F.lit(number).cast("int").alias("system_id"), "mention_id", "entity_id")
        rows = one if rows is None else rows.unionByName(one)
    return all_parts(key, rows, measures)


def weights_by_agreement(resp: DataFrame, alike: float = 0.9) -> DataFrame:
    """(system_id, weight): systems that say nearly the same share one vote; all others have one each."""
    near = agreement(resp, ("link",)).where(F.col("f") >= alike)
    twins = near.select(F.col("s1").alias("system_id")).union(near.select("s2")).groupBy("system_id").agg(F.count("*").alias("k"))
    systems = resp.select("system_id").distinct()
    return systems.join(twins, "system_id", "left").select("system_id", (1.0 / (1 + F.coalesce("k", F.lit(0)))).alias("weight"))


def coassociation(resp: DataFrame, share: float = 0.5) -> DataFrame:
    """(doc_id, mention_id, entity_id): mentions joined when at least `share` of the components that know both hold them together."""
    systems = sorted(r["system_id"] for r in resp.select("system_id").distinct().collect())  # as long as the ensemble
    return wide_coassociation(wide.wide(resp, systems), systems, share)


def wide_coassociation(rows: DataFrame, systems: Iterable[int], share: float = 0.5) -> DataFrame:
    """`coassociation` of the systems of wide rows: pairs of mentions are met inside a kernel, a block at a time."""
    names = [wide.column(s) for s in sorted(systems)]

    def kernel(c: wide.Chunk) -> list:
        part = wide.joined(c, names, share)
        use = part >= 0
        null = lambda ids: [None if x == wide.NONE else x for x in ids.tolist()]
        return [null(c.doc[use]), null(c.mention[use]), null(c.mention[part[use]])]

    return wide.by_documents(rows, names, kernel, "doc_id bigint, mention_id bigint, entity_id bigint")


def scorer_runs(log: DataFrame, universe: DataFrame) -> DataFrame:
    """(doc_id, mentions, merges, plain, memo): pair evaluations that growth needs, by formula from its merges.

    Plain: every pair of what is left, in each scan.  Memo: every pair once, then only those of the new entity.
    """
    n = universe.select("doc_id", "mention_id").distinct().groupBy("doc_id").agg(F.count("*").alias("mentions"))
    merges = log.where("c1 is not null").groupBy("doc_id").agg(F.count("*").alias("merges"))
    both = n.join(merges, "doc_id", "left").fillna(0, ["merges"])
    size, m = F.col("mentions"), F.col("merges")
    left = size - m - 1  # scans over size, size - 1, ..., size - m entities
    cubic = lambda k: F.when(k > 0, (k + 1) * k * (k - 1) / 6).otherwise(0)
    plain = (cubic(size) - cubic(left)).cast("long")
    memo = (size * (size - 1) / 2 + m * (size - 1) - m * (m + 1) / 2).cast("long")
    return both.select("doc_id", "mentions", "merges", plain.alias("plain"), memo.alias("memo"))
