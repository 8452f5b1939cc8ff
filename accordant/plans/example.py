"""A small document that three systems resolve differently, as mention names, spans and entities."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from accordant.operators import cleanup, growth

#: The mentions, and each system's entities.  Two pairs of mentions nest.
MENTIONS = "pc mc bomb att cole datt n17 them carried attacked you1 you2 we1 we2 ye yes ali sal his inv1 inv2 invy".split()
INSIDE = {"bomb": "cole", "inv2": "invy"}
ENTITIES = {
    1: "pc mc|bomb att|them carried attacked you1 you2|we1 we2|ye yes|ali sal his|inv1 inv2",
    2: "pc mc|att datt|n17 them|carried attacked|we1 we2|ye yes|ali sal his",
    3: "pc mc|cole att datt|n17 them|you1 you2|we1 we2|ye yes|sal his|inv1 invy",
}


def example_response(spark: SparkSession) -> DataFrame:
    number = {name: i for i, name in enumerate(MENTIONS)}
    rows = [(1, s, number[m], e) for s, text in ENTITIES.items() for e, group in enumerate(text.split("|")) for m in group.split()]
    return spark.createDataFrame(rows, "doc_id bigint, system_id int, mention_id bigint, entity_id bigint")


def example_spans(spark: SparkSession) -> DataFrame:
    at = {name: (10 * i, 10 * i + 4) for i, name in enumerate(MENTIONS)}
    for inner, outer in INSIDE.items():
        at[outer] = (at[inner][0], at[inner][1] + 5)
    return spark.createDataFrame([(1, i, *at[name]) for i, name in enumerate(MENTIONS)], "doc_id bigint, mention_id bigint, start int, end int")


def grown_example(spark: SparkSession, cleaned: bool = True, **options) -> DataFrame:
    """The example's ensemble in the published setting, which stores votes.  Without stored votes link and b3 give the same,
    but the mean of three merges two more entities (mentions 6 and 7 with 19 to 21)."""
    return grown_and_cleaned(example_response(spark), example_spans(spark) if cleaned else None, **options)


def grown_and_cleaned(resp: DataFrame, spans: DataFrame | None, **options) -> DataFrame:
    """An ensemble in the published setting, and its clean-up if there are spans."""
    cons = growth.consensus(resp, **({"memo": True} | options))
    return cons if spans is None else cleanup.clean(cons, resp, spans)
