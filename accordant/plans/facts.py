"""What a physical plan does: exchanges, joins, Python nodes, pushed filters and columns read."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from accordant.operators.growth import Voting


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def plan_facts(df: DataFrame) -> dict[str, int | list[str]]:
    text = plan_text(df)
    tree = text.split("\n\n")[0]
    count = lambda p: len(re.findall(p, tree))
    return {
        "exchanges": count(r"(?<!Broadcast)(?<!Reused)Exchange \("),
        "broadcasts": count(r"BroadcastExchange"),
        "sort_merge_joins": count("SortMergeJoin"),
        "broadcast_joins": count("BroadcastHashJoin"),
        "python": count("Arrow|Pandas|Python"),
        "cartesian": count("CartesianProduct|BroadcastNestedLoopJoin"),
        "read": re.findall(r"ReadSchema: (.*)", text),
        "pushed": re.findall(r"PushedFilters: (.*)", text),
    }


def explain_choice(voting: Voting, split: bool = False) -> str:
    """Which kernel `consensus` takes for these options, and why."""
    if voting.sparse:
        return "sparse kernel: link votes depend on the two entities alone" + (", parts of documents grow apart" if split else "")
    return f"dense kernel: {voting.measure} with {voting.granularity} votes needs all pairs" + (" that share an entity (approximate)" if voting.approx else "")
