"""Similarity of two partitions: cells, and the parts of the link, B-cubed and entity-alignment measures.

Parts are numerators and denominators by document and system, so that documents can be summed before the ratio is taken.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .assign import best_alignment
from .grouped import by_group

PARTS = ["doc_id", "system_id", "measure", "r_num", "r_den", "p_num", "p_den"]


def contingency(key: DataFrame, resp: DataFrame) -> DataFrame:
    """(doc_id, system_id, k, r, n): mentions by entity of the key and of the response; null where one side lacks them.

    Each system meets the whole key, also in documents where it has no mention.  What the key and all systems say of a
    mention is gathered in one row, by one exchange of both tables as they are; systems that lack it are added inside the
    row, from the list of systems, which is as long as the ensemble.
    """
    systems = resp.agg(F.sort_array(F.collect_set("system_id"))).scalar()
    said = F.struct("system_id", F.col("entity_id").alias("r"))
    rows = key.select("doc_id", "mention_id", F.col("entity_id").alias("k"), F.lit(None).cast(resp.select(said.alias("s")).schema["s"].dataType).alias("s"))
    rows = rows.unionByName(resp.select("doc_id", "mention_id", F.lit(None).cast("long").alias("k"), said.alias("s")))
    met = rows.groupBy("doc_id", "mention_id").agg(F.max("k").alias("k"), F.collect_list("s").alias("said"), F.first(systems).alias("systems"))
    lacking = F.when(F.col("k").isNotNull(), F.transform(F.array_except("systems", F.col("said.system_id")), lambda x: F.struct(x.alias("system_id"), F.lit(None).cast("long").alias("r"))))
    none = F.slice("said", 1, 0)
    each = met.select("doc_id", "k", F.explode(F.concat("said", F.coalesce(lacking, none))).alias("s"))
    return each.groupBy("doc_id", F.col("s.system_id").alias("system_id"), "k", F.col("s.r").alias("r")).agg(F.count("*").alias("n"))


def _sizes(cells: DataFrame, side: str) -> DataFrame:
    return cells.where(f"{side} is not null").groupBy("doc_id", "system_id", side).agg(F.sum("n").alias("size"))


def _parts(measure: str, **parts: Column) -> list[Column]:
    return [F.lit(measure).alias("measure"), *(F.coalesce(c.cast("double"), F.lit(0.0)).alias(n) for n, c in parts.items())]


def link(cells: DataFrame) -> DataFrame:
    """Kept links over all links: a cell of n mentions keeps n - 1; a mention that the other side lacks keeps none."""
    kept = F.when(F.col("k").isNotNull() & F.col("r").isNotNull(), F.col("n") - 1)
    by = ["doc_id", "system_id"]
    met = cells.groupBy(*by).agg(F.sum(kept).alias("kept"), *(F.sum(F.when(F.col(s).isNotNull(), F.col("n"))).alias(f"n_{s}") for s in "kr"), *(F.count_distinct(s).alias(f"d_{s}") for s in "kr"))
    return met.select(*by, *_parts("link", r_num=F.col("kept"), r_den=F.col("n_k") - F.col("d_k"), p_num=F.col("kept"), p_den=F.col("n_r") - F.col("d_r")))


#: Parts of one that shares are counted in, as whole numbers: so their sums do not depend on the order of rows.
SHARE = 1_000_000_000


def b3(cells: DataFrame) -> DataFrame:
    """For each mention the share of its entity that the other side holds together with it."""
    by = ["doc_id", "system_id"]
    sized = cells
    for s in "kr":
        sized = sized.join(_sizes(cells, s).withColumnRenamed("size", f"size_{s}"), [*by, s], "left")
    shared = F.col("k").isNotNull() & F.col("r").isNotNull()

    def share(s: str) -> Column:
        whole, rest = F.expr(f"n * n div size_{s}"), F.expr(f"n * n % size_{s} * {SHARE} div size_{s}")
        return F.sum(F.when(shared, whole)) + F.sum(F.when(shared, rest)) / F.lit(float(SHARE))

    met = sized.groupBy(*by).agg(*(share(s).alias(f"num_{s}") for s in "kr"), *(F.sum(F.when(F.col(s).isNotNull(), F.col("n"))).alias(f"n_{s}") for s in "kr"))
    return met.select(*by, *_parts("b3", r_num=F.col("num_k"), r_den=F.col("n_k"), p_num=F.col("num_r"), p_den=F.col("n_r")))


def ceafe(cells: DataFrame) -> DataFrame:
    """Best one-to-one alignment of entities with overlap 2 n / (|k| + |r|), over the number of entities of each side."""

    def solve(doc: tuple, columns: dict[str, list]) -> Iterator[tuple]:
        cells, ks, rs = {}, {}, {}
        for k, r, n in zip(columns["k"], columns["r"], columns["n"]):
            if k is not None:
                ks[k] = ks.get(k, 0) + n
            if r is not None:
                rs[r] = rs.get(r, 0) + n
            if k is not None and r is not None:
                cells[k, r] = n
        phi = best_alignment({(k, r): 2 * n / (ks[k] + rs[r]) for (k, r), n in cells.items()})
        yield (*doc, "ceafe", phi, float(len(ks)), phi, float(len(rs)))

    return by_group(cells, ["doc_id", "system_id"], solve, "doc_id bigint, system_id int, measure string, r_num double, r_den double, p_num double, p_den double")


def all_parts(key: DataFrame, resp: DataFrame, measures: tuple[str, ...] = ("link", "b3", "ceafe")) -> DataFrame:
    """SCORES of every system of `resp` against `key`."""
    cells = contingency(key, resp)
    out = None
    for m in measures:
        part = {"link": link, "b3": b3, "ceafe": ceafe}[m](cells).select(*PARTS)
        out = part if out is None else out.unionByName(part)
    return out


def ratio(num: Column, den: Column) -> Column:
    return F.when(den > 0, num / den).otherwise(0.0)


def f_measure(p: Column, r: Column) -> Column:
    return F.when(p + r > 0, 2 * p * r / (p + r)).otherwise(0.0)


def f_of_parts(r_num: Column, r_den: Column, p_num: Column, p_den: Column) -> Column:
    return f_measure(ratio(p_num, p_den), ratio(r_num, r_den))
