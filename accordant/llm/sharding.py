"""Uniform shuffle into shards of exact sizes, by a hypergeometric communication matrix.

Rows lie in logical source parts (a hash of the row, so the same on every retry).  How many rows of each part go to each
shard is drawn exactly: the matrix of counts is split top-down over a binary tree of parts, and at each node the counts
of the left half are multivariate hypergeometric.  Each part permutes its rows and deals them out by its row of the
matrix, and each shard permutes again what it gets.  Everything is a DataFrame expression; only ids and counts move.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import durable

#: Rows that a logical part has on average, and limits of the number of parts (a power of two).
PART_ROWS, MIN_PARTS, MAX_PARTS = 20_000, 64, 65_536

#: Depth of the tree from which its nodes are drawn by many tasks.
SPREAD_LEVEL = 8


def _uniform(*cols: Column) -> Column:
    """In (0, 1), from a hash."""
    return (F.shiftrightunsigned(F.xxhash64(*cols), 11).cast("double") + 0.5) / F.lit(float(1 << 53))


def _let(value: Column, body) -> Column:
    """`body` of a value that is computed once."""
    return F.transform(F.array(value), body)[0]


def _walk(at: Column, up: bool, rest: Column, part: str) -> Column:
    """From the mode, weight by weight: `rest` less all weights, or the first value at which none is left."""
    n, k, d = at["n"], at["k"], at["d"]
    steps = at["last"] - at["mode"] if up else at["mode"] - at["first"]
    seed = F.struct(F.lit(1.0).alias("w"), at["mode"].alias("x"), rest.alias("rest"), F.lit(None).cast("double").alias("hit"))

    def step(acc: Column, _: Column) -> Column:
        x = acc["x"]
        ratio = (k - x) * (d - x) / ((x + 1) * (n - k - d + x + 1)) if up else x * (n - k - d + x) / ((k - x + 1) * (d - x + 1))
        w, to = acc["w"] * ratio, x + (1 if up else -1)
        return F.struct(w.alias("w"), to.alias("x"), (acc["rest"] - w).alias("rest"), F.coalesce(acc["hit"], F.when(acc["rest"] <= w, to)).alias("hit"))

    none = rest if part == "rest" else F.lit(None).cast("double")
    return F.when(steps < 1, none).otherwise(F.aggregate(F.sequence(F.lit(1), F.greatest(F.lit(1), steps.cast("int"))), seed, step, lambda acc: acc[part]))


def hypergeometric(total: Column, good: Column, drawn: Column, u: Column) -> Column:
    """Good ones among `drawn` of `total` that hold `good`, by inversion of `u`.

    Weights are relative to the mode and run outwards by the ratio of neighbouring terms, 12 standard deviations to each
    side; what lies beyond is under the precision of a double.  Values are taken in the order mode, above, below.
    """
    given = F.struct(total.cast("double").alias("n"), good.cast("double").alias("k"), drawn.cast("double").alias("d"), u.alias("u"))

    def bounds(g: Column) -> Column:
        n, k, d = g["n"], g["k"], g["d"]
        lo, hi = F.greatest(F.lit(0.0), d + k - n), F.least(k, d)
        mode = F.greatest(lo, F.least(hi, F.floor((d + 1) * (k + 1) / (n + 2)).cast("double")))
        spread = F.sqrt(F.greatest(F.lit(0.0), d * k * (n - k) * (n - d) / F.greatest(F.lit(1.0), n * n * F.greatest(F.lit(1.0), n - 1))))
        return F.struct(n.alias("n"), k.alias("k"), d.alias("d"), g["u"].alias("u"), lo.alias("lo"), hi.alias("hi"), mode.alias("mode"), F.ceil(spread * 12 + 12).cast("double").alias("reach"))

    def reached(g: Column) -> Column:
        return F.struct(*(g[x].alias(x) for x in "nkdu"), g["mode"].alias("mode"), F.greatest(g["lo"], g["mode"] - g["reach"]).alias("first"), F.least(g["hi"], g["mode"] + g["reach"]).alias("last"))

    def drawn_from(at: Column) -> Column:
        sums = F.struct(*((-_walk(at, up, F.lit(0.0), "rest")).alias(x) for x, up in (("above", True), ("below", False))))

        def at_rest(s: Column) -> Column:
            rest = at["u"] * (1.0 + s["above"] + s["below"]) - 1.0
            return F.when(rest <= 0, at["mode"]).otherwise(F.coalesce(_walk(at, True, rest, "hit"), _walk(at, False, rest - s["above"], "hit"), at["mode"]))

        return _let(sums, at_rest)

    return _let(given, lambda g: _let(bounds(g), lambda b: _let(reached(b), drawn_from))).cast("long")


def _halve(nodes: DataFrame, total, shards: int, seed: int) -> DataFrame:
    """One level of the tree: a node of several parts becomes two; one of a single part stays."""
    half = (F.size("span") / 2).cast("int")
    cut = nodes.withColumn("_left", F.when(F.size("span") > 1, F.slice("span", F.lit(1), half))).withColumn("_right", F.when(F.size("span") > 1, F.expr("slice(span, cast(size(span) / 2 as int) + 1, size(span))")))

    def deal(acc: Column, k: Column) -> Column:
        have = F.element_at(F.col("goes"), k + 1)
        x = F.when(k == shards - 1, acc["draws"]).otherwise(hypergeometric(acc["rest"], have, acc["draws"], _uniform(F.lit(seed), F.col("node"), k)))
        return F.struct((acc["rest"] - have).alias("rest"), (acc["draws"] - x).alias("draws"), F.array_append(acc["got"], x).alias("got"))

    start = F.struct(total(F.col("span")).alias("rest"), total(F.col("_left")).alias("draws"), F.array().cast("array<bigint>").alias("got"))
    got = F.when(F.size("span") > 1, F.aggregate(F.sequence(F.lit(0), F.lit(shards - 1)), start, deal, lambda acc: acc["got"]))

    def kids(got: Column) -> Column:
        left = F.struct(F.col("_left").alias("span"), got.alias("goes"), (F.col("node") * 2).alias("node"))
        right = F.struct(F.col("_right").alias("span"), F.zip_with("goes", got, lambda a, b: a - b).alias("goes"), (F.col("node") * 2 + 1).alias("node"))
        return F.when(got.isNull(), F.array(F.struct("span", "goes", (F.col("node") * 2).alias("node")))).otherwise(F.array(left, right))

    return cut.select(F.explode(_let(got, kids)).alias("kid")).select("kid.*")


def communication_matrix(counts: DataFrame, shards: int, seed: int, parts: int) -> DataFrame:
    """(part, goes: counts by shard) from (part, rows): exact margins, shards within one row of each other."""
    root = counts.agg(F.array_sort(F.collect_list(F.struct("part", "rows"))).alias("span"))
    total = lambda span: F.aggregate(span, F.lit(0).cast("long"), lambda a, p: a + p["rows"])
    whole = total(F.col("span"))
    even = F.transform(F.sequence(F.lit(0), F.lit(shards - 1)), lambda k: F.floor(whole / shards).cast("long") + F.when(k < whole % shards, 1).otherwise(0).cast("long"))
    nodes = root.where(F.size("span") > 0).select("span", even.alias("goes"), F.lit(1).cast("long").alias("node"))
    for level in range((parts - 1).bit_length()):
        nodes = _halve(nodes.repartition("node") if level == SPREAD_LEVEL else nodes, total, shards, seed)
    return nodes.select(F.col("span")[0]["part"].alias("part"), "goes")


def part_count(rows: int, part_rows: int = PART_ROWS) -> int:
    return min(MAX_PARTS, max(MIN_PARTS, 1 << max(0, (rows // part_rows)).bit_length()))


def uniform_shards(docs: DataFrame, shards: int = 8, seed: int = 1, parts: int | None = None) -> DataFrame:
    """doc_id, size, text_crc32, shard, slot: a uniform shuffle of `docs` (doc_id, text) into shards of even row counts.

    Sizes of shards differ by one row at most; slots are gapless from 0 in each shard.  Size is the text's UTF-8 bytes
    plus 1; a null text has none, and the check sum of an empty one.  Nulls, repeated ids and equal texts are rows like
    others; rows equal in id and text are interchangeable.  An empty table gives an empty result.
    """
    text = F.col("text").cast("string")
    rows = docs.select("doc_id", (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long").alias("size"), F.crc32(F.coalesce(text, F.lit("")).cast("binary")).cast("long").alias("text_crc32"))
    rows = durable(rows)
    parts = parts or part_count(rows.count())
    draw = lambda what: F.xxhash64(F.lit(f"{what} {seed}"), "doc_id", "text_crc32", "size")
    rows = rows.withColumn("part", F.pmod(draw("part"), F.lit(parts)).cast("int"))
    counts = durable(rows.groupBy("part").agg(F.count("*").alias("rows")).repartition(1))
    matrix = communication_matrix(counts, shards, seed, parts)

    ends = F.transform(F.sequence(F.lit(1), F.lit(shards)), lambda k: F.aggregate(F.slice("goes", F.lit(1), k), F.lit(0).cast("long"), lambda a, x: a + x))
    matrix = durable(matrix.select("part", ends.alias("ends")))
    local = rows.withColumn("_at", F.row_number().over(Window.partitionBy("part").orderBy(draw("deal"), "doc_id", "text_crc32", "size")))
    dealt = local.join(F.broadcast(matrix), "part").withColumn("shard", F.size(F.filter("ends", lambda e: e < F.col("_at"))))

    # the second permutation: a shard's rows fall into blocks by a hash, which come one after the other
    dealt = durable(dealt.select("doc_id", "size", "text_crc32", "shard", F.pmod(draw("block"), F.lit(max(8, parts // shards))).cast("int").alias("block")))
    blocks = dealt.groupBy("shard", "block").agg(F.count("*").alias("_n"))
    blocks = blocks.select("shard", "block", (F.sum("_n").over(Window.partitionBy("shard").orderBy("block")) - F.col("_n")).alias("_before"))
    order = Window.partitionBy("shard", "block").orderBy(draw("slot"), "doc_id", "text_crc32", "size")
    return dealt.withColumn("_in", F.row_number().over(order)).join(F.broadcast(blocks), ["shard", "block"]).select("doc_id", "size", "text_crc32", F.col("shard").cast("int").alias("shard"), (F.col("_before") + F.col("_in") - 1).cast("long").alias("slot"))
