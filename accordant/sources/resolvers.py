"""Rule-based components over text, turns, pages and vectors: real black boxes, loosely coupled, without a gold partition.

Each rule maps a mention to a string; mentions of a document with the same string are one entity, named by the least of
them.  Strings meet by their SHA-256, so that whole texts need not travel.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .workloads import table

SPAN_WIDTH = 1 << 31


def by_rules(mentions: DataFrame, rules: list[Column]) -> DataFrame:
    """RESPONSE of one system for each rule over (doc_id, mention_id, ...); a rule that gives null skips the mention."""
    said = F.array(*(F.struct(F.lit(i + 1).cast("int").alias("system_id"), r.cast("string").alias("rule")) for i, r in enumerate(rules)))
    said = F.transform(said, lambda s: F.struct(s["system_id"].alias("system_id"), F.unhex(F.sha2(s["rule"], 256)).alias("rule")))
    rows = mentions.select("doc_id", "mention_id", F.explode(said).alias("s")).select("doc_id", "mention_id", "s.*").where("rule is not null")
    entity = F.min("mention_id").over(Window.partitionBy("doc_id", "system_id", "rule"))
    return rows.select("doc_id", "system_id", "mention_id", entity.alias("entity_id"))


def text_mentions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents of a language and source are the mentions of a block."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "text")
    block = F.dense_rank().over(Window.orderBy("lang", "source"))
    blocks = docs.select("lang", "source").distinct().withColumn("block", block.cast("long"))
    return docs.join(blocks, ["lang", "source"]).select(F.col("block").alias("doc_id"), F.col("doc_id").alias("mention_id"), "text")


def text_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact text; its letters in lower case; its first and its last 60 characters."""
    t = F.col("text")
    return by_rules(text_mentions(spark, sf_dir), [t, F.regexp_replace(F.lower(t), "[^a-z]", ""), F.substring(t, 1, 60), F.expr("right(text, 60)")])


def turn_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turns of a conversation: same role; same parity; same length band; same first character."""
    turns = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long").alias("doc_id"), F.col("turn").cast("long").alias("mention_id"), "role", "text")
    return by_rules(turns, [F.col("role"), F.col("mention_id") % 2, F.floor(F.char_length("text") / 100), F.lower(F.substring("text", 1, 1))])


def page_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages of a host: same first part of the path; same first two parts; same length band of the source."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html").withColumn("host", F.split_part("url", F.lit("/"), F.lit(3)))
    hosts = pages.select("host").distinct().withColumn("doc_id", F.row_number().over(Window.orderBy("host")).cast("long"))
    rows = pages.join(hosts, "host").withColumn("mention_id", F.col("page_id").cast("long"))
    part = lambda i: F.split_part("url", F.lit("/"), F.lit(i))
    return by_rules(rows, [part(4), F.concat_ws("/", part(4), part(5)), F.floor(F.char_length("html") / 1000)])


def vector_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vectors: signs of the first three and of the next three components; a weak tier on purpose."""
    rows = table(spark, sf_dir, "embeddings").select((F.col("vec_id") % 20).cast("long").alias("doc_id"), F.col("vec_id").cast("long").alias("mention_id"), "embedding")
    sign = lambda i: F.when(F.col("embedding")[i] >= 0, "+").otherwise("-")
    return by_rules(rows, [F.concat(*(sign(i) for i in range(3))), F.concat(*(sign(i) for i in range(3, 6)))])


def span_mentions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, system_id, mention_id, start, end, surface): capitalised runs in benchmark items.

    Three finders with different bounds: whole runs, first words of runs, and runs with the next word; spans nest.
    """
    items = table(spark, sf_dir, "benchmark").select(F.col("item_id").cast("long").alias("doc_id"), F.regexp_replace("text", r"\s+", " ").alias("text"))
    words = F.split("text", " ")
    ends = F.expr("aggregate(transform(words, w -> char_length(w)), array(0), (a, n) -> array_append(a, element_at(a, -1) + n + 1))")
    rows = items.withColumn("words", words).withColumn("at", ends)
    cap = rows.select("doc_id", "words", "at", F.posexplode(F.transform("words", lambda w: w.rlike("^[A-Z]"))).alias("i", "cap"))
    order = Window.partitionBy("doc_id").orderBy("i")
    runs = cap.withColumn("_new", F.col("cap") & ~F.coalesce(F.lag("cap").over(order), F.lit(False))).withColumn("run", F.sum(F.col("_new").cast("int")).over(order)).where("cap")
    runs = runs.groupBy("doc_id", "run").agg(F.min("i").alias("a"), F.max("i").alias("b"), F.first("words").alias("words"), F.first("at").alias("at"))
    last = F.least(F.col("b") + 1, F.size("words") - 1)
    bounds = F.array(*(F.struct(F.lit(s).alias("system_id"), F.col("a").alias("a"), e.alias("b")) for s, e in ((1, F.col("b")), (2, F.col("a")), (3, last))))
    one = runs.select("doc_id", "words", "at", F.explode(bounds).alias("x")).select("doc_id", "words", "at", "x.*")
    start, end = F.col("at")[F.col("a")], F.col("at")[F.col("b")] + F.char_length(F.col("words")[F.col("b")])
    surface = F.array_join(F.slice("words", F.col("a") + 1, F.col("b") - F.col("a") + 1), " ")
    return one.select("doc_id", F.col("system_id").cast("int").alias("system_id"), (start.cast("long") * SPAN_WIDTH + end).alias("mention_id"), start.cast("int").alias("start"), end.cast("int").alias("end"), surface.alias("surface"))


def span_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """RESPONSE with spans: the first system knows whole runs and first words, and joins spans with the same first word;
    the second first words and longer runs, with the same last word; the third longer and whole runs, with one surface."""
    found, s = span_mentions(spark, sf_dir), F.lower("surface")
    rules = (F.split_part(s, F.lit(" "), F.lit(1)), F.split_part(s, F.lit(" "), F.lit(-1)), s)
    said = F.array(*(F.struct(F.lit(i).alias("system_id"), r.alias("rule")) for i, r in enumerate(rules, 1)))
    knows = (F.col("x.system_id") == F.col("finder")) | (F.col("x.system_id") % 3 + 1 == F.col("finder"))
    rows = found.withColumnRenamed("system_id", "finder").withColumn("x", F.explode(said)).where(knows)
    rows = rows.select("doc_id", "x.system_id", "mention_id", "x.rule", "start", "end").dropDuplicates(["doc_id", "system_id", "mention_id"])
    entity = F.min("mention_id").over(Window.partitionBy("doc_id", "system_id", "rule"))
    return rows.select("doc_id", F.col("system_id").cast("int").alias("system_id"), "mention_id", entity.alias("entity_id"), "start", "end")
