"""Streams, the text format, SQL functions and physical plans."""

from pyspark.sql import functions as F

from accordant.functions.sql import register
from accordant.operators import growth
from accordant.plans import catalog, facts
from accordant.sources import bracket
from accordant.streaming.documents import batch_consensus, stream_consensus

DIR = "/root/testdata/sf0.001"


def test_stream_is_the_batch(spark, tmp_path):
    resp = catalog.resp_of(spark, DIR, catalog.T1, catalog.WEEKS)
    at = spark.read.parquet(f"{DIR}/events.parquet").select(F.col("event_id").alias("mention_id"), F.col("ts").cast("timestamp").alias("ts"))
    rows = resp.join(at, "mention_id").select(F.floor(F.col("doc_id") / 100).cast("long").alias("doc_id"), "system_id", "mention_id", "entity_id", "ts")
    rows.repartition(1).sortWithinPartitions("ts").write.parquet(str(tmp_path / "in"))
    end = rows.agg(F.max("ts")).first()[0]
    # a last row, far on, moves the watermark past all documents
    last = spark.createDataFrame([(-1, 1, -1, 0)], "doc_id bigint, system_id int, mention_id bigint, entity_id bigint").withColumn("ts", F.lit(end) + F.expr("interval 60 days"))
    last.write.mode("append").parquet(str(tmp_path / "in"))
    source = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = stream_consensus(source).writeStream.format("memory").queryName("grown").outputMode("append").option("checkpointLocation", str(tmp_path / "ck")).start()
    q.processAllAvailable()
    q.stop()
    got = sorted(map(tuple, spark.table("grown").where("doc_id >= 0").collect()))
    want = sorted(map(tuple, batch_consensus(rows).collect()))
    assert got == want


def test_bracket_format_round_trip(spark, tmp_path):
    words = spark.createDataFrame([("a", i, w) for i, w in enumerate("The old man saw him".split())], "doc string, i int, word string")
    cons = spark.createDataFrame([("a", 3, 1, 0, 3), ("a", 500005, 1, 4, 5), ("a", 200003, 2, 2, 3)], "doc string, mention_id bigint, entity_id bigint, start int, end int")
    bracket.bracketed(cons, words).select("text").write.text(str(tmp_path / "t"))
    back = bracket.read_bracketed(spark, str(tmp_path / "t"))
    key = lambda df: sorted((r["entity_id"], r["start"], r["end"]) for r in df.collect())
    assert key(back) == key(cons)


def test_sql_functions(spark):
    register(spark)
    assert spark.sql("SELECT f_measure(0.5D, 1.0D) AS f, f_measure(0D, 0D) AS z").first() == (2 / 3, 0.0)
    assert sorted(map(tuple, spark.sql("SELECT * FROM pairs_of(array(3, 1, 2))").collect())) == [(1, 2), (1, 3), (2, 3)]


def test_growth_is_one_exchange_and_reads_what_it_needs(spark):
    plan = facts.plan_facts(growth.consensus(catalog.resp_of(spark, DIR, catalog.T1)))
    assert plan["exchanges"] == 1 and plan["cartesian"] == 0
    assert all("o_comment" not in r and "o_totalprice" not in r for r in plan["read"])


def test_choice_is_explained():
    assert facts.explain_choice(growth.Voting()).startswith("sparse")
    assert facts.explain_choice(growth.Voting(measure="ceafe")).startswith("dense")


def test_partition_is_written_and_read_back(spark, tmp_path):
    resp = catalog.resp_of(spark, DIR, catalog.T1)
    for _ in range(2):
        bracket.write_partition(resp, str(tmp_path / "p"))
    assert spark.read.parquet(str(tmp_path / "p")).count() == resp.count()
