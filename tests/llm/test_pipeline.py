"""The stages in order, each on its own input, and the queries' contracts on the smallest table."""

import os
import subprocess
import sys

import oracle
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from accordant.llm import queries

DIR = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = spark.read.parquet(f"{DIR}/documents.parquet")
    columns, n = docs.columns, docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = corpus_pipeline.stored(stage(spark, docs, DIR))
        assert out.columns == columns and 0 < out.count() <= n
        if name == "personal data":
            assert out.where(F.col("text").rlike(r"@mail\d")).count() == 0
        else:
            assert out.join(docs, ["doc_id", "text"], "left_anti").count() == 0
        docs, n = out, out.count()
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, DIR)
    assert packed.select("doc_id").distinct().count() == n


@pytest.mark.parametrize("name", sorted(queries.SQL))
def test_query_is_its_sql(spark, name):
    assert oracle.compare(spark, oracle.connect(DIR), queries.QUERIES[name], queries.SQL[name], DIR) is None


@pytest.mark.parametrize("name", sorted(queries.QUERIES))
def test_query_gives_whole_results(spark, name):
    n = spark.read.parquet(f"{DIR}/documents.parquet").count()
    rows = queries.QUERIES[name](spark, DIR).count()
    assert rows >= n if name.startswith("op8_") else rows > 0 if name.startswith("op3_") else rows == n


def hard_rows(spark):
    """Null and repeated ids, rows that repeat whole, a clashing column, empty, blank and very long texts."""
    long = " ".join(f"w{i % 5000}" for i in range(200_000))
    rows = [(5, "A text of some words, first of all."), (9, "a text OF some words, first of all."), (5, "Another text that no other one equals."), (7, "whole repeat of a row, here."), (7, "whole repeat of a row, here."), (None, "no id but a text of its own."), (None, "no id but a text of its own."), (None, "no id and another text."), (11, None), (12, ""), (13, " " * 1_000_000), (14, "\n" * 1_000_000), (15, long), (16, long + " and more"), (17, "x" * 1_000_000)]
    return spark.createDataFrame([(i, t, "en", "s", 1, float(k), 7, "own") for k, (i, t) in enumerate(rows)], "doc_id bigint, text string, lang string, source string, n_chars bigint, score double, predicted int, _text string").drop("score").selectExpr("*", "7.0D as score"), rows


def test_hard_rows_pass_all_stages(spark, tmp_path):
    docs, rows = hard_rows(spark)
    stages = dict(corpus_pipeline.STAGES)
    kept = stages["quality"](spark, docs, DIR)
    assert kept.columns == docs.columns and {r["score"] for r in kept.collect()} <= {7.0} and {r["predicted"] for r in kept.collect()} <= {7}

    exact = stages["exact dedup"](spark, docs, DIR).collect()
    texts = [t or "" for _, t in rows]
    assert sorted(r["text"] or "" for r in exact if r["text"]) == sorted({t.lower(): t for t in sorted(texts)}[k] if k != "a text of some words, first of all." else "a text OF some words, first of all." for k in {t.lower() for t in texts if t})
    assert {r["doc_id"] for r in exact if (r["text"] or "") == ""} == {12}
    assert sorted((r["doc_id"] or 0) for r in exact if r["text"] and len(r["text"]) < 100) == [0, 0, 5, 7, 9]

    near = stages["near dedup"](spark, docs, DIR).collect()
    assert sorted((r["doc_id"] or 0) for r in near) == [0, 0, 5, 5, 7, 11, 15, 17]

    clean = stages["personal data"](spark, docs, DIR)
    assert clean.columns == docs.columns and clean.count() == len(rows)
    packed = stages["packing"](spark, docs, DIR).collect()
    assert len({r["doc_id"] for r in packed}) == len({i for i, _ in rows})
    whole = {}
    for r in packed:
        whole[r["doc_id"], r["doc_tokens"]] = whole.get((r["doc_id"], r["doc_tokens"]), 0) + r["length"]
    assert all(n % tokens == 0 for (_, tokens), n in whole.items())


@pytest.mark.parametrize("name", [name for name, _ in corpus_pipeline.STAGES])
def test_stages_of_an_empty_table(spark, name):
    docs = spark.read.parquet(f"{DIR}/documents.parquet").limit(0)
    assert dict(corpus_pipeline.STAGES)[name](spark, docs, DIR).count() == 0


ELSEWHERE = """
import os, sys
sys.path.insert(0, {repo!r})
from pyspark.sql import SparkSession
spark = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").getOrCreate()
spark.sparkContext.setLogLevel("ERROR")
spark.sparkContext.setCheckpointDir({tmp!r})
from accordant.llm import queries
from accordant.plans import catalog
from accordant.sources import bracket
for name, q in queries.QUERIES.items():
    assert q(spark, {data!r}).count() > 0, name
assert catalog.consensus_b3(spark, {data!r}).count() > 0
with open({tmp!r} + "/one.txt", "w") as f:
    f.write("#begin document (d);\\nd 0 a (1)\\n#end document\\n")
assert bracket.read_bracketed(spark, {tmp!r} + "/one.txt").count() == 1
print("all ran")
"""


def test_executors_need_no_copy_of_the_repository(tmp_path):
    """From another folder, with the repository on the driver's path alone."""
    repo = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    env = {k: v for k, v in os.environ.items() if k not in ("PYTHONPATH", "SPARK_CONF_DIR")}
    code = ELSEWHERE.format(repo=repo, tmp=str(tmp_path), data=DIR)
    done = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=900)
    assert "all ran" in done.stdout, done.stderr[-3000:]
