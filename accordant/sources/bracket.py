"""The bracketed column format: a token a line, and in the last column the entities that open, close or are the token.

Parsing is split by document first, so a document is the unit of work, and a line is read once.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BEGIN = re.compile(r"#begin document \(?(.*?)\)?;?(?: part (\d+))?\s*$")
MARK = re.compile(r"(\(?)(\d+)(\)?)")
SCHEMA = "doc string, mention_id bigint, entity_id bigint, start int, end int"

#: A mention is named start * WIDTH + end, so that no two spans of a document share a name.
WIDTH = 1 << 31


def parse_document(text: str) -> Iterator[tuple[str, int, int, int, int]]:
    """(doc, mention_id, entity_id, start, end) of one document; ends are exclusive."""
    doc, at, open_at = "", 0, {}
    for line in text.splitlines():
        if m := BEGIN.match(line):
            doc, at, open_at = m[1] + (f"/{int(m[2])}" if m[2] else ""), 0, {}
        elif line.startswith("#") or not line.strip():
            continue
        else:
            for opens, entity, closes in MARK.findall(line.split()[-1]):
                if opens:
                    open_at.setdefault(int(entity), []).append(at)
                if closes and open_at.get(int(entity)):
                    start = open_at[int(entity)].pop()
                    yield doc, start * WIDTH + at + 1, int(entity), start, at + 1
            at += 1


def read_bracketed(spark: SparkSession, path: str) -> DataFrame:
    """Rows of SCHEMA from files of the format; documents end at a line `#end document`."""
    docs = spark.read.option("lineSep", "#end document").text(path).where(F.col("value").contains("#begin document"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [r for t in batch.column(0) for r in parse_document(t.as_py())]
            if rows:
                yield pa.record_batch([pa.array(c, k) for c, k in zip(zip(*rows), (pa.string(), pa.int64(), pa.int64(), pa.int32(), pa.int32()))], SCHEMA_NAMES)

    return docs.mapInArrow(run, SCHEMA)


SCHEMA_NAMES = [x.split()[0] for x in SCHEMA.split(", ")]


def bracketed(cons: DataFrame, words: DataFrame) -> DataFrame:
    """(doc, text): documents in the format, from (doc, mention_id, entity_id, start, end) and (doc, i, word)."""
    marks = cons.select("doc", "entity_id", "start", "end")
    one = marks.where("end - start = 1").select("doc", F.col("start").alias("i"), F.lit(1).alias("o"), F.concat(F.lit("("), "entity_id", F.lit(")")).alias("m"))
    opens = marks.where("end - start > 1").select("doc", F.col("start").alias("i"), F.lit(0).alias("o"), F.concat(F.lit("("), "entity_id").alias("m"))
    closes = marks.where("end - start > 1").select("doc", (F.col("end") - 1).alias("i"), F.lit(2).alias("o"), F.concat("entity_id", F.lit(")")).alias("m"))
    at = one.union(opens).union(closes).groupBy("doc", "i").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("o", "m"))), lambda x: x["m"]), "|").alias("m"))
    lines = words.join(at, ["doc", "i"], "left").select("doc", "i", F.concat_ws("\t", "doc", "i", "word", F.coalesce("m", F.lit("-"))).alias("line"))
    body = lines.groupBy("doc").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("i", "line"))), lambda x: x["line"]), "\n").alias("body"))
    return body.select("doc", F.concat(F.lit("#begin document ("), "doc", F.lit(");\n"), "body", F.lit("\n#end document\n")).alias("text"))


def write_partition(cons: DataFrame, path: str) -> None:
    """Idempotent Parquet of a partition, by system where it has one, clustered by document."""
    keys = ["system_id"] if "system_id" in cons.columns else []
    cons.repartition("doc_id").sortWithinPartitions(*keys, "doc_id", "entity_id").write.mode("overwrite").partitionBy(*keys).parquet(path)
