"""Exact length histogram: documents by encoded length; suffix sums answer totals, quantiles and truncated totals.

The histogram has one row per distinct length, whatever the corpus holds.  Its suffix sums are taken in two levels
(blocks of lengths, then lengths inside a block), so no task holds more than a block or the list of blocks.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .byte_tokens import load_tokens
from .common import durable, text_or_empty, tidied

#: Lengths of a block of the suffix sums.
BLOCK = 1024


def token_lengths(docs: DataFrame, tokenizer_file: str) -> DataFrame:
    """doc_id, n_tokens of every whole text of `docs`; null and empty texts have 0."""
    with open(tokenizer_file, "rb") as f:
        data = docs.sparkSession.sparkContext.broadcast(f.read())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens = load_tokens(data.value)
        for batch in batches:
            n = [len(tokens.ids(t.as_py())) // 4 for t in batch.column(1)]
            yield pa.record_batch([batch.column(0), pa.array(n, pa.int64())], ["doc_id", "n_tokens"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", text_or_empty().alias("_text")).mapInArrow(tidied(run), f"doc_id {kind}, n_tokens bigint")


def counted(lengths: DataFrame) -> DataFrame:
    """(n_tokens, docs), kept: what follows reads it more than once, and tokens are found only once."""
    return durable(lengths.groupBy("n_tokens").agg(F.count("*").alias("docs")))


def length_histogram(lengths: DataFrame) -> DataFrame:
    """By length: docs, and how many documents and tokens are at this length or beyond, and in all.

    `truncated` is the corpus's tokens when each document is cut to this length; `quantile` the share of documents at
    most this long.  An empty table gives an empty histogram.
    """
    n = F.col("n_tokens")
    hist = counted(lengths).withColumn("tokens", n * F.col("docs")).withColumn("_block", F.floor(n / BLOCK))
    later = Window.orderBy(F.desc("_block")).rowsBetween(Window.unboundedPreceding, -1)
    blocks = hist.groupBy("_block").agg(F.sum("docs").alias("_d"), F.sum("tokens").alias("_t"))
    blocks = blocks.select("_block", F.coalesce(F.sum("_d").over(later), F.lit(0)).alias("_later_d"), F.coalesce(F.sum("_t").over(later), F.lit(0)).alias("_later_t"))
    inside = Window.partitionBy("_block").orderBy(F.desc("n_tokens"))
    out = hist.join(blocks, "_block").withColumn("docs_from", F.sum("docs").over(inside) + F.col("_later_d")).withColumn("tokens_from", F.sum("tokens").over(inside) + F.col("_later_t"))
    totals = hist.agg(F.sum("docs").alias("docs_all"), F.sum("tokens").alias("tokens_all"))
    below_d, below_t = F.col("docs_all") - F.col("docs_from"), F.col("tokens_all") - F.col("tokens_from")
    out = out.join(F.broadcast(totals))
    return out.select("n_tokens", "docs", "docs_from", "tokens_from", "docs_all", "tokens_all", (below_t + n * F.col("docs_from")).alias("truncated"), ((below_d + F.col("docs")) / F.col("docs_all")).alias("quantile"))


def truncated_total(histogram: DataFrame, limit: int) -> DataFrame:
    """Tokens of the corpus when each document is cut to `limit`, which need not be a length that occurs."""
    whole = F.coalesce(F.sum(F.when(F.col("n_tokens") <= limit, F.col("n_tokens") * F.col("docs"))), F.lit(0))
    cut = F.coalesce(F.sum(F.when(F.col("n_tokens") > limit, F.col("docs"))), F.lit(0)) * limit
    return histogram.agg((whole + cut).cast("long").alias("tokens"))


def length_quantile(histogram: DataFrame, q: float) -> DataFrame:
    """The least length that at least a share `q` of the documents do not pass."""
    return histogram.where(F.col("quantile") >= q).agg(F.min("n_tokens").alias("n_tokens"))
