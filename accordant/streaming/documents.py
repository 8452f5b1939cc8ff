"""Mentions arrive as events; a document is a key in a window of event time, and grows once the watermark has passed it."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from accordant.operators.growth import Voting, grow_document

OUT = "doc_id bigint, window_start timestamp, mention_id bigint, entity_id bigint, support int"
STATE = "rows array<struct<system_id:int,mention_id:bigint,entity_id:bigint>>"


def stream_consensus(mentions: DataFrame, window: str = "1 week", late: str = "1 day", voting: Voting | None = None) -> DataFrame:
    """Append-mode stream of consensus rows from (doc_id, system_id, mention_id, entity_id, ts).

    State holds the rows of open documents only.  A row that comes after its document has closed is dropped by the
    watermark; route it aside with `late_rows` and run the document again in a batch.
    """
    v = voting or Voting()

    def grow(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        doc, start, end = key
        if state.hasTimedOut:
            (rows,) = state.get
            state.remove()
            columns = {c: [r[c] for r in rows] for c in ("system_id", "mention_id", "entity_id")}
            owner, _, support = grow_document(columns, v, v.sparse)
            found = [(doc, start, m, owner[m], support[m]) for m in sorted(owner)]
            yield pd.DataFrame(found, columns=["doc_id", "window_start", "mention_id", "entity_id", "support"])
            return
        rows = list(state.get[0]) if state.exists else []
        for b in batches:
            rows += [{"system_id": int(s), "mention_id": int(m), "entity_id": int(e)} for s, m, e in zip(b["system_id"], b["mention_id"], b["entity_id"])]
        state.update((rows,))
        state.setTimeoutTimestamp(max(int(end.timestamp() * 1000), state.getCurrentWatermarkMs() + 1))

    rows = mentions.withWatermark("ts", late).withColumn("w", F.window("ts", window))
    rows = rows.select("doc_id", F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), "system_id", "mention_id", "entity_id", "ts")
    return rows.groupBy("doc_id", "window_start", "window_end").applyInPandasWithState(grow, OUT, STATE, "append", GroupStateTimeout.EventTimeTimeout)


def batch_consensus(mentions: DataFrame, window: str = "1 week", voting: Voting | None = None) -> DataFrame:
    """What the stream gives once all documents have closed."""
    from accordant.operators.growth import consensus

    rows = mentions.withColumn("w", F.window("ts", window)["start"])
    keyed = rows.withColumn("_doc", F.xxhash64("doc_id", "w"))
    names = keyed.select("_doc", "doc_id", "w").distinct()
    cons = consensus(keyed.select(F.col("_doc").alias("doc_id"), "system_id", "mention_id", "entity_id"), voting)
    return cons.withColumnRenamed("doc_id", "_doc").join(names, "_doc").select("doc_id", F.col("w").alias("window_start"), "mention_id", "entity_id", "support")


def late_rows(batch: DataFrame, closed: DataFrame) -> DataFrame:
    """Rows of a micro-batch whose document is among the closed ones; for foreachBatch, to a table of corrections."""
    return batch.withColumn("window_start", F.window("ts", "1 week")["start"]).join(closed.select("doc_id", "window_start").distinct(), ["doc_id", "window_start"], "left_semi")
