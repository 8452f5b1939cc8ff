"""Kernels over groups of rows: one exchange by the group's key, then groups stream through each worker.

Unlike a call per group, this crosses to Python once a batch, so that small groups cost what their rows cost.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.types import StructType

#: Rows that a worker sends on at once.
SEND = 20_000


def by_group(df: DataFrame, keys: list[str], kernel: Callable[[tuple, dict[str, list]], Iterable[tuple]], schema: str, order: list[str] | None = None, deal: list[str] | None = None) -> DataFrame:
    """`kernel` (key values, columns as lists) for each group of `df` by `keys`; rows by `order` within it.

    Groups are dealt to tasks by the first key, or by the keys in `deal`.
    """
    names = [x for x in df.columns if x not in keys]
    arranged = df.select(*keys, *names).repartition(*(deal or keys[:1])).sortWithinPartitions(*keys, *(order or []))
    target = pa_schema(df, schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple | None = None
        columns: list[list] = [[] for _ in names]
        out: list[tuple] = []

        def send(rows: list[tuple]) -> pa.RecordBatch:
            return pa.record_batch([pa.array(c, f.type) for c, f in zip(zip(*rows), target)], schema=target)

        for batch in batches:
            rows = [c.to_pylist() for c in batch.columns]
            heads, rest, start = list(zip(*rows[: len(keys)])), rows[len(keys) :], 0
            for i in range(1, len(heads) + 1):
                if i < len(heads) and heads[i] == heads[start]:
                    continue
                if held is not None and heads[start] != held:  # the group that was open is complete
                    out.extend(kernel(held, dict(zip(names, columns))))
                    columns = [[] for _ in names]
                    if len(out) >= SEND:
                        yield send(out)
                        out = []
                held = heads[start]
                for c, new in zip(columns, rest):
                    c.extend(new[start:i])
                start = i
        if held is not None:
            out.extend(kernel(held, dict(zip(names, columns))))
        if out:
            yield send(out)

    return arranged.mapInArrow(run, schema)


def pa_schema(df: DataFrame, schema: str) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    kind = df.sparkSession.createDataFrame([], schema).schema if isinstance(schema, str) else schema
    assert isinstance(kind, StructType)
    return to_arrow_schema(kind)
