"""Helpers shared by the operators: durable intermediates, size-checked joins, worker-side caches, text digests."""

from __future__ import annotations

import ctypes
import operator
import pickle
import sys
import tempfile
import uuid
from functools import reduce

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes that a join side may have to be broadcast, as measured; beyond it the join shuffles.
BROADCAST_BYTES = 8_000_000

#: A key is heavy when it holds at least this share of the rows, so at most 1 / HEAVY_SHARE keys can be.
HEAVY_SHARE = 1e-5
HEAVY_ROWS = 1_000

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: White space of the contracts, as a Java character class.
BLANKS = r"[\x20\x09-\x0D]+"


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder of the session; one of our own only where none is set, as in tests."""
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get()
    named = spark.conf.get("spark.checkpoint.dir", None)
    spark.sparkContext.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoints-"))
    return shared_dir(spark)


def durable(df: DataFrame) -> DataFrame:
    """Compute once, write to the shared checkpoint folder, cut the lineage."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame) -> DataFrame:
    """As `durable`, but a Parquet table in the shared folder: for what is large, and read in parts or more than once."""
    path = f"{shared_dir(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.parquet(path)


def ascii_lower(c: Column | str) -> Column:
    """Lower-case A-Z only.  A text of ASCII alone takes the fast built-in; both give the same there."""
    c = F.col(c) if isinstance(c, str) else c
    return F.when(F.octet_length(c) == F.char_length(c), F.lower(c)).otherwise(F.translate(c, UPPER, LOWER))


def text_or_empty(c: str = "text") -> Column:
    return F.coalesce(F.col(c).cast("string"), F.lit(""))


def row_bytes(df: DataFrame) -> Column:
    """About how many bytes a row of flat columns takes."""
    sized = [F.coalesce(F.octet_length(f.name), F.lit(0)) for f in df.schema if f.dataType.typeName() in ("string", "binary")]
    return sum(sized, F.lit(8 + 8 * len(df.columns)))


def is_small(df: DataFrame) -> bool:
    """Whether a durable table is within the bound of a broadcast."""
    return (df.agg(F.sum(row_bytes(df))).first()[0] or 0) <= BROADCAST_BYTES


def lookup_left(left: DataFrame, right: DataFrame, keys: list[str], spread: str, weight: str = "_n") -> DataFrame:
    """Left join to a durable `right` with unique `keys`, safe under hot keys and under many null ones, which match nothing.

    `weight` says how many rows of `left` a key of `right` has; it stays in the result.  A `right` of few bytes is broadcast.
    Otherwise its heavy keys, at most 1 / HEAVY_SHARE by construction, are broadcast, and the rest are joined by a shuffle
    in which rows of heavy keys, and of null ones, are spread by the column `spread`.
    """
    size, total = right.agg(F.sum(row_bytes(right)), F.sum(weight)).first()
    if (size or 0) <= BROADCAST_BYTES:
        return left.join(F.broadcast(right), keys, "left")
    heavy = (F.col(weight) >= F.lit(total * HEAVY_SHARE)) & (F.col(weight) >= HEAVY_ROWS)
    values = [c for c in right.columns if c not in keys]
    top = right.where(heavy).withColumnsRenamed({c: f"_top_{c}" for c in values})
    rest = right.where(~heavy).withColumnsRenamed({k: f"_rest_{k}" for k in keys}).withColumn("_alone", F.lit(0).cast("long"))
    df = left.join(F.broadcast(top), keys, "left")
    lost = reduce(operator.or_, (F.col(k).isNull() for k in keys))
    alone = F.when(F.col(f"_top_{weight}").isNull() & ~lost, F.lit(0).cast("long")).otherwise(F.xxhash64(F.lit("alone"), F.col(spread)))
    on = [F.col("_spread") == F.col("_alone"), *(F.col(k) == F.col(f"_rest_{k}") for k in keys)]
    df = df.withColumn("_spread", alone).join(rest, on, "left")
    out = [c for c in left.columns] + [F.coalesce(F.col(f"_top_{c}"), F.col(c)).alias(c) for c in values]
    return df.select(*out)


def unused(name: str, columns: list[str]) -> str:
    """`name`, with as many underscores before it as no column has."""
    while name.lower() in (c.lower() for c in columns):
        name = "_" + name
    return name


def with_row_keys(docs: DataFrame) -> tuple[DataFrame, list[str]]:
    """`docs` with two 64-bit hashes over all columns, which rows have in common only when they are alike; and their names."""
    names = [unused(n, docs.columns) for n in ("_row_a", "_row_b")]
    text = [F.to_json(F.struct(c)) if f.dataType.typeName() in ("map", "variant") else F.col(f"`{c}`") for c, f in zip(docs.columns, docs.schema)]
    return docs.withColumns({n: F.xxhash64(F.lit(n), *text) for n in names}), names


def one_of_each(docs: DataFrame, keys: list[str], members: DataFrame, order: list[Column]) -> DataFrame:
    """Rows of `docs` (with `keys`, as `with_row_keys` gives them), but of each group in `members` only its first by `order`.

    `members` (group, keys..., what `order` needs) has a row for each row of `docs` that has company.  Rows that are alike
    in all columns count as one.  Texts are shuffled only when there are too many rows to drop for a broadcast.
    """
    members = durable(members.withColumn("_place", F.struct(*order, *keys)))
    best = durable(members.groupBy("group").agg(F.min("_place").alias("_best"), F.count("*").alias("_n")).select("group", F.struct(*(F.col(f"_best.{k}") for k in keys)).alias("_best"), "_n"))
    best = best.select("group", *(F.col(f"_best.{k}").alias(f"_best{k}") for k in keys), "_n")
    placed = lookup_left(members.select("group", *keys), durable(best), ["group"], keys[0])
    stays = reduce(operator.and_, (F.col(k) == F.col(f"_best{k}") for k in keys))
    placed = durable(placed.select(*keys, stays.alias("_stays")).groupBy(*keys).agg(F.max("_stays").alias("_stays"), F.count("*").alias("_times")))
    gone, again = (durable(placed.where(c).select(*keys)) for c in ("not _stays", "_stays and _times > 1"))
    out = docs.join(F.broadcast(gone) if is_small(gone) else gone, keys, "left_anti")
    if again.isEmpty():
        return out.drop(*keys)
    again = F.broadcast(again) if is_small(again) else again
    return out.join(again, keys, "left_anti").unionByName(out.join(again, keys, "left_semi").dropDuplicates(keys)).drop(*keys)


def tidied(run):
    """`run` (batches to batches), after which the worker gives freed memory back: it outlives the task, and is reused."""

    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL(None).malloc_trim(0)
            except (AttributeError, OSError):  # not glibc
                pass

    return wrapped


class Sent:
    """A value for the workers, classes of this package included: they need no copy of it.  Its size must be bounded."""

    def __init__(self, spark: SparkSession, value) -> None:
        self.bytes = spark.sparkContext.broadcast(cloudpickle.dumps(value))

    def get(self):
        """The value; a task asks once."""
        return pickle.loads(self.bytes.value)

    def destroy(self) -> None:
        self.bytes.destroy()


def process_cache(key, build):
    """One value a worker process, kept over tasks when Spark reuses the worker."""
    held = sys.__dict__.setdefault("_accordant_held", {})
    if key not in held:
        held[key] = build()
    return held[key]
