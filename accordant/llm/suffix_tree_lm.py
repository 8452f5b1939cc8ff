"""Language-model scoring with a probabilistic suffix tree over tokens.

Symbols are the tokens of the training texts and one for all others.  States are contexts of any number of tokens.  A
context becomes a state when its next-symbol distribution diverges from that of its parent (the context without its first
token) beyond chance.  A context is lengthened by a token while what follows it is open (apart from its most frequent
continuation it has MIN_COUNT others) and it, or the one a token shorter, is a state; nothing else bounds its length.  A token
is scored by the longest state that its history ends in.

The root discounts each count and gives what that frees to unknown tokens.  Any other state holds the next symbols that it
met MIN_COUNT times, discounted likewise, and passes the rest of its mass to its parent, scaled so that all sums to 1.

So a log probability is a sum: the root's, for each state that the history ends in the log scale of its parent, and for a
symbol that it holds what the symbol has beyond that.  Both are weights of grams (runs of tokens), kept in a table that
grows with the corpus.  What is broadcast is of fixed size: the most frequent tokens and grams, and filters that may let
through too much, never too little.  All else is counted by shuffles and looked up by a join.  A gram is a 64-bit hash.

A text is cut into tokens twice: to count them, and to store it as codes, from which all later passes go on.  The driver
runs few jobs a length, for it keeps something of each.
"""

from __future__ import annotations

import copy
import math
import os
import uuid
from collections import Counter
from collections.abc import Iterator
from functools import reduce
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import Sent, shared_dir, text_or_empty, tidied
from .word_bpe import blocks

#: The most tokens and the most grams that are broadcast, the frequent ones first.  Others are joined.
COMMON, CACHED = 300_000, 2_000_000
#: What follows a common token met more often than this is dealt out over so many parts that each has about as many.
HOT = 1_000_000
#: Least count of a continuation (a context with what follows) that a state holds.
MIN_COUNT = 8
#: Pairs or grams that a worker counts at once.
COUNT_AT_ONCE = 2_000_000
#: Most bits of a filter, as a power of two.
FILTER_BITS = 27

#: Nats by which a state must differ from its parent, and by how many deviations its likelihood ratio must beat chance.
MIN_DIVERGENCE, BEYOND_CHANCE = 0.005, 3.0

#: A context is lengthened until so many lengths in a row, its own the last, are no states.
LENGTHS_WITHOUT = 2

#: Texts that a worker takes at once, and their bytes.
SLICE_TEXTS, SLICE_BYTES = 500, 2_000_000

#: Taken off each count that a state holds.
DISCOUNT = 0.5

#: Places of the parts of a pair of common tokens in a number.
_CTX, _LAST, _PART_MASK, _LAST_MASK = np.uint64(44), np.uint64(24), np.uint64((1 << 20) - 1), np.uint64((1 << 24) - 1)
_STEP, _SHIFT, _NONE = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93), np.uint64(0xC2B2AE3D27D4EB4F)


def kept(df: DataFrame) -> DataFrame:
    """As `common.stored`, but packed tighter, and read by the schema that is known: no job looks for it."""
    path = f"{shared_dir(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def tokens_of(text: bytes) -> list[bytes]:
    """Words between blanks x20 and x09 to x0D, A-Z lower-cased: what the methods of bytes, unlike those of str, go by."""
    return text.lower().split()


def hashes(words: list[bytes]) -> np.ndarray:
    """64-bit hashes, the same in all workers: Spark gives them one seed."""
    if os.environ.get("PYTHONHASHSEED", "random") == "random":
        raise RuntimeError("workers need one PYTHONHASHSEED")
    return (np.fromiter(map(hash, words), np.int64, len(words)).view(np.uint64) + _SHIFT) * _STEP


def as_bytes(words: list) -> list[bytes]:
    return [w.encode() for w in words] if words and isinstance(words[0], str) else words


class Codes:
    """64-bit codes of tokens: small numbers for the common ones, which compress, and hashes for all others.

    Where no other token is in any gram (`alone`), all others have the code _NONE.  It is not 0, by which a gram would have
    the key of a shorter one.
    """

    def __init__(self, common: list[str], alone: bool = False) -> None:
        self.place, self.alone = {w.encode(): i for i, w in enumerate(common)}, alone

    def ids(self, words: list) -> np.ndarray:
        return np.fromiter(map(self.place.get, as_bytes(words), repeat(-1)), np.int64, len(words))

    def others(self, words: list, ids: np.ndarray) -> np.ndarray:
        """Codes of the tokens that are not common."""
        words = as_bytes(words)
        return np.zeros(0, np.uint64) if self.alone else hashes([words[i] for i in np.flatnonzero(ids < 0)])

    def __call__(self, words: list, ids: np.ndarray | None = None) -> np.ndarray:
        ids = self.ids(words) if ids is None else ids
        return codes_of(ids, self.others(words, ids))


def codes_of(ids: np.ndarray, others: np.ndarray) -> np.ndarray:
    out = (ids + 1).view(np.uint64)
    out[ids < 0] = others if len(others) else _NONE
    return out


def before(x: np.ndarray) -> np.ndarray:
    return np.concatenate([x[:1], x[:-1]])


def longer(key: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Keys of the grams that end at each position, from those one token shorter."""
    return before(key) * _STEP + h


def place_in_text(start: np.ndarray) -> np.ndarray:
    at = np.arange(len(start))
    return at - np.maximum.accumulate(np.where(start, at, 0))


def grouped(keys: np.ndarray, n: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Of each distinct key one place, and how often it occurs, or the sum of its `n`."""
    by = np.argsort(keys)
    ordered = keys[by]
    edge = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]])) if len(by) else by
    return by[edge], np.diff(np.append(edge, len(by))) if n is None else np.add.reduceat(n[by], edge) if len(by) else n


class Table:
    """Places of 64-bit keys, found by their first bits when spread."""

    def __init__(self, keys: np.ndarray) -> None:
        spread = keys * _SHIFT
        self.order = np.argsort(spread)  # how what goes with the keys has to be ordered
        self.keys = spread[self.order]
        self.bits = max(1, len(keys).bit_length())
        self.first = np.searchsorted(self.keys, np.arange(1 << self.bits, dtype=np.uint64) << np.uint64(64 - self.bits))
        self.first = np.append(self.first, len(keys)).astype(np.int32)

    def __call__(self, sought: np.ndarray) -> np.ndarray:
        """Place of each key, -1 where it isn't there."""
        x, out = sought * _SHIFT, np.full(len(sought), -1, np.int64)
        bucket = (x >> np.uint64(64 - self.bits)).astype(np.int64)
        at, end = self.first[bucket], self.first[bucket + 1]
        live = np.flatnonzero(at < end)
        at, end, x = at[live], end[live], x[live]
        while len(live):
            hit = self.keys[at] == x
            out[live[hit]] = at[hit]
            at = at + 1
            on = ~hit & (at < end)
            live, at, end, x = live[on], at[on], end[on], x[on]
        return out


class Filter:
    """Of bounded size: true for every key of a table, and for some others; many, once the bits are few for the keys."""

    def __init__(self, log_bits: int) -> None:
        self.log_bits = log_bits
        self.bits = np.zeros(1 << log_bits - 6, np.uint64)

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        out = np.ones(len(keys), bool)
        for by in (0, self.log_bits):
            spot = keys >> np.uint64(by) & np.uint64((1 << self.log_bits) - 1)
            out &= (self.bits[spot >> np.uint64(6)] >> (spot & np.uint64(63)) & np.uint64(1)).astype(bool)
        return out


def filters(*tables: tuple[DataFrame, int], per_key: int = 16) -> list[Filter]:
    """One of each table (key), made for about so many keys; all by one job."""
    out = [Filter(min(FILTER_BITS, max(12, (per_key * n).bit_length()))) for _, n in tables]
    parts = []
    for i, (keys, _) in enumerate(tables):
        log_bits, mask = out[i].log_bits, (1 << out[i].log_bits) - 1
        spots = keys.select(F.explode(F.array(F.col("key").bitwiseAND(mask), F.shiftrightunsigned("key", log_bits).bitwiseAND(mask))).alias("spot"))
        parts.append(spots.select(F.lit(i).alias("of"), F.shiftright("spot", 6).cast("int").alias("at"), F.expr("shiftleft(1L, cast(spot & 63 as int))").alias("bit")))
    words = reduce(DataFrame.unionByName, parts).groupBy("of", "at").agg(F.bit_or("bit").alias("bits")).toArrow()
    of, at, bits = (words.column(i).to_numpy() for i in range(3))
    for i, f in enumerate(out):
        f.bits[at[of == i]] = bits[of == i].view(np.uint64)
    return out


class SuffixTree:
    """What is broadcast of the tree: the root of the common tokens, the frequent grams with their weights."""

    def __init__(self, tokens: dict[str, int], total: int, vocabulary: int, alone: bool = False) -> None:
        self.codes = Codes(list(tokens), alone)
        count = np.fromiter(tokens.values(), np.float64, len(tokens))
        self.root = np.log((count - DISCOUNT) / max(1, total))
        self.unknown = math.log(DISCOUNT * vocabulary / total) if total else 0.0
        self.place = Table(np.zeros(0, np.uint64))  # of grams; then what a gram adds as a continuation, and as a state
        self.held = self.scale = np.zeros(0)
        self.next: list[np.ndarray] = []  # by order, which of them are continuations
        self.known: Filter | None = None
        self.whole = True  # no gram is left to the join

    def add(self, grams: pa.Table, orders: int, known: Filter | None) -> None:
        self.place = Table(grams.column("key").to_numpy().view(np.uint64))
        by, self.place.order = self.place.order, None
        self.held, self.scale, order = (grams.column(c).to_numpy()[by] for c in ("held", "scale", "order"))
        self.next = [np.flatnonzero(order == k).astype(np.int32) for k in range(2, orders + 1)]
        self.known, self.whole = known, known is None

    def coded(self) -> SuffixTree:
        """For texts that are codes already: without the tokens."""
        out = copy.copy(self)
        out.codes, out.next = None, [None] * len(self.next)
        return out

    def score(self, words: list, ids: np.ndarray, start: np.ndarray) -> np.ndarray:
        """Natural log of each token's probability; for a token that is not common, only what is added to the root's."""
        return self.weigh(self.codes(words, ids), ids, start)

    def weigh(self, h: np.ndarray, ids: np.ndarray, start: np.ndarray, missed: list | None = None) -> np.ndarray:
        """As `score`, by the codes `h`.

        Grams that may have weights but are not here are put into `missed`: their last positions and keys.
        """
        root = np.where(ids >= 0, self.root[np.maximum(ids, 0)], 0.0) if len(self.root) else np.zeros(len(ids))
        if not self.next:
            return root
        at, key, after = place_in_text(start), h, np.zeros(len(h))
        live, seen = np.flatnonzero(h != _NONE), np.zeros(len(h), np.int64)
        for order in range(1, len(self.next) + 2):
            if order > LENGTHS_WITHOUT + 1:  # of the grams that end here, one of the lengths just below weighs too
                live = live[seen[live] >= order - LENGTHS_WITHOUT]
            if not len(live):
                break
            key = longer(key, h) if order > 1 else h
            met = live[at[live] >= order - 1]
            place = self.place(key[met])
            here = place >= 0
            seen[met[here]] = order
            root[met[here]] += self.held[place[here]]
            after[met[here]] += self.scale[place[here]]
            if not self.whole:
                met = met[~here]
                met = met[self.known(key[met])]
                seen[met] = order
                if missed is not None and len(met):
                    missed.append((met, key[met]))
        return root + np.where(start, 0.0, before(after))


def flat(texts: list[bytes]) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """Tokens of the texts in a row, each text led and closed by the end token; where texts start; whose a token is."""
    split = [[b"", *tokens_of(t), b""] for t in texts]
    size = np.fromiter(map(len, split), np.int64, len(split))
    start = np.zeros(int(size.sum()), bool)
    start[np.cumsum(size) - size] = True
    return [w for ws in split for w in ws], start, np.repeat(np.arange(len(texts)), size)


def token_counts(docs: DataFrame) -> DataFrame:
    """(token, c): counts of all tokens of `docs` (_text), the end token (empty) included."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count: Counter = Counter()
        row = lambda: pa.record_batch([pa.array(list(count), pa.string()), pa.array(list(count.values()), pa.int64())], ["token", "c"])
        for batch in batches:
            for t in batch.column(0):
                count.update(tokens_of(t.as_py()))
                count[b""] += 1
                if len(count) > 400_000:
                    yield row()
                    count.clear()
        if count:
            yield row()

    return docs.select(F.col("_text").cast("binary")).mapInArrow(tidied(run), "token string, c bigint").groupBy("token").agg(F.sum("c").alias("c"))


def coded_tokens(counts: DataFrame, codes: Sent) -> DataFrame:
    """(c, key) of the tokens that are frequent enough for a continuation."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code = codes.get()[0]
        for b in batches:
            yield pa.record_batch([b.column(1), signed(code(b.column(0).to_pylist()))], ["c", "key"])

    return counts.where(F.col("c") >= MIN_COUNT).select(F.col("token").cast("binary"), "c").mapInArrow(run, "c bigint, key bigint")


def slices(batch: pa.RecordBatch, column: int) -> Iterator[tuple[pa.RecordBatch, list[bytes]]]:
    """Rows of a batch with their texts, a bounded number and size at a time; a text is never cut."""
    for at in range(0, batch.num_rows, SLICE_TEXTS):
        rows = batch.slice(at, SLICE_TEXTS)
        texts = rows.column(column).to_pylist()
        for part in blocks(texts, SLICE_BYTES):
            yield rows.slice(part.start, part.stop - part.start), texts[part]


def packed(x: np.ndarray, size: np.ndarray) -> pa.Array:
    """Bytes of `x`, so many entries of it a row."""
    offsets = np.concatenate([[0], np.cumsum(size)]) * x.itemsize
    return pa.Array.from_buffers(pa.binary(), len(size), [None, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(x))])


def starts(size: np.ndarray) -> np.ndarray:
    out = np.zeros(int(size.sum()), bool)
    out[(np.cumsum(size) - size)[size > 0]] = True
    return out


def coded_texts(rows: DataFrame, codes: Sent) -> DataFrame:
    """`rows` (doc_id, _text, _training) as codes, with a number each, and what can be said of a text without the tree.

    `ids` has the places of its tokens (-1: not common) as int32, led and closed by the end token, `others` the codes of those that are
    not common as uint64; n_known and base are over the common ones; `rare` has the others, met so many `times`.
    """
    kind = rows.schema["doc_id"].dataType.simpleString()
    schema = f"uid bigint, doc_id {kind}, _training boolean, n_tokens bigint, n_known bigint, base double, ids binary, others binary, rare array<string>, times array<bigint>"
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes_, base_of = codes.get()
        uid = TaskContext.get().partitionId() << 36
        for batch in batches:
            for part, texts in slices(batch, 1):
                words, start, owner = flat(texts)
                k, many = codes_.ids(words), len(texts)
                count = lambda which, *by: np.bincount(owner[which], *by, minlength=many)
                known = ~start & (k >= 0)
                base = count(known, base_of[k[known]]) if len(base_of) else np.zeros(many)
                at = np.flatnonzero(~start & (k < 0))
                rare = Counter(zip(owner[at].tolist(), map(words.__getitem__, at.tolist())))
                of = np.bincount(np.fromiter((o for o, _ in rare), np.int64, len(rare)), minlength=many)
                offsets = pa.array(np.concatenate([[0], np.cumsum(of)]), pa.int32())
                lists = [pa.ListArray.from_arrays(offsets, x) for x in (pa.array([w for _, w in rare], pa.string()), pa.array(list(rare.values()), pa.int64()))]
                others = codes_.others(words, k)
                blobs = packed(k.astype(np.int32), count(slice(None))), packed(others, count(k < 0) if len(others) else np.zeros(many, np.int64))
                yield pa.record_batch([pa.array(uid + np.arange(many)), part.column(0), part.column(2), pa.array(count(~start)), pa.array(count(known)), pa.array(base), *blobs, *lists], names)
                uid += many

    return rows.select("doc_id", F.col("_text").cast("binary"), "_training").mapInArrow(tidied(run), schema)


def coded_slices(batches: Iterator[pa.RecordBatch], column: int = 0) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Rows, places and codes of their tokens, where a text starts, how many tokens it has; from `ids` and `others`."""
    for batch in batches:
        for rows, blobs in slices(batch, column):
            ids = np.frombuffer(b"".join(blobs), np.int32).astype(np.int64)
            size = np.fromiter(map(len, blobs), np.int64, len(blobs)) // 4
            yield rows, ids, codes_of(ids, np.frombuffer(b"".join(rows.column(column + 1).to_pylist()), np.uint64)), starts(size), size


def coded_runs(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Codes of the tokens of runs, and where a run starts."""
    for batch in batches:
        for _, blobs in slices(batch, 0):
            h = np.frombuffer(b"".join(blobs), np.uint64)
            yield h[h > 0], before(h == 0)[h > 0]


def signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64))


def pair_counts(docs: DataFrame, frequent: Sent, hot: Sent) -> DataFrame:
    """(ctx, suffix, key, n): pairs of tokens met MIN_COUNT times, of tokens that are as frequent.

    `frequent` is a filter of such tokens that are not common, or None.  A worker sends what follows a context as one
    list, so the context travels once.  What follows a hot one (`hot` has bits by place) is dealt out by that many bits of
    the follower's code.  Lists of a context meet in one task, which counts them a few contexts at a time.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, hot_bits = frequent.get(), hot.get()
        common: list[np.ndarray] = []  # pairs of common tokens in a number: context, part, what follows
        met: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []  # other pairs
        mask = (np.int64(1) << hot_bits) - 1

        def lists(ctx: np.ndarray, part: np.ndarray, last: np.ndarray, n: np.ndarray) -> pa.RecordBatch:
            edge = np.flatnonzero(np.concatenate([[True], (ctx[1:] != ctx[:-1]) | (part[1:] != part[:-1])]))
            offsets = pa.array(np.append(edge, len(ctx)), pa.int32())
            follow = [pa.ListArray.from_arrays(offsets, x) for x in (signed(last), pa.array(n, pa.int32()))]
            return pa.record_batch([signed(ctx[edge]), pa.array(part[edge].astype(np.int32)), *follow], ["ctx", "part", "last", "n"])

        def common_rows() -> pa.RecordBatch:
            v = np.sort(np.concatenate(common))
            common.clear()
            edge = np.flatnonzero(np.concatenate([[True], v[1:] != v[:-1]]))
            n, v = np.diff(np.append(edge, len(v))), v[edge]
            return lists(v >> _CTX, v >> _LAST & _PART_MASK, v & _LAST_MASK, n)

        def other_rows() -> pa.RecordBatch:
            ctx, part, last = (np.concatenate(x) for x in zip(*met))
            met.clear()
            first, n = grouped(ctx * _STEP + last)
            by = np.lexsort((last[first], part[first], ctx[first]))
            first, n = first[by], n[by]
            return lists(ctx[first], part[first], last[first], n)

        for _, ids, h, start, _ in coded_slices(batches):
            fit = ids >= 0
            pair = np.flatnonzero(fit & before(fit) & ~start)
            ctx, last = ids[pair - 1], ids[pair] + 1
            common.append(((ctx + 1 << 44) + ((last & mask[ctx]) << 24) + last).view(np.uint64))
            if sum(map(len, common)) > 2 * COUNT_AT_ONCE:
                yield common_rows()
            if known is not None:
                other = np.flatnonzero(~fit)
                fit[other] = known(h[other])
                pair = np.flatnonzero(fit & before(fit) & ~start & ((ids < 0) | before(ids < 0)))
                met.append((h[pair - 1], h[pair] & mask[ids[pair - 1]].view(np.uint64), h[pair]))
                if sum(len(x[0]) for x in met) > COUNT_AT_ONCE:
                    yield other_rows()
        if sum(map(len, common)):
            yield common_rows()
        if sum(len(x[0]) for x in met):
            yield other_rows()

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []  # ctx, last, n; sorted by context

        def merged() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
            ctx, last, n = (np.concatenate(x) for x in zip(*held))
            first, n = grouped(ctx * _STEP + last, n.astype(np.int64))
            return ctx[first], last[first], n

        def rows(ctx: np.ndarray, last: np.ndarray, n: np.ndarray) -> pa.RecordBatch:
            often = n >= MIN_COUNT
            ctx, last = ctx[often], last[often]
            return pa.record_batch([signed(ctx), signed(last), signed(ctx * _STEP + last), pa.array(n[often])], ["ctx", "suffix", "key", "n"])

        size, full = 0, COUNT_AT_ONCE
        for b in batches:
            ctx, length = b.column(0).to_numpy().view(np.uint64), b.column(1).value_lengths().to_numpy()
            held.append((np.repeat(ctx, length), b.column(1).flatten().to_numpy().view(np.uint64), b.column(2).flatten().to_numpy()))
            size += len(held[-1][0])
            if size > full and len(ctx):
                c, last, n = merged()
                done = c != ctx[-1]  # lists of the last context may go on
                yield rows(c[done], last[done], n[done])
                held[:] = [(c[~done], last[~done], n[~done])]
                size = len(held[0][0])
                full = max(COUNT_AT_ONCE, 2 * size)
        if size:
            yield rows(*merged())

    lists = docs.select("ids", "others").mapInArrow(tidied(run), "ctx bigint, part int, last array<bigint>, n array<int>")
    lists = lists.repartition("ctx", "part").sortWithinPartitions("ctx").select("ctx", "last", "n")
    return lists.mapInArrow(tidied(counted), "ctx bigint, suffix bigint, key bigint, n bigint")


def frequent_runs(docs: DataFrame, pairs: Sent) -> DataFrame:
    """(h): of each text the codes, as uint64, of the tokens of each unbroken run of at least two frequent pairs, 0 before each run.

    Any longer frequent gram lies in one run, and only one at each place, so longer grams are counted in the runs alone.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = pairs.get()
        for _, _, h, start, size in coded_slices(batches):
            owner, fit = np.repeat(np.arange(len(size)), size), np.zeros(len(h), np.int8)
            some = np.flatnonzero((h != _NONE) & before(h != _NONE) & ~start)
            fit[some] = known(longer(h, h)[some])
            edge = np.diff(np.concatenate([[0], fit, [0]]))
            first, end = np.flatnonzero(edge > 0), np.flatnonzero(edge < 0)
            long = end - first > 1
            first, end = first[long] - 1, end[long]
            length = end - first + 1
            offset = np.concatenate([[0], np.cumsum(length)])
            at = np.repeat(first - 1 - offset[:-1], length) + np.arange(offset[-1])
            out = h[at]
            out[offset[:-1]] = 0
            many = np.bincount(owner[first], length, len(size)).astype(np.int64)
            yield pa.record_batch([packed(out, many)], ["h"])

    return docs.select("ids", "others").mapInArrow(tidied(run), "h binary").where(F.octet_length("h") > 0)


def longer_counts(runs: DataFrame, opened: Sent, order: int) -> DataFrame:
    """(ctx, suffix, key, n): grams of `order` tokens met MIN_COUNT times, and, with key = ctx, their contexts.

    Counted are contexts whose shorter one is open; `opened` has filters of the open ones and of what follows them.  A gram
    travels as its first token, the key of its middle, and its last token (0: a context), from which the other keys follow.
    """
    first = np.uint64(pow(int(_STEP), order - 2, 1 << 64))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (open_contexts, follow), met = opened.get(), []

        def rows() -> pa.RecordBatch:
            key, *gram = (np.concatenate(x) for x in zip(*met))
            met.clear()
            place, n = grouped(key)
            return pa.record_batch([*(signed(x[place]) for x in gram), pa.array(n)], ["mid", "a", "z", "n"])

        for h, start in coded_runs(batches):
            at, parent, suffix = place_in_text(start), h, h
            for k in range(2, order):
                parent, suffix = suffix, longer(suffix, h)
            # at a position: `suffix` is the gram of order - 1 tokens that ends there, `parent` the one a token shorter
            fit = (at >= order - 2) & open_contexts(parent)
            if order > 3:  # pairs have all been counted
                here = np.flatnonzero(fit)
                met.append((suffix[here], parent[here], h[here - (order - 2)], h[here] * np.uint64(0)))
            fit = np.flatnonzero(before(fit) & (at >= order - 1) & follow(suffix))
            met.append((suffix[fit - 1] * _STEP + h[fit], parent[fit - 1], h[fit - (order - 1)], h[fit]))
            if sum(len(x[0]) for x in met) > COUNT_AT_ONCE:
                yield rows()
        if sum(len(x[0]) for x in met):
            yield rows()

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            mid, a, z = (b.column(i).to_numpy().view(np.uint64) for i in range(3))
            ctx = a * first + mid
            suffix, key = (np.where(z > 0, x * _STEP + z, ctx) for x in (mid, ctx))
            yield pa.record_batch([signed(ctx), signed(suffix), signed(key), b.column(3)], ["ctx", "suffix", "key", "n"])

    counts = runs.mapInArrow(tidied(run), "mid bigint, a bigint, z bigint, n bigint")
    return counts.groupBy("mid", "a", "z").agg(F.sum("n").alias("n")).where(F.col("n") >= MIN_COUNT).mapInArrow(keyed, "ctx bigint, suffix bigint, key bigint, n bigint")


def judged(grams: DataFrame, shorter: DataFrame, sizes: DataFrame) -> DataFrame:
    """(key, ctx, n, size, log, held, scale, age) of `grams`; `held` and `scale` are null where the context is no state.

    `shorter` (key, log, age) are the grams one token shorter, with the log probability of their last token and the number
    of lengths since a state of their context; `sizes` (key, n) counts the contexts.  `open` says that a context can be lengthened.
    """
    rows = grams.join(shorter.select(F.col("key").alias("suffix"), F.col("log").alias("q"), F.col("age").alias("age_before")), "suffix").join(sizes.select(F.col("key").alias("ctx"), F.col("n").alias("size")), "ctx")
    w, log_p = Window.partitionBy("ctx"), F.log("p")
    rows = rows.withColumn("p", (F.col("n") - DISCOUNT) / F.col("size")).withColumn("most", F.max("n").over(w))
    rows = rows.withColumn("p_rest", 1 - F.sum("p").over(w)).withColumn("q_rest", F.greatest(F.lit(1e-9), 1 - F.sum(F.exp("q")).over(w)))
    rows = rows.withColumn("beyond", F.log(F.greatest("p_rest", F.lit(1e-12)) / F.col("q_rest"))).withColumn("free", F.count("*").over(w))
    rows = rows.withColumn("gain", F.sum(F.col("p") * (log_p - F.col("q"))).over(w) + F.col("p_rest") * F.col("beyond"))
    state = (F.col("gain") >= MIN_DIVERGENCE) & (2 * F.col("size") * F.col("gain") > F.col("free") + BEYOND_CHANCE * F.sqrt(2 * F.col("free")))
    age = F.when(state, F.lit(0)).otherwise(F.col("age_before") + 1)
    goes_on = (age < LENGTHS_WITHOUT) & (F.col("size") - F.col("most") >= MIN_COUNT)
    return rows.select("key", "ctx", "n", "size", F.when(state, log_p).otherwise(F.col("q")).alias("log"), F.when(state, log_p - F.col("q") - F.col("beyond")).alias("held"), F.when(state, F.col("beyond")).alias("scale"), age.alias("age"), goes_on.alias("open"))


def weighted_grams(docs: DataFrame, tokens: DataFrame, common: np.ndarray, total: int) -> tuple[DataFrame | None, int]:
    """(key, order, n, held, scale): all grams that weigh, as continuations of `order` tokens (1: none), as states, or as both; the longest order.

    `docs` are coded, `tokens` has the codes of the frequent ones, and `common` counts the common ones.
    """
    spark = docs.sparkSession
    others = tokens.where(~F.col("key").between(0, len(common)))
    many = others.count()
    hot_bits = np.append(np.ceil(np.log2(np.maximum(1.0, common / HOT))), 0).astype(np.int64)  # the last for tokens that are not common
    sent = [Sent(spark, filters((others, many))[0] if many else None), Sent(spark, hot_bits)]
    roots = tokens.select("key", F.col("c").alias("n"), F.log((F.col("c") - DISCOUNT) / F.lit(float(total))).alias("log"), F.lit(0).alias("age"))
    grams = kept(judged(pair_counts(docs, *sent), roots, roots))
    parts, longest, order, zero, runs, sizes = [], 1, 2, F.lit(0.0), None, grams
    while True:
        opened = F.when(F.col("open"), F.col("ctx"))
        size, n_states, n_going, n_open = grams.agg(F.count("*"), F.count("scale"), F.count(opened), F.approx_count_distinct(opened)).first()
        if n_states:
            states = grams.where("scale is not null")
            longest = order
            parts.append(states.select("key", F.lit(order).alias("order"), "n", "held", zero.alias("scale")))
            parts.append(states.groupBy("ctx").agg(F.first("size").alias("n"), F.first("scale").alias("scale")).select(F.col("ctx").alias("key"), F.lit(1).alias("order"), "n", zero.alias("held"), "scale"))
        for s in sent:
            s.destroy()
        if not n_going:
            break
        going = grams.where("open")
        if runs is None:
            pairs = Sent(spark, filters((grams, size))[0])
            runs = kept(frequent_runs(docs, pairs))
            pairs.destroy()
        order += 1
        sent = [Sent(spark, filters((going.select(F.col("ctx").alias("key")), n_open), (going, n_going)))]
        counts = kept(longer_counts(runs, sent[0], order))  # contexts and what follows them are both read
        grams = kept(judged(counts.where("key <> ctx"), going, sizes if order == 3 else counts.where("key = ctx")))
    if not parts:
        return None, longest
    rows = reduce(DataFrame.unionByName, parts)
    return kept(rows.groupBy("key").agg(F.max("order").alias("order"), F.max("n").alias("n"), F.sum("held").alias("held"), F.sum("scale").alias("scale"))), longest


def least_grade(table: DataFrame, grade: Column, room: int) -> int | None:
    """The grade of frequency up to which rows are left out, so that at most `room` are above; None: all fit."""
    for g, k in sorted(((r[0], r[1]) for r in table.groupBy(grade).count().collect()), reverse=True):
        room -= k
        if room < 0:
            return g
    return None


def frequent_first(grams: DataFrame, room: int) -> Column | None:
    """What holds for the most frequent rows of (key, n), `room` of them at most; None: for all.

    Of the last grade, a share by the key's hash fills the room but for what chance may add.
    """
    grade, parts = F.floor(8 * F.log2("n")), 1 << 20
    sizes = dict(map(tuple, grams.groupBy(grade).count().collect()))
    for g in sorted(sizes, reverse=True):
        if sizes[g] > room:
            share = max(0.0, room - 6 * math.sqrt(room)) / sizes[g]
            return (grade > g) | ((grade == g) & (F.pmod(F.xxhash64("key"), F.lit(parts)) < int(share * parts)))
        room -= sizes[g]
    return None


def learnt_tokens(counts: DataFrame) -> tuple[SuffixTree, dict[str, int], int, int]:
    """The tree without grams, the common tokens with their counts, all tokens and distinct ones."""
    n, v = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    enough = counts.where(F.col("c") >= MIN_COUNT).select("token", "c")
    grade = F.floor(8 * F.log2("c"))
    least = least_grade(enough, grade, COMMON)
    common = (enough if least is None else enough.where(grade > least)).toArrow()
    held = dict(sorted(zip(*(common.column(i).to_pylist() for i in (0, 1))), key=lambda x: (-x[1], x[0])))
    return SuffixTree(held, n, v, least is None), held, n, v


def sent_codes(docs: DataFrame, tree: SuffixTree, tokens: dict[str, int], n: int, v: int) -> Sent:
    """The codes, and what a common token adds to base_score."""
    return Sent(docs.sparkSession, (tree.codes, np.array([math.log10(c + 1) - math.log10(n + v + 1) for c in tokens.values()])))


def grow(tree: SuffixTree, docs: DataFrame, counts: DataFrame, codes: Sent, common: dict[str, int], total: int) -> DataFrame | None:
    """Adds the grams of `docs` (coded, of `total` tokens) to the tree; those that are left to the join."""
    tokens = kept(coded_tokens(counts, codes))
    grams, order = weighted_grams(docs, tokens, np.fromiter(common.values(), np.float64, len(common)), total) if total else (None, 1)
    if grams is None:
        return None
    here = frequent_first(grams, CACHED)
    rest = None if here is None else grams.where(~here)
    # what the filter lets through is a row of the join, so it knows the grams of the join alone, and errs seldom
    known = None if here is None else filters((rest, rest.count()), per_key=64)[0]
    tree.add((grams if here is None else grams.where(here)).select("key", "held", "scale", "order").toArrow(), order, known)
    return rest


def learn(docs: DataFrame, counts: DataFrame) -> tuple[SuffixTree, dict[str, int], int, int]:
    """The tree of `docs` (_text), its common tokens with their counts, all tokens and distinct ones; grams left to a join are not in it."""
    tree, tokens, n, v = learnt_tokens(counts)
    codes = sent_codes(docs, tree, tokens, n, v)
    coded = kept(coded_texts(docs.select(F.lit(0).alias("doc_id"), "_text", F.lit(True).alias("_training")), codes))
    grow(tree, coded, counts, codes, tokens, n)
    return tree, tokens, n, v


def scored(docs: DataFrame, training: Column) -> DataFrame:
    """doc_id, n_tokens, n_known, train_tokens, base_score, score of each row of `docs` (doc_id, text).

    Rows where `training` holds are learnt from.  base_score adds log10((c + 1) / (N + V + 1)) over tokens; score is the
    tree's log10 probability, in which, as in the base, all tokens that training lacks are one symbol.  A null text is
    empty and has the end token alone; repeated rows are scored each.  Without training rows both scores are 0.
    """
    rows = docs.select("doc_id", text_or_empty().alias("_text"), training.alias("_training"))
    counts = kept(token_counts(rows.where("_training")))
    tree, tokens, n, v = learnt_tokens(counts)
    codes = sent_codes(docs, tree, tokens, n, v)
    coded = kept(coded_texts(rows, codes))
    grams = grow(tree, coded.where("_training"), counts, codes, tokens, n)
    codes.destroy()
    below, ln10 = math.log10(n + v + 1), math.log(10)
    sent = Sent(docs.sparkSession, tree.coded())
    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = f"uid bigint, doc_id {kind}, token string, key bigint, n bigint, as_next bigint, as_state bigint, n_tokens bigint, n_known bigint, base double, score double"
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree = sent.get()
        for part, ids, h, start, size in coded_slices(batches, 5):
            owner, missed, real = np.repeat(np.arange(len(size)), size), [], ~start
            score = np.bincount(owner[real], tree.weigh(h, ids, start, missed)[real], len(size)) / ln10
            zero = pa.array(np.zeros(len(size), np.int64))
            # a document's own row has a token that no text can have, and its number as the key: it falls anywhere
            yield pa.record_batch([part.column(0), part.column(1), pa.array([" "] * len(size)), part.column(0), zero, zero, zero, part.column(2), part.column(3), part.column(4), pa.array(score)], names)
            if missed:
                last, key = (np.concatenate(x) for x in zip(*missed))
                zero, one = np.zeros(len(last), np.int64), np.ones(len(last), np.int64)
                followed, uid = np.append(~start[1:], False), part.column(0).to_numpy()
                met = pa.array(zero), pa.array(one), pa.array(followed[last].astype(np.int64)), pa.array(zero), pa.array(zero), pa.array(zero * 0.0), pa.array(zero * 0.0)
                yield pa.record_batch([pa.array(uid[owner[last]]), pa.nulls(len(last), part.column(1).type), pa.nulls(len(last), pa.string()), signed(key), *met], names)

    # tokens meet under their hash and are told apart by themselves; a gram is its key
    parts = coded.select("uid", "doc_id", "n_tokens", "n_known", "base", "ids", "others").mapInArrow(tidied(run), schema)
    rare = coded.select("uid", F.inline(F.arrays_zip("rare", "times"))).select("uid", F.lit(None).cast(kind).alias("doc_id"), F.col("rare").alias("token"), F.xxhash64("rare").alias("key"), F.col("times").alias("n"), *(F.lit(0).cast(t).alias(c) for c, t in (x.split() for x in schema.split(", ")[5:])))
    parts = parts.unionByName(rare)
    table = counts.where(F.col("c") < min(tokens.values(), default=1 << 62)).select(F.xxhash64("token").alias("key"), F.col("token").alias("of"), "c", F.lit(0.0).alias("held"), F.lit(0.0).alias("scale"))
    if grams is not None:
        table = table.unionByName(grams.select("key", F.lit(None).cast("string").alias("of"), F.lit(None).cast("long").alias("c"), "held", "scale"))
    met = parts.join(table.hint("shuffle_hash"), (parts["key"] == table["key"]) & F.col("token").eqNullSafe(F.col("of")), "left")
    base = F.col("base") + F.col("n") * (F.log10(F.coalesce("c", F.lit(0)) + 1.0) - F.lit(below))
    root = F.when(F.col("c").isNull(), F.lit(tree.unknown)).otherwise(F.log((F.col("c") - DISCOUNT) / F.lit(float(max(1, n)))))
    added = F.col("n") * root + F.col("as_next") * F.coalesce("held", F.lit(0.0)) + F.col("as_state") * F.coalesce("scale", F.lit(0.0))
    known = F.col("n_known") + F.when(F.col("c").isNotNull(), F.col("n")).otherwise(0)
    out = met.groupBy("uid").agg(F.max("doc_id").alias("doc_id"), F.sum("n_tokens").alias("n_tokens"), F.sum(known).alias("n_known"), F.sum(base).alias("base_score"), F.sum(F.col("score") + added / ln10).alias("score"))
    return out.select("doc_id", "n_tokens", "n_known", F.lit(n).cast("long").alias("train_tokens"), "base_score", "score")
