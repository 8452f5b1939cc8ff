"""Near duplicates by weighted Jaccard of word shingles: BagMinHash signatures, bands, exact verification, classes.

A text is a bag of five-word shingles.  Each shingle owns a Poisson process over (time, weight, component) that all texts
share: weights are cut at whole numbers and grouped in dyadic intervals, a process for each, and a text takes the points
whose weight lies under the shingle's count.  The earliest accepted point of a component is the text's value there, so
two texts agree in a component with the probability of their weighted Jaccard similarity.

Texts that agree in a band meet in a bucket, named by its least text, its hub.  The members of all buckets of a hub are
one group, so a text is sent to each of its hubs once.  A group is cut into parts of bounded size.  In a part each text is
first compared with the hub, and only where some are not linked to it the part is compared in itself, in exact blocked
products.  In a group of several parts, texts outside the class that most of it is in by then meet all its parts.  So a group
costs as much as it has texts, and that once more for each block of texts outside its main class; no link between different
classes is lost.  Only the links that join texts come out, not their pairs.  Classes are the connected components of the links, found by contraction.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType

from .common import durable, lookup_left, one_of_each, stored, text_or_empty, tidied, with_row_keys
from .word_bpe import blocks

WORDS, THRESHOLD = 5, (4, 5)  # shingle length; the similarity as a fraction, compared in whole numbers

#: A pair at the threshold is missed with a chance of (1 - 0.8 ** BAND_ROWS) ** BANDS, which is 1.5e-5.
BANDS, BAND_ROWS = 28, 5

#: Texts, and shingles of texts, that a part of a group has on average at most.
PART_TEXTS, PART_SHINGLES = 200, 200_000

#: Columns of the products that overlaps are summed from.
COLUMNS = 2_048

_GOLD, _A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_SHIFTS = [np.uint64(s) for s in (30, 27, 31, 11)]


def _mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads them evenly."""
    x = (x ^ (x >> _SHIFTS[0])) * _A
    x = (x ^ (x >> _SHIFTS[1])) * _B
    return x ^ (x >> _SHIFTS[2])


def _unit(x: np.ndarray) -> np.ndarray:
    """In (0, 1]."""
    return ((x >> _SHIFTS[3]).astype(np.float64) + 1.0) * 2.0**-53


class WordHashes(dict):
    """Word to 64-bit hash; forgets all when it is full."""

    def __missing__(self, word: str) -> int:
        if len(self) > 150_000:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word.encode("utf-8", "replace"))
        return h


def shingles(text: str, known: WordHashes, words: int = WORDS) -> np.ndarray:
    """Hashes of the shingles, as often as they occur.  A text of fewer words is one shingle; without words, the empty one."""
    split = text.lower().split()
    h = np.fromiter(map(known.__getitem__, split), np.uint64, len(split))
    n, size = max(1, len(h) - words + 1), min(words, len(h))
    out = np.full(n, size, np.uint64)
    for k in range(size):
        out = (out ^ h[k : k + n]) * _A
        out = (out ^ (out >> _SHIFTS[2])) * _GOLD
    return _mix(out)


def bag(text: str, known: WordHashes) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingles, sorted, and their counts."""
    return np.unique(shingles(text, known), return_counts=True)


def signatures(bags: list[tuple[np.ndarray, np.ndarray]], m: int) -> np.ndarray:
    """A row of `m` times for each bag; equal entries are the same point of the same process."""
    n = len(bags)
    sig = np.full(n * m, np.inf)
    doc = np.repeat(np.arange(n, dtype=np.int64), [len(x) for x, _ in bags])
    x, w = np.concatenate([x for x, _ in bags]), np.concatenate([c for _, c in bags]).astype(np.float64)
    seeds, lows, spans, docs, weights = [_mix(x ^ _GOLD)], [np.zeros(len(x))], [np.ones(len(x))], [doc], [w]
    level, low = 1, 1.0
    while (more := w > low).any():  # the interval [low, 2 low) of those that reach into it
        k = int(more.sum())
        seeds.append(_mix(x[more] ^ np.uint64((0x9E3779B97F4A7C15 * (level + 1)) % 2**64)))
        lows.append(np.full(k, low)), spans.append(np.full(k, low)), docs.append(doc[more]), weights.append(w[more])
        level, low = level + 1, 2 * low
    seed, low, span, doc, weight = map(np.concatenate, (seeds, lows, spans, docs, weights))
    time, step = np.zeros(len(seed)), 0
    while len(seed):
        q = int(max(1, min(64, 100_000 // len(seed))))  # points of each process at once
        draw = _mix(seed[:, None] + np.arange(step + 1, step + q + 1, dtype=np.uint64) * _B)
        times = time[:, None] + np.cumsum(-np.log(_unit(draw)) / (m * span[:, None]), axis=1)
        draw = _mix(draw ^ _A)
        at = doc[:, None] * m + (draw % np.uint64(m)).astype(np.int64)
        taken = low[:, None] + np.floor(_unit(_mix(draw ^ _B)) * (1 - 2.0**-53) * span[:, None]) < weight[:, None]
        taken &= times < sig[at]
        np.minimum.at(sig, at[taken], times[taken])
        time, step = times[:, -1], step + q
        go = time <= sig.reshape(n, m).max(axis=1)[doc]
        seed, low, span, doc, weight, time = seed[go], low[go], span[go], doc[go], weight[go], time[go]
    return sig.reshape(n, m)


def band_hashes(sig: np.ndarray, bands: int, rows: int) -> np.ndarray:
    bits = sig.view(np.uint64).reshape(len(sig), bands, rows)
    out = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64) * _GOLD, bits.shape[:2]).copy()
    for k in range(rows):
        out = _mix(out ^ bits[:, :, k]) * _A
    return out.view(np.int64)


def node_of(text: str = "_text") -> Column:
    """What stands for a text: 128 bits, so that no two texts of a corpus have the same."""
    return F.unhex(F.md5(text))


def _sketched(docs: DataFrame, carry: list[str], bands: int, rows: int) -> DataFrame:
    """carry..., node, size (shingles of the bag), bands: a row a document."""
    width = len(carry)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = WordHashes()
        for batch in (b.slice(at, 1_000) for b in batches for at in range(0, b.num_rows, 1_000)):
            texts, nodes = batch.column(width + 1).to_pylist(), batch.column(width).to_pylist()
            for part in blocks(texts):
                first = {node: i for i, node in reversed(list(enumerate(nodes[part])))}  # a text that repeats is sketched once
                order = sorted(first.values())
                bags = [bag(texts[part.start + i], known) for i in order]
                hashes = band_hashes(signatures(bags, bands * rows), bands, rows)
                at = {nodes[part.start + i]: k for k, i in enumerate(order)}
                pick = np.array([at[node] for node in nodes[part]])
                size = np.array([int(c.sum()) for _, c in bags], np.int64)[pick]
                flat = pa.array(hashes[pick].ravel())
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(flat) + 1, bands, dtype=np.int32)), flat)
                yield pa.record_batch([*(batch.column(i)[part] for i in range(width + 1)), pa.array(size), lists], [*carry, "node", "size", "bands"])

    schema = docs.select(*carry).schema.add("node", "binary").add("size", "long").add("bands", ArrayType(LongType()))
    return docs.select(*carry, node_of().alias("node"), "_text").mapInArrow(tidied(run), schema)


def overlap(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> int:
    """Shingles that two bags share."""
    at = np.minimum(np.searchsorted(a[0], b[0]), len(a[0]) - 1)
    return int(np.where(a[0][at] == b[0], np.minimum(a[1][at], b[1]), 0).sum())


def overlaps(bags: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """Shingles that each two bags share, counted as often as both hold them: exact whole numbers."""
    n = len(bags)
    # the k-th occurrence of a shingle is a column of its own, so that shared columns count the lesser of two counts
    row = np.repeat(np.arange(n), [int(c.sum()) for _, c in bags])
    code = np.concatenate([np.repeat(x, c) for x, c in bags])
    nth = np.concatenate([np.arange(int(c.sum())) - np.repeat(np.cumsum(c) - c, c) for _, c in bags]).astype(np.uint64)
    code = np.where(nth > 0, _mix(code ^ (nth * _GOLD)), code)
    _, column, seen = np.unique(code, return_inverse=True, return_counts=True)
    shared = seen[column] > 1
    row, column = row[shared], column[shared]
    out = np.zeros((n, n), np.int64)
    if len(column):
        column = np.unique(column, return_inverse=True)[1]
        order = np.argsort(column, kind="stable")
        row, column = row[order], column[order]
        edges = np.searchsorted(column, np.arange(0, int(column[-1]) + 1 + COLUMNS, COLUMNS))
        for k, (a, b) in enumerate(itertools.pairwise(edges)):
            if b > a:
                table = np.zeros((n, min(COLUMNS, int(column[-1]) + 1 - k * COLUMNS)), np.float32)
                table[row[a:b], column[a:b] - k * COLUMNS] = 1
                out += (table @ table.T).astype(np.int64)  # a block's products are below 2 ** 24, so exact
    return out


def alike(met, size_a, size_b):
    return met * THRESHOLD[1] >= (size_a + size_b - met) * THRESHOLD[0]


def _links(nodes: list[bytes], bags: list[tuple[np.ndarray, np.ndarray]]) -> list[tuple[bytes, bytes]]:
    """(root, node): enough links to join what pairs at the threshold join; each lies in one component with its root."""
    if len(nodes) < 2:
        return []
    met, size = overlaps(bags), np.array([int(c.sum()) for _, c in bags], np.int64)
    return _spanning(nodes, alike(met, size[:, None], size))


def _spanning(nodes: list[bytes], near: np.ndarray) -> list[tuple[bytes, bytes]]:
    root = np.full(len(nodes), -1)
    for i in range(len(nodes)):
        if root[i] >= 0:
            continue
        root[i], edge = i, [i]
        while edge:
            new = np.flatnonzero(near[edge].any(axis=0) & (root < 0))
            root[new] = i
            edge = new.tolist()
    return [(nodes[r], node) for r, node in zip(root.tolist(), nodes) if nodes[r] != node]


def _part_links(nodes: list[bytes], bags: list[tuple[np.ndarray, np.ndarray]], new: int) -> tuple[list[tuple[bytes, bytes]], list[bytes]]:
    """Links of a part whose first text is the hub, and the texts that the hub does not link.

    With `new`, the first `new` texts are instead ones from outside the group's main class, which meet all of this part.
    """
    size = [int(c.sum()) for _, c in bags]
    if new:
        sizes = np.array(size, np.int64)
        near = np.zeros((len(nodes), len(nodes)), bool)
        near[:new] = alike(overlaps(bags)[:new], sizes[:new, None], sizes)
        return _spanning(nodes, near | near.T), []
    near = [alike(overlap(bags[0], b), size[0], n) for b, n in zip(bags, size)]
    links = [(nodes[0], node) for node, x in zip(nodes[1:], near[1:]) if x]
    far = [i for i, x in enumerate(near) if not x]
    if far:  # each component of what the hub does not link, with what it does link
        links += _links(nodes, bags)
    return links, [nodes[i] for i in far]


def _compared(dealt: DataFrame) -> DataFrame:
    """(a, b, far) from parts (hub, task, role, node, _text): links, and as (node, hub, true) what no hub links.

    Rows of role 0 lead a part: the hub, or, of role 1, texts of another part that are compared with it (role 2).
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, held, roles, nodes, bags = WordHashes(), None, [], [], []
        out: list[tuple[bytes, bytes, bool]] = []

        def close() -> None:
            if nodes:
                links, far = _part_links(nodes, bags, roles.count(1))
                out.extend((a, b, False) for a, b in links)
                out.extend((node, held[0], True) for node in far)

        def send() -> pa.RecordBatch:
            a, b, far = zip(*out)
            out.clear()
            return pa.record_batch([pa.array(a, pa.binary()), pa.array(b, pa.binary()), pa.array(far)], ["a", "b", "far"])

        for batch in batches:
            hub, task, role, node = (batch.column(i).to_pylist() for i in range(4))
            for i, key in enumerate(zip(hub, task)):
                if key != held:
                    close()
                    held, roles, nodes, bags = key, [], [], []
                    if len(out) > 10_000:
                        yield send()
                roles.append(role[i])
                nodes.append(node[i])
                bags.append(bag(batch.column(4)[i].as_py(), known))
        close()
        if out:
            yield send()

    dealt = dealt.select("hub", "task", "role", "node", "_text").repartition("hub", "task").sortWithinPartitions("hub", "task", "role", "node")
    return dealt.mapInArrow(tidied(run), "a binary, b binary, far boolean")


def _linked(groups: DataFrame, docs: DataFrame, firsts: DataFrame) -> DataFrame:
    """(a, b): links inside the groups (hub, node, size), from exact overlaps of whole texts.

    Only texts of the groups move, one for each node.
    """
    sizes = groups.groupBy("hub").agg(F.count("*").alias("_n"), F.sum("size").alias("_s"))
    cuts = durable(sizes.select("hub", "_n", F.ceil(F.greatest(F.col("_n") / PART_TEXTS, F.col("_s") / PART_SHINGLES)).cast("long").alias("parts")))
    part = F.pmod(F.xxhash64("node"), F.col("parts"))
    members = durable(lookup_left(groups.select("hub", "node"), cuts, ["hub"], "node").select("hub", "node", "parts", part.alias("part")))

    # one text of each node: the row of its first document
    need = durable(groups.groupBy("node").agg(F.count("*").alias("_n")).join(firsts, "node"))
    row = docs.select(node_of().alias("node"), "doc_id", "_text")
    texts = lookup_left(row, need, ["node"], "doc_id").where("_n is not null and doc_id <=> first").select("node", "_text").dropDuplicates(["node"])
    texts = stored(texts)

    own = members.where("hub <> node").select("hub", F.col("part").alias("task"), F.lit(2).alias("role"), "node")
    lead = cuts.select("hub", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("task"), F.lit(0).alias("role"), F.col("hub").alias("node"))
    first = durable(_compared(own.unionByName(lead).join(texts, "node")))
    links = first.where("not far").select("a", "b")
    far = durable(first.where("far").select(F.col("b").alias("hub"), F.col("a").alias("node")).join(cuts.where("parts > 1").select("hub"), "hub", "left_semi"))
    if far.isEmpty():
        return links
    # classes so far: links are needed only between different ones; the hub has met all
    labels = components(links)
    links = labels.toDF("a", "b")
    some = members.where("parts > 1 and hub <> node").join(far.select("hub").distinct(), "hub", "left_semi").join(labels, "node", "left")
    some = durable(some.select("hub", "node", "parts", "part", F.coalesce("label", "node").alias("label")))
    main = some.groupBy("hub", "label").agg(F.count("*").alias("_k")).groupBy("hub").agg(F.max(F.struct("_k", "label")).alias("_m"), F.sum("_k").alias("_n"))
    some = durable(lookup_left(some, durable(main.select("hub", F.col("_m.label").alias("main"), F.col("_m._k").alias("_k"), "_n")), ["hub"], "node"))
    outside = some.where("label <> main")
    if outside.isEmpty():
        return links
    # blocks of those outside the main class meet all parts
    some = some.withColumn("blocks", F.ceil((F.col("_n") - F.col("_k")) / PART_TEXTS).cast("long")).where("blocks > 0")
    block = F.pmod(F.xxhash64(F.lit("block"), "node"), F.col("blocks"))
    up_to = lambda c: F.sequence(F.lit(0).cast("long"), F.col(c) - 1)
    new = some.where("label <> main").select("hub", F.explode(F.transform(up_to("parts"), lambda p: block * F.col("parts") + p)).alias("task"), F.lit(1).alias("role"), "node")
    met = some.select("hub", F.explode(F.transform(up_to("blocks"), lambda b: b * F.col("parts") + F.col("part"))).alias("task"), F.lit(2).alias("role"), "node")
    second = _compared(new.unionByName(met).join(texts, "node"))
    return links.unionByName(second.select("a", "b"))


def components(edges: DataFrame) -> DataFrame:
    """(node, label) of each node of `edges` (a, b): the least node of its component, by contraction of the graph.

    In a step each node takes the least of itself and its neighbours, and edges are drawn between what was taken; edges
    inside a group vanish.  Labels are the takings of all steps, one after the other.
    """
    steps = []
    edges = durable(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    nodes = edges.select(F.col("a").alias("node")).union(edges.select(F.col("b").alias("node"))).distinct()
    while edges.count():
        both = edges.union(edges.select("b", "a")).toDF("node", "other")
        taken = durable(both.groupBy("node").agg(F.least("node", F.min("other")).alias("to"), F.count("*").alias("_n")))
        steps.append(taken)
        for side in ("a", "b"):
            edges = lookup_left(edges.withColumnRenamed(side, "node"), taken, ["node"], "b" if side == "a" else "a").drop("_n", "node").withColumnRenamed("to", side)
        edges = durable(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    labels = durable(nodes.withColumn("label", F.col("node")))
    for taken in steps:
        rows = labels.groupBy("label").agg(F.count("*").alias("_n"))
        names = durable(taken.select(F.col("node").alias("label"), "to").join(rows, "label"))
        labels = durable(lookup_left(labels, names, ["label"], "node").select("node", F.coalesce("to", "label").alias("label")))
    return labels


def near_duplicate_classes(docs: DataFrame, bands: int = BANDS, rows: int = BAND_ROWS) -> DataFrame:
    """doc_id, class_id, class_size of each row of `docs` (doc_id, text).

    Two documents are in one class when a chain of pairs of similarity 0.8 or more joins them; class_id is the least
    doc_id in it.  Texts are compared after lower-casing, by words.  A null text counts as empty; texts without words are
    one class, as are equal texts, whatever their ids.  A class whose ids are all null has a null class_id.
    """
    return _classes(docs, ["doc_id"], bands, rows).select("doc_id", "class_id", "class_size")


def one_of_each_class(docs: DataFrame, bands: int = BANDS, rows: int = BAND_ROWS) -> DataFrame:
    """`docs` with one row of each class of near duplicates: the one with the least doc_id, null ids last.

    It is decided by row, so ids may repeat, and of rows that are alike in all columns one stays.
    """
    keyed, keys = with_row_keys(docs)
    members = _classes(keyed, ["doc_id", *keys], bands, rows).where("class_size > 1")
    behind = F.when(F.col("doc_id") == F.col("class_id"), 0).otherwise(1)
    return one_of_each(keyed, keys, members.select(F.col("label").alias("group"), *keys, behind.alias("_behind")), [F.col("_behind")])


def _classes(docs: DataFrame, carry: list[str], bands: int, rows: int) -> DataFrame:
    """carry..., label, class_id, class_size of each row; a label names a class."""
    docs = docs.select(*carry, text_or_empty().alias("_text"))
    sketch = durable(_sketched(docs, carry, bands, rows))
    # copies are one node from here on
    nodes = durable(sketch.groupBy("node").agg(F.min("doc_id").alias("first"), F.count("*").alias("copies"), F.min("size").alias("size"), F.min("bands").alias("bands")))
    held = nodes.select("node", "size", F.explode("bands").alias("bucket"))
    hubs = durable(held.groupBy("bucket").agg(F.min("node").alias("hub"), F.count("*").alias("_n")).where("_n > 1"))
    groups = durable(lookup_left(held, hubs, ["bucket"], "node").where("hub is not null").select("hub", "node", "size").distinct())
    labels = components(_linked(groups, docs, nodes.select("node", "first")))
    label = durable(nodes.join(labels, "node", "left").select("node", "first", "copies", F.coalesce("label", "node").alias("label")))
    classes = durable(label.groupBy("label").agg(F.min("first").alias("class_id"), F.sum("copies").alias("class_size"), F.count("*").alias("_n")))
    named = durable(lookup_left(label, classes, ["label"], "node").select("node", "label", "class_id", "class_size", F.col("copies").alias("_n")))
    return lookup_left(sketch.select(*carry, "node"), named, ["node"], carry[-1]).select(*carry, "label", "class_id", "class_size")
