"""Wide rows: what the key and every component say of a mention in one row, and kernels over whole documents of such rows.

Narrow responses repeat a mention for each component, and pairs of components or several ensembles repeat it again; a wide
row crosses one exchange once, by document.  Kernels take some ten thousand rows of whole documents at a time, so their
steps are array operations over all these documents, and they return sums or rows of the result only.
"""

from __future__ import annotations

import itertools
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .assign import best_alignment

#: Rows that a kernel takes at once, if documents are no larger.
CHUNK = 30_000

#: The column of the key, beside those of components.
KEY = "k"

#: Parts of one that shares are counted in, as in `measures`.
SHARE = 1_000_000_000

#: Smaller side of a document's table of gains up to which subsets are enumerated for many documents at once.
SUBSETS = 8


#: What stands for a null id inside a kernel.
NONE = -(1 << 63)


def column(system: int) -> str:
    return f"s{system}"


def wide(resp: DataFrame, systems: Iterable[int], key: DataFrame | None = None) -> DataFrame:
    """(doc_id, mention_id, [k,] s1, s2, ...): the entity that each system, and the key, gives a mention; null if none."""
    rows = resp.select("doc_id", "mention_id", "system_id", "entity_id")
    if key is not None:
        rows = rows.unionByName(key.select("doc_id", "mention_id", F.lit(None).cast("int").alias("system_id"), "entity_id"))
    said = [F.max(F.when(F.col("system_id") == s, F.col("entity_id"))).alias(column(s)) for s in systems]
    if key is not None:
        said.insert(0, F.max(F.when(F.col("system_id").isNull(), F.col("entity_id"))).alias(KEY))
    return spread(rows).groupBy("doc_id", "mention_id").agg(*said)


def spread(rows: DataFrame) -> DataFrame:
    """Dealt by document to as many tasks as a shuffle has: kernels cost by what they do and not by bytes, so tasks that read
    little must not be put together again."""
    return rows.repartition(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), "doc_id")


def dealt(rows: DataFrame) -> DataFrame:
    """Documents whole and in order: `_at` is a row's place in its document.  A window asks for that, and so costs no second
    exchange where rows are dealt by document already."""
    return rows if "_at" in rows.columns else rows.withColumn("_at", F.row_number().over(Window.partitionBy("doc_id").orderBy("mention_id")))


@dataclass
class Chunk:
    """Rows of whole documents; `lead` has for each column the first row of the document with the same entity, -1 if none."""

    doc: np.ndarray
    mention: np.ndarray
    start: np.ndarray  # first row of each document, and the end
    lead: dict[str, np.ndarray]

    @property
    def number(self) -> np.ndarray:
        """The document of each row, counted from 0."""
        return np.repeat(np.arange(len(self.start) - 1), np.diff(self.start))


def lead_of(number: np.ndarray, entity: np.ndarray, known: np.ndarray) -> np.ndarray:
    out = np.full(len(number), -1, np.int64)
    rows = np.flatnonzero(known)
    if len(rows):
        d, e = number[rows], entity[rows]
        order = np.lexsort((e, d))
        d, e, rows = d[order], e[order], rows[order]
        new = np.r_[True, (d[1:] != d[:-1]) | (e[1:] != e[:-1])]
        out[rows] = rows[new][np.cumsum(new) - 1]
    return out


def _chunk(doc: np.ndarray, mention: np.ndarray, said: dict[str, tuple[np.ndarray, np.ndarray]]) -> Chunk:
    start = np.r_[0, np.flatnonzero(doc[1:] != doc[:-1]) + 1, len(doc)]
    number = np.repeat(np.arange(len(start) - 1), np.diff(start))
    return Chunk(doc, mention, start, {c: lead_of(number, e, k) for c, (e, k) in said.items()})


def chunks(batches: Iterable[pa.RecordBatch], columns: list[str]) -> Iterator[Chunk]:
    held: list[list[np.ndarray]] = []
    least = CHUNK
    for batch in batches:
        if not batch.num_rows:
            continue
        arrays = [batch.column(c).fill_null(NONE).to_numpy() for c in ("doc_id", "mention_id")]
        for c in columns:
            values = batch.column(c)
            arrays += [values.fill_null(0).to_numpy(zero_copy_only=False), values.is_valid().to_numpy(zero_copy_only=False)]
        held.append(arrays)
        if sum(len(a[0]) for a in held) >= least:
            whole = [np.concatenate(x) for x in zip(*held)]
            new = np.flatnonzero(whole[0][1:] != whole[0][:-1])
            if not len(new):  # one document so far
                held, least = [whole], 2 * len(whole[0])
                continue
            cut, least = int(new[-1]) + 1, CHUNK
            held = [[x[cut:] for x in whole]]
            yield _of([x[:cut] for x in whole], columns)
    if held:
        yield _of([np.concatenate(x) for x in zip(*held)], columns)


def _of(whole: list[np.ndarray], columns: list[str]) -> Chunk:
    return _chunk(whole[0], whole[1], {c: (whole[2 + 2 * i], whole[3 + 2 * i]) for i, c in enumerate(columns)})


def by_documents(rows: DataFrame, columns: list[str], kernel: Callable[[Chunk], list], schema: str) -> DataFrame:
    """`kernel` over whole documents of wide rows; it returns the columns of `schema`."""
    from .grouped import pa_schema

    target = pa_schema(rows, schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk in chunks(batches, columns):
            out = kernel(chunk)
            if len(out[0]):
                yield pa.record_batch([pa.array(c, f.type) for c, f in zip(out, target)], schema=target)

    return dealt(rows).select("doc_id", "mention_id", *columns, "_at").mapInArrow(run, schema)


# --- measures ----------------------------------------------------------------------------------------------------------


def cells_of(k: np.ndarray, r: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(lead in k, lead in r, mentions) of each cell that both sides know."""
    both = (k >= 0) & (r >= 0)
    size = len(k) + 1
    code = np.sort(k[both] * size + r[both])
    first = np.flatnonzero(np.r_[True, code[1:] != code[:-1]]) if len(code) else np.zeros(0, np.int64)
    n = np.diff(np.r_[first, len(code)])
    return code[first] // size, code[first] % size, n


def sums(k: np.ndarray, r: np.ndarray, number: np.ndarray, measures: Iterable[str]) -> dict[str, tuple[float, float, float, float]]:
    """By measure the sums of r_num, r_den, p_num and p_den over the documents of two partitions given by their leads."""
    a, b, n = cells_of(k, r)
    row = np.arange(len(k))
    n_k, n_r, d_k, d_r = (k >= 0).sum(), (r >= 0).sum(), (k == row).sum(), (r == row).sum()
    out = {}
    if "link" in measures:
        kept = float((n - 1).sum())
        out["link"] = (kept, float(n_k - d_k), kept, float(n_r - d_r))
    if "b3" not in measures and "ceafe" not in measures:
        return out
    ks, rs = (np.bincount(x[x >= 0], minlength=len(k)) for x in (k, r))
    if "b3" in measures:
        num = [(n * n // s).sum() + (n * n % s * SHARE // s).sum() / SHARE for s in (ks[a], rs[b])]
        out["b3"] = (float(num[0]), float(n_k), float(num[1]), float(n_r))
    if "ceafe" in measures:
        phi = alignment(number[a], a, b, 2 * n / (ks[a] + rs[b]))
        out["ceafe"] = (phi, float(d_k), phi, float(d_r))
    return out


def _ranks(doc: np.ndarray, lead: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The place of each lead among those of its document, and how many there are, by document."""
    names, at = np.unique(lead, return_inverse=True)
    of = np.zeros(len(names), np.int64)
    of[at] = doc
    first = np.r_[True, of[1:] != of[:-1]]  # leads of a document are next to each other
    begin = np.flatnonzero(first)[np.cumsum(first) - 1]
    return (np.arange(len(names)) - begin)[at], np.bincount(of, minlength=doc.max() + 1)


def alignment(doc: np.ndarray, a: np.ndarray, b: np.ndarray, gain: np.ndarray) -> float:
    """The sum over documents of the best one-to-one alignment of their cells (lead, lead, gain)."""
    if not len(doc):
        return 0.0
    # a cell that is alone in its row and column is taken; stars give their best cell
    deg_a, deg_b = np.bincount(a), np.bincount(b)
    far_a = np.zeros(len(deg_a), np.int64)
    np.maximum.at(far_a, a, deg_b[b])
    far_b = np.zeros(len(deg_b), np.int64)
    np.maximum.at(far_b, b, deg_a[a])
    star_a, star_b = far_a[a] == 1, far_b[b] == 1
    total = 0.0
    for star, name in ((star_a, a), (star_b & ~star_a, b)):
        if star.any():
            best = np.zeros(name.max() + 1)
            np.maximum.at(best, name[star], gain[star])
            total += float(best.sum())
    rest = ~(star_a | star_b)
    if not rest.any():
        return total
    _, doc = np.unique(doc[rest], return_inverse=True)
    a, b, gain = a[rest], b[rest], gain[rest]
    (i, n_a), (j, n_b) = _ranks(doc, a), _ranks(doc, b)
    turn = n_a > n_b
    i, j = np.where(turn[doc], j, i), np.where(turn[doc], i, j)
    rows, cols = np.minimum(n_a, n_b), np.maximum(n_a, n_b)
    for k in range(1, SUBSETS + 1):
        of = np.flatnonzero(rows == k)
        if len(of):
            total += _by_subsets(of, doc, i, j, gain, k, cols)
    for d in np.flatnonzero(rows > SUBSETS):
        at = np.flatnonzero(doc == d)
        total += best_alignment({(int(i[x]), int(j[x])): float(gain[x]) for x in at})
    return total


def _by_subsets(of: np.ndarray, doc: np.ndarray, i: np.ndarray, j: np.ndarray, gain: np.ndarray, k: int, cols: np.ndarray) -> float:
    """Columns one by one; the best sum for each set of rows used, for all documents at once."""
    place = np.full(len(cols), -1)
    place[of] = np.arange(len(of))
    mine = place[doc] >= 0
    table = np.zeros((cols[of].max(), k, len(of)))
    table[j[mine], i[mine], place[doc[mine]]] = gain[mine]
    best = np.zeros((1 << k, len(of)))
    without = [np.flatnonzero(~np.arange(1 << k) >> x & 1) for x in range(k)]
    for column_gain in table:
        new = best.copy()
        for x in range(k):
            if column_gain[x].any():
                used = without[x] | 1 << x
                new[used] = np.maximum(new[used], best[without[x]] + column_gain[x])
        best = new
    return float(best.max(0).sum())


#: Pairs of mentions that are met at once.
MET = 1 << 21


def joined(c: Chunk, names: list[str], share: float) -> np.ndarray:
    """The first row of the part that each row lies in, -1 if no system knows it; parts hang together by pairs of mentions that
    at least `share` of the systems that know both hold together."""
    leads = np.stack([c.lead[x] for x in names])
    out = np.where((leads >= 0).any(0), np.arange(len(c.doc)), -1)
    n = np.diff(c.start)
    for size in np.unique(n[n > 1]):
        docs = np.flatnonzero(n == size)
        step = max(1, MET // (size * size))
        for at in range(0, len(docs), step):
            rows = c.start[docs[at : at + step]][:, None] + np.arange(size)
            said = leads[:, rows]  # system, document, mention
            part = np.tile(np.arange(size), (len(rows), 1))
            while True:
                least, high = part.copy(), max(1, MET // (size * len(rows)))
                for i in range(0, size, high):  # blocks of mentions against all
                    near = _near(said, i, min(i + high, size), share)
                    least[:, i : i + high] = np.minimum(part[:, i : i + high], np.where(near, part[:, None, :], size).min(2))
                least = np.take_along_axis(least, least, 1)
                if (least == part).all():
                    break
                part = least
            known = out[rows] >= 0
            out[rows[known]] = np.take_along_axis(rows, part, 1)[known]
    return out


def _near(said: np.ndarray, low: int, high: int, share: float) -> np.ndarray:
    a = said[:, :, low:high, None]
    know, together = np.zeros((said.shape[1], high - low, said.shape[2]), np.int16), 0
    for x, y in zip(a, said[:, :, None, :]):
        both = (x >= 0) & (y >= 0)
        know += both
        together = together + (both & (x == y)).astype(np.int16)
    return (together > 0) & (together >= share * know)


#: A row: a system or ensemble or pair, sums of the parts of one measure, and the mentions that it knows.
SUMS = "system_id int, measure string, r_num double, r_den double, p_num double, p_den double, seen bigint"


def sum_rows(named: Iterable[tuple[int, dict[str, tuple], int]]) -> list[list]:
    rows = [(s, m, *parts, int(seen)) for s, by, seen in named for m, parts in by.items()]
    return [list(c) for c in zip(*rows)] if rows else [[]]


def met(sums_: DataFrame) -> DataFrame:
    """Sums of the whole corpus, of systems that know any mention."""
    total = sums_.groupBy("system_id", "measure").agg(*(F.sum(c).alias(c) for c in ("r_num", "r_den", "p_num", "p_den", "seen")))
    return total.where("seen > 0")


def pair_sums(rows: DataFrame, systems: list[int], measures: tuple[str, ...]) -> DataFrame:
    """Sums of every two systems, one as the key of the other, by the number of the pair."""
    names = [column(s) for s in systems]
    pairs = list(itertools.combinations(names, 2))

    def kernel(c: Chunk) -> list:
        number = c.number
        return sum_rows((n, sums(c.lead[a], c.lead[b], number, measures), ((c.lead[a] >= 0) | (c.lead[b] >= 0)).sum()) for n, (a, b) in enumerate(pairs))

    return met(by_documents(rows, names, kernel, SUMS))
