"""How many pairs the link kernels score, told from the merges of one growth.

Stored votes, the stop and the sparse kernel change what is scored and never what is merged, so each count follows from the
merges and their scores; tests hold them against kernels that count one by one.
"""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import manygrowth
from .wide import Chunk, by_documents, column

OPTIONS = ("plain", "stop", "memo", "memo and stop", "sparse")


def counts(leads: list[np.ndarray], weights: np.ndarray, v) -> tuple[list[int], int]:
    """(pairs scored by each of OPTIONS, merges) of one document, mentions counted from 0."""
    _, log = manygrowth.grow_large(leads, weights, v)
    n = len(leads[0])
    ceiling = v.up * sum(int(w) for w, lead in zip(weights, leads) if (lead >= 0).any())
    alive, changed, scanned = np.ones(n, bool), np.zeros(n, np.int64), np.full(n, -1)
    masks, sparse = _masks(leads)
    sparse = [sparse]
    out = np.zeros(4, np.int64)
    for step, (a, b, score) in enumerate([*log, (None, None, None)]):
        left = int(alive.sum())
        pairs = left * (left - 1) // 2
        stop = a is not None and score >= ceiling
        upto = pairs
        if stop:  # pairs up to this one
            i = int(alive[:a].sum())
            upto = i * (left - 1) - i * (i - 1) // 2 + int(alive[a + 1 : b + 1].sum())
        out += (pairs, upto, left - 1 if step else pairs, _unknown(alive, changed, scanned, step, a if stop else None, b))
        if a is None:
            break
        alive[b] = False
        changed[a] = step + 1
        masks[:, a] |= masks[:, b]
        near = (masks & masks[:, a, None] != 0).any(axis=(0, 2)) & alive
        sparse.append(int(near.sum()) - int(near[a]))
    return [*map(int, out), sum(sparse)], len(log)


def _unknown(alive: np.ndarray, changed: np.ndarray, scanned: np.ndarray, step: int, a: int | None, b: int | None) -> int:
    """Pairs without a stored vote in a scan that ends with (a, b), or with the last pair.

    A row is stored as of its last full scan: what is scored of the row that a scan ends in goes with the merge.
    """
    rows = np.flatnonzero(alive if a is None else alive[:a])
    fresh = (scanned[rows] == step - 1) & (changed[rows] < step)
    total = int((rows[fresh] < np.flatnonzero(changed == step).max(initial=-1)).sum()) if step else 0
    for i in rows[~fresh]:
        total += _row(alive, changed, scanned, i, len(alive))
    if a is not None:
        total += _row(alive, changed, scanned, a, b + 1)
    scanned[rows] = step
    return total


def _row(alive: np.ndarray, changed: np.ndarray, scanned: np.ndarray, i: int, end: int) -> int:
    """Pairs of a row without a stored vote: those in which a side was new after the last full scan."""
    others = alive[i + 1 : end]
    return int((others & (changed[i + 1 : end] > scanned[i])).sum()) if changed[i] <= scanned[i] else int(others.sum())


def _masks(leads: list[np.ndarray]) -> tuple[np.ndarray, int]:
    """Entities of several mentions as bits (system, mention, word), and how many pairs of mentions share one."""
    n, bits = len(leads[0]), []
    for lead in leads:
        size = np.bincount(lead[lead >= 0], minlength=n)
        number = np.where(size > 1, np.cumsum(size > 1) - 1, -1)
        bits.append(np.where(lead >= 0, number[lead], -1))
    masks = np.zeros((len(leads), n, max(int(b.max(initial=0)) for b in bits) // 64 + 1), np.uint64)
    for mask, bit in zip(masks, bits):
        rows = np.flatnonzero(bit >= 0)
        mask[rows, bit[rows] // 64] = np.uint64(1) << (bit[rows] % 64).astype(np.uint64)
    kinds, many = np.unique(masks.transpose(1, 0, 2).reshape(n, -1), axis=0, return_counts=True)
    pairs = 0
    for kind, m in zip(kinds, many):
        near = (kinds & kind != 0).any(1)
        pairs += int(m) * (int(many[near].sum()) - int(kind.any()))
    return masks, pairs // 2


def count_runs(rows: DataFrame, systems: Iterable[int], voting) -> DataFrame:
    """(option, runs, merges) over the corpus, from wide rows."""
    systems = sorted(systems)
    if not manygrowth.whole(voting):
        raise ValueError("runs are told for binary link votes in whole numbers, doubled mentions, and a threshold of 0 or more")
    weights = np.array([int(voting.weight(s)) for s in systems])

    def kernel(c: Chunk) -> list:
        runs, merges = np.zeros(len(OPTIONS), np.int64), 0
        for low, high in zip(c.start[:-1], c.start[1:]):
            leads = [c.lead[column(s)][low:high] for s in systems]
            known = np.flatnonzero(np.any([x >= 0 for x in leads], axis=0))
            if len(known):
                place = np.full(high - low, -1)
                place[known] = np.arange(len(known))
                more, m = counts([np.where(x[known] >= 0, place[np.maximum(x[known] - low, 0)], -1) for x in leads], weights, voting)
                runs, merges = runs + more, merges + m
        return [list(OPTIONS), runs.tolist(), [merges] * len(OPTIONS)]

    found = by_documents(rows, [column(s) for s in systems], kernel, "option string, runs bigint, merges bigint")
    return found.groupBy("option").agg(F.sum("runs").alias("runs"), F.sum("merges").alias("merges"))
