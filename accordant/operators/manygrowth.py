"""Link growth by bit masks: many small documents at once, and large ones by classes of clusters.

With doubled mentions a link vote depends on the two clusters alone: up if they share an entity of the component, down if the
component knows both and they do not, else none.  So a cluster is a mask of entities for each component, and a merge is their
union.  Results are those of `growth.sparse_growth`, for whole-numbered votes, weights and a threshold of 0 or more.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable

import numpy as np
from pyspark.sql import DataFrame

from . import wide
from .wide import Chunk, column

#: Documents are filled up to the next of these numbers of mentions; larger ones grow by classes.
SIZES = (4, 8, 12, 16, 24, 32, 48, 62)

#: Entries of the tables of scores that are held at once.
HELD = 1 << 19

#: Words of 62 entities of a component up to which clusters are masks in a large document.
WORDS = 4

KNOWN = np.uint64(1 << 63)
LOW = -(1 << 30)


class Sweep:
    """Link parts against a key at the thresholds 0, 1, ...: a partition is frozen at the first score not above its threshold."""

    def __init__(self, thetas: int) -> None:
        self.kept, self.merges = np.zeros(thetas + 1), np.zeros(thetas + 1)

    def freeze(self, low: np.ndarray, high: np.ndarray, kept: np.ndarray, merges: np.ndarray) -> None:
        """Thresholds from `low` up to `high`, the least score before, stop with what was kept and merged so far."""
        n = len(self.kept) - 1
        low, high = np.clip(low, 0, n), np.clip(high, 0, n)
        for total, x in ((self.kept, kept), (self.merges, merges)):
            x = np.where(low < high, x, 0)
            total += np.bincount(low, x, n + 1) - np.bincount(np.maximum(low, high), x, n + 1)


def whole(v) -> bool:
    """Whether the votes can grow by masks."""
    return v.sparse and all(float(x).is_integer() for x in (v.up, v.down, *v.weights.values()))


def grow(c: Chunk, systems: list[int], v, sweep: Sweep | None = None) -> np.ndarray:
    """The first row of the cluster that each row ends in, -1 for mentions that none of the systems knows."""
    leads = [c.lead[column(s)] for s in systems]
    weights = np.array([int(v.weight(s)) for s in systems])
    owner, n = np.full(len(c.doc), -1, np.int64), np.diff(c.start)
    for low, size in zip((0, *SIZES), SIZES):
        docs = np.flatnonzero((n > low) & (n <= size))
        step = max(1, HELD // (size * size))
        for at in range(0, len(docs), step):
            _grow_small(c, docs[at : at + step], size, leads, weights, v, owner, sweep)
    for d in np.flatnonzero(n > SIZES[-1]):
        rows = np.arange(c.start[d], c.start[d + 1])
        rows = rows[np.any([x[rows] >= 0 for x in leads], axis=0)]
        if not len(rows):
            continue
        place = np.full(len(c.doc), -1, np.int64)
        place[rows] = np.arange(len(rows))
        own, log = grow_large([np.where(x[rows] >= 0, place[x[rows]], -1) for x in leads], weights, v)
        owner[rows] = rows[own]
        if sweep:
            _swept(log, c.lead[wide.KEY][rows], sweep)
    return owner


def _masks(lead: np.ndarray, first: np.ndarray, valid: np.ndarray) -> np.ndarray:
    local = np.where(valid & (lead >= 0), lead - first, 0).astype(np.uint64)
    return np.where(valid & (lead >= 0), (np.uint64(1) << local) | KNOWN, np.uint64(0))


def _scores(inter: np.ndarray, weights: np.ndarray, v) -> np.ndarray:
    """Scores from what masks have in common, systems along axis 1."""
    if (weights == 1).all():
        return int(v.down) * (inter != 0).sum(1, dtype=np.int32) + int(v.up - v.down) * (inter > KNOWN).sum(1, dtype=np.int32)
    return np.einsum("dsi,s->di", int(v.down) * (inter != 0) + int(v.up - v.down) * (inter > KNOWN), weights).astype(np.int32)


def _grow_small(c: Chunk, docs: np.ndarray, size: int, leads: list[np.ndarray], weights: np.ndarray, v, owner: np.ndarray, sweep: Sweep | None) -> None:
    first = c.start[docs][:, None]
    place = np.arange(size)[None, :]
    valid = place < np.diff(c.start)[docs][:, None]
    rows = np.where(valid, first + place, 0)
    masks = np.stack([_masks(x[rows], first, valid) for x in leads], axis=1)
    alive = (masks != 0).any(1)
    table = np.zeros((len(docs), size, size), np.int32)
    for s, w in enumerate(weights):
        inter = masks[:, s, :, None] & masks[:, s, None, :]
        table += int(v.down * w) * (inter != 0) + int((v.up - v.down) * w) * (inter > KNOWN)
    table[:, np.arange(size), np.arange(size)] = LOW
    cluster = np.tile(np.arange(size), (len(docs), 1))
    going = np.arange(len(docs))
    least, kept, merges = np.full(len(docs), -LOW), np.zeros(len(docs)), 0
    keys = _masks(c.lead[wide.KEY][rows], first, valid) if sweep else None
    while len(going):
        at = table.reshape(len(going), -1).argmax(1)
        best = np.take_along_axis(table.reshape(len(going), -1), at[:, None], 1)[:, 0]
        go = best > v.theta
        if sweep:
            sweep.freeze(np.where(go, best, 0), least, kept, np.full(len(going), merges))
            least = np.minimum(least, best)
        if not go.all():
            going, table, masks, at = going[go], table[go], masks[go], at[go]
            if sweep:
                least, kept, keys = least[go], kept[go], keys[go]
            if not len(going):
                break
        a, b = at // size, at % size
        each, merges = np.arange(len(going)), merges + 1
        if sweep:
            kept = kept + np.bitwise_count(keys[each, a] & keys[each, b] & ~KNOWN)
            keys[each, a] |= keys[each, b]
        both = masks[each, :, a] | masks[each, :, b]
        masks[each, :, a], masks[each, :, b] = both, 0
        row = _scores(masks & both[:, :, None], weights, v)
        row[each, a] = LOW
        row[each, b] = LOW
        table[each, a, :] = row
        table[each, :, a] = row
        table[each, b, :] = LOW
        table[each, :, b] = LOW
        mine = cluster[going]
        cluster[going] = np.where(mine == b[:, None], a[:, None], mine)
    use = valid & alive
    owner[rows[use]] = (first + cluster)[use]


def _swept(log: list[tuple[int, int, int]], key: np.ndarray, sweep: Sweep) -> None:
    """What `Sweep` holds, from the merges of one document."""
    has = [{int(k)} if k >= 0 else set() for k in key]
    least, kept, low, high, ks, ms = -LOW, 0, [], [], [], []
    for merges, (a, b, score) in enumerate(log):
        low.append(score), high.append(least), ks.append(kept), ms.append(merges)
        least = min(least, score)
        kept += len(has[a] & has[b])
        has[a] |= has[b]
    low.append(0), high.append(least), ks.append(kept), ms.append(len(log))
    sweep.freeze(np.array(low), np.array(high), np.array(ks, float), np.array(ms, float))


class Classes:
    """Clusters of the same masks for every component; a slot is free again when its class is empty."""

    def __init__(self, leads: list[np.ndarray], weights: np.ndarray, v) -> None:
        n = len(leads[0])
        self.up, self.down = int(v.up), int(v.down)
        bits = []
        for lead in leads:
            known = lead >= 0
            size = np.bincount(lead[known], minlength=n)
            number = np.full(n, -1)
            number[size > 1] = np.arange((size > 1).sum())  # entities of one mention are shared by none
            bits.append(np.where(known, number[lead], -1))
        most = max(int(b.max(initial=-1)) + 1 for b in bits)
        self.words = max(1, -(-most // 62))
        if self.words > WORDS:
            return
        kind = next((k for k, room in ((np.uint8, 7), (np.uint16, 15)) if most <= room), np.uint64)  # narrow masks pass faster
        self.known = kind(1 << 8 * kind().itemsize - 1)
        self.votes = np.int8 if weights.sum() * max(self.up, self.up - self.down) < 128 else np.int64
        self.plus, self.minus = ((x * weights).astype(self.votes)[:, None] for x in (self.up - self.down, self.down))
        masks = np.zeros((n, len(leads), self.words), kind)
        for s, (lead, bit) in enumerate(zip(leads, bits)):
            rows = np.flatnonzero(bit >= 0)
            masks[rows, s, bit[rows] // 62] = kind(1) << (bit[rows] % 62).astype(kind)
            masks[lead >= 0, s, 0] |= self.known
        names, of = np.unique(masks.reshape(n, -1), axis=0, return_inverse=True)
        of = of.reshape(-1)
        self.masks = np.ascontiguousarray(names.reshape(len(names), len(leads), self.words).transpose(1, 2, 0))
        self.members: list[list[int]] = [[] for _ in names]
        for m, k in enumerate(of.tolist()):
            self.members[k].append(m)  # in order, so each list is a heap
        self.slot = {self.name(k): k for k in range(len(names))}
        self.free: list[int] = []
        self.count = np.array([len(x) for x in self.members])
        self.first = np.array([x[0] for x in self.members])
        self.top = np.array([self.row(k).max(initial=LOW) for k in range(len(names))])

    def name(self, k: int) -> bytes:
        return self.masks[:, :, k].tobytes()

    def row(self, k: int) -> np.ndarray:
        """Scores of a cluster of the class with one of each other class, and with another of its own."""
        inter = self.masks & self.masks[:, :, k : k + 1]
        shared, met = inter[:, 0] > self.known, inter[:, 0] >= self.known
        if self.words > 1:
            shared |= (inter[:, 1:] != 0).any(1)
        votes = self.plus * shared.view(np.int8) + self.minus * met.view(np.int8)
        out = votes.sum(0, dtype=self.votes).astype(np.int32)
        out[self.count == 0] = LOW
        if self.count[k] < 2:
            out[k] = LOW
        return out

    def least(self, theta: float) -> tuple[int, int, int, int, int] | None:
        """(class, cluster, class, cluster, score) of the least pair with the best score."""
        best = int(self.top.max(initial=LOW))
        if best <= theta:
            return None
        rows = np.flatnonzero(self.top == best)
        i = int(rows[self.first[rows].argmin()])
        others = np.flatnonzero(self.row(i) == best)
        partner = self.first[others]
        if self.count[i] > 1:
            partner = np.where(others == i, min(self.members[i][1:3]), partner)
        at = int(partner.argmin())
        return i, int(self.first[i]), int(others[at]), int(partner[at]), best

    def merge(self, i: int, a: int, j: int, b: int) -> None:
        mask = self.masks[:, :, i] | self.masks[:, :, j]
        gone = []
        for k in (i, j):
            heapq.heappop(self.members[k])
            self.count[k] -= 1
        for k in {i, j}:
            if self.count[k]:
                self.first[k] = self.members[k][0]
        k = self.slot.get(mask.tobytes())
        if k is None:
            k = self._slot(mask)
        heapq.heappush(self.members[k], a)
        self.count[k] += 1
        self.first[k] = self.members[k][0]
        mine = self.row(k)
        stale = np.zeros(len(self.top), bool)
        for g in {i, j} - {k}:
            if not self.count[g]:
                stale |= self.row(g) == self.top
                gone.append(g)
            elif self.count[g] == 1:
                stale[g] = True
        self.top = np.maximum(self.top, np.where(self.count > 0, mine, LOW))
        self.top[k] = mine.max()
        stale &= (self.top != mine) & (self.count > 0)
        stale[k] = False
        for g in gone:
            self.top[g] = LOW
            del self.slot[self.name(g)]
            self.free.append(g)
        for r in np.flatnonzero(stale):
            self.top[r] = self.row(r).max()

    def _slot(self, mask: np.ndarray) -> int:
        if self.free:
            k = self.free.pop()
        else:
            k, more = len(self.count), max(16, len(self.count) // 8)
            self.masks = np.concatenate([self.masks, np.zeros((*self.masks.shape[:2], more), self.masks.dtype)], axis=2)
            self.count, self.first = np.r_[self.count, np.zeros(more, np.int64)], np.r_[self.first, np.zeros(more, np.int64)]
            self.top = np.r_[self.top, np.full(more, LOW)]
            self.members += [[] for _ in range(more)]
            self.free = list(range(k + more - 1, k, -1))
        self.masks[:, :, k] = mask
        self.slot[mask.tobytes()] = k
        return k


def grow_large(leads: list[np.ndarray], weights: np.ndarray, v) -> tuple[np.ndarray, list[tuple[int, int, int]]]:
    """(cluster of each mention, merges) of one document, mentions counted from 0."""
    classes, log = Classes(leads, weights, v), []
    n = len(leads[0])
    if classes.words > WORDS:
        return _grow_sparse(leads, weights, v)
    parent = list(range(n))
    while (best := classes.least(v.theta)) is not None:
        i, a, j, b, score = best
        parent[b] = a
        log.append((a, b, score))
        classes.merge(i, a, j, b)
    for m in range(n):  # a cluster's name is less than those that it took
        parent[m] = parent[parent[m]]
    return np.array(parent), log


def _grow_sparse(leads: list[np.ndarray], weights: np.ndarray, v) -> tuple[np.ndarray, list[tuple[int, int, int]]]:
    from .growth import sparse_growth
    from dataclasses import replace

    systems = {s: {m: int(e) for m, e in enumerate(lead) if e >= 0} for s, lead in enumerate(leads)}
    owner, log = sparse_growth(systems, list(range(len(leads[0]))), replace(v, weights=dict(enumerate(map(int, weights)))))
    return np.array([owner[m] for m in range(len(leads[0]))]), [(a, b, int(x)) for _, a, b, x, _ in log if a is not None]


# --- over tables ---------------------------------------------------------------------------------------------------------


def ensemble_sums(rows: DataFrame, ensembles: dict[int, Iterable[int]], measures: tuple[str, ...], voting, thetas: dict[int, float] | None = None, beside: Iterable[int] = ()) -> DataFrame:
    """Sums of the measures of each ensemble, once grown, against the key of wide rows; of systems in `beside` as well.

    `voting` is that of all ensembles, or has one for each by number; `thetas` has the threshold of an ensemble where it is
    not that of its voting.  Votes that masks do not hold, as those of other measures, grow by `measuregrowth`.
    """
    from dataclasses import replace

    from . import measuregrowth

    groups = {g: sorted(ss) for g, ss in ensembles.items()}
    votings = {g: voting[g] if isinstance(voting, dict) else voting for g in groups}
    votings = {g: replace(v, theta=(thetas or {}).get(g, v.theta)) for g, v in votings.items()}
    grows = {g: grow if whole(v) else measuregrowth.grow if measuregrowth.covers(v) else None for g, v in votings.items()}
    if None in grows.values():
        raise ValueError("growth over many documents at once needs binary votes that are not stored, with up above 0 and down not")
    beside = sorted(beside)
    systems = sorted({s for ss in groups.values() for s in ss} | set(beside))

    def kernel(c: Chunk) -> list:
        key, number = c.lead[wide.KEY], c.number
        said = {s: c.lead[column(s)] for s in beside} | {g: grows[g](c, ss, votings[g]) for g, ss in groups.items()}
        return wide.sum_rows((s, wide.sums(key, r, number, measures), (r >= 0).sum()) for s, r in said.items())

    return wide.met(wide.by_documents(rows, [wide.KEY, *map(column, systems)], kernel, wide.SUMS))


def swept_sums(rows: DataFrame, ensembles: dict[int, Iterable[int]], thetas: dict[int, int], voting) -> DataFrame:
    """Link sums of each ensemble at the thresholds 0 to thetas - 1, as system 100 ensemble + threshold, by one growth each."""
    groups = {g: sorted(ss) for g, ss in ensembles.items()}
    if not whole(voting):
        raise ValueError("growth by masks needs binary link votes in whole numbers, doubled mentions, and a threshold of 0 or more")
    systems = sorted({s for ss in groups.values() for s in ss})

    def kernel(c: Chunk) -> list:
        key, out = c.lead[wide.KEY], []
        den = float((key >= 0).sum() - (key == np.arange(len(key))).sum())
        for g, ss in groups.items():
            sweep = Sweep(thetas[g])
            seen = (grow(c, ss, voting, sweep) >= 0).sum()
            for t, (kept, merges) in enumerate(zip(np.cumsum(sweep.kept), np.cumsum(sweep.merges)[:-1])):
                out.append((100 * g + t, {"link": (float(kept), den, float(kept), float(merges))}, seen))
        return wide.sum_rows(out)

    return wide.met(wide.by_documents(rows, [wide.KEY, *map(column, systems)], kernel, wide.SUMS))
