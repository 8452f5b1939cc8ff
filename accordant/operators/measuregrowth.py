"""Growth by any measure over many small documents at once, with the results of `growth.class_growth`.

A merge changes the link and B-cubed parts by products of the two clusters' cells, so these are tables of pairs, renewed in the
row of the merged cluster only.  The alignment has to be solved anew for each pair; but a vote asks for the sign of a change
only, and the best alignment now bounds that of every merge: its prices from above, its own pairs from below.  Where the two
bounds give different votes, and the pair could win by the better one, the alignment is solved; results are exact.
"""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np
from pyspark.sql import DataFrame

from .wide import Chunk, by_documents, column

#: Documents are filled up to the next of these numbers of mentions; larger ones grow one by one.
SIZES = (4, 6, 8, 10, 12, 14, 16, 20, 24, 32)

#: Entities of several mentions of a component up to which alignments are tables of subsets.
SHARED = 6

#: Entries of a table of pairs that are held at once.
HELD = 1 << 16

#: Alignments that are solved at once.
SOLVED = 1 << 13

LOW = -1e30
EPS = 1e-12


def covers(v) -> bool:
    """Whether votes are those of the plain greedy, with a sign that counts for what it is."""
    stored = v.memo and not (v.measure == "link" and v.view == "twin")
    return v.granularity == "binary" and v.represented == "any" and not v.approx and not stored and v.up > 0 >= v.down and all(w >= 0 for w in v.weights.values())


def grow(c: Chunk, systems: list[int], v) -> np.ndarray:
    """The first row of the cluster that each row ends in, -1 for mentions that none of the systems knows."""
    leads = np.stack([c.lead[column(s)] for s in systems])
    owner = np.where((leads >= 0).any(0), np.arange(len(c.doc)), -1)
    n, number = np.diff(c.start), c.number
    slots, single, many = np.full(leads.shape, -1), np.zeros(leads.shape, bool), np.zeros(len(n), np.int64)
    for lead, slot, alone in zip(leads, slots, single):
        known = lead >= 0
        size = np.bincount(lead[known], minlength=len(lead))
        run = np.r_[0, np.cumsum(size > 1)]
        before = run[c.start]
        many = np.maximum(many, np.diff(before))
        shared = known & (size[lead] > 1)
        slot[shared] = run[lead[shared]] - before[number[shared]]
        alone[:] = known & ~shared
    slow = n > SIZES[-1]
    if v.measure in ("ceafe", "avg3"):
        slow |= many > SHARED
    weights = [v.weight(s) for s in systems]
    for low, size in zip((0, *SIZES), SIZES):
        docs = np.flatnonzero((n > low) & (n <= size) & ~slow)
        step = max(1, HELD // (len(systems) * size * size // 2))
        for at in range(0, len(docs), step):
            _Documents(c, docs[at : at + step], size, leads, slots, single, int(many[docs[at : at + step]].max()), weights, v).grow(owner)
    for d in np.flatnonzero(slow):
        _grow_one(np.arange(c.start[d], c.start[d + 1]), systems, leads, v, owner)
    return owner


def _grow_one(rows: np.ndarray, systems: list[int], leads: np.ndarray, v, owner: np.ndarray) -> None:
    from dataclasses import replace

    from .growth import class_growth

    said = {s: {int(m): int(lead[m]) for m in rows if lead[m] >= 0} for s, lead in zip(systems, leads)}
    mentions = [int(m) for m in rows if owner[m] >= 0]
    grown, _ = class_growth({s: e for s, e in said.items() if e}, mentions, replace(v, memo=False))
    for m, o in grown.items():
        owner[m] = o


def _subsets(w: np.ndarray, keep: bool = False) -> list[np.ndarray]:
    """Best sums by the set of entities that may be used, `w` is (entity, item, cluster): after each cluster, or the last alone."""
    n_e, items, n = w.shape
    best = np.zeros((2,) * n_e + (items,))
    out = [best.reshape(1 << n_e, items)]
    for i in range(n):
        new = None
        for e in range(n_e):
            gain = w[e, :, i]
            if gain.any():
                if new is None:
                    new = best.copy()
                used, free = (slice(None),) * e + (1,), (slice(None),) * e + (0,)
                np.maximum(new[used], best[free] + gain, out=new[used])
        best = best if new is None else new
        if keep:
            out.append(out[-1] if new is None else best.reshape(1 << n_e, items))
    return out if keep else [best.reshape(1 << n_e, items)]


def _matched(w: np.ndarray, tables: list[np.ndarray]) -> np.ndarray:
    """(item, cluster): the entity of each cluster in a best alignment, -1 if none."""
    n_e, items, n = w.shape
    mate = np.full((items, n), -1, np.int8)
    left = np.full(items, (1 << n_e) - 1)
    for i in range(n - 1, -1, -1):
        if tables[i] is tables[i + 1]:
            continue
        at = np.arange(items)
        now = tables[i + 1][left, at]
        at = np.flatnonzero(now > tables[i][left, at])
        for e in range(n_e):
            if not len(at):
                break
            bit = 1 << n_e - 1 - e
            mine = left[at]
            hit = (mine & bit > 0) & (tables[i][mine & ~bit, at] + w[e, at, i] == now[at])
            mate[at[hit], i] = e
            left[at[hit]] -= bit
            at = at[~hit]
    return mate


class _Documents:
    """Documents of up to `n` mentions.  Axes: (entity,) system, document, cluster or pair; a last pair stands for none."""

    BY_DOCUMENT = ("size", "alive", "seen", "ok", "all_r", "n_r", "more_r", "more_n", "cluster", "docs")
    BY_SYSTEM = ("alone", "known", "kept", "links", "recall", "precision", "all_k", "n_k", "squares", "shares", "own", "both", "shared", "d_recall", "d_precision", "least", "d_least", "base")
    BY_ENTITY = ("cells", "of", "inverse", "gain", "gains")

    def __init__(self, c: Chunk, docs: np.ndarray, n: int, leads: np.ndarray, slots: np.ndarray, single: np.ndarray, entities: int, weights: list[float], v) -> None:
        self.v, self.n, self.weights = v, n, weights
        self.has = {m: v.measure in (m, "avg3") for m in ("link", "b3", "ceafe")}
        self.first, place = c.start[docs][:, None], np.arange(n)
        valid = place < np.diff(c.start)[docs][:, None]
        self.rows = np.where(valid, self.first + place, 0)
        self.docs = np.arange(len(docs))
        self.known = (leads[:, self.rows] >= 0) & valid
        self.alive = self.known.any(0)
        self.use = self.alive.copy()
        self.cells = (np.where(valid, slots[:, self.rows], -1) == np.arange(max(1, entities))[:, None, None, None]).astype(float)
        self.alone = (single[:, self.rows] & valid).astype(float)
        self.of = self.cells.sum(-1)
        self.inverse = np.where(self.of > 0, 1 / np.maximum(self.of, 1), 0)
        fold, mentions, alone = 2 if v.view == "twin" else 1, self.alive.sum(1).astype(float), self.alone.sum(-1)
        dummies = mentions if v.view == "pad" else np.zeros(len(docs))
        self.kept = (fold - 1.0) * self.known.sum(-1) + dummies
        self.links = (fold * self.of - (self.of > 0)).sum(0) + (fold - 1) * (alone + mentions) + 2 * dummies
        if v.view == "strip":  # single mentions are seen by neither side
            self.alone[:], alone = 0, 0
        self.all_k, self.n_k = self.of.sum(0) + alone + 2 * dummies, (self.of > 0).sum(0) + alone + dummies
        self.size, self.seen = self.alive.astype(float), np.zeros(self.alive.shape)
        a, b = np.triu_indices(n, 1)
        self.a, self.b = np.r_[a, 0], np.r_[b, 0]
        self.place = np.full((n, n), len(a))
        self.place[a, b] = self.place[b, a] = np.arange(len(a))
        self.ok = self.alive[:, self.a] & self.alive[:, self.b]
        self.ok[:, -1] = False
        self.cluster = np.tile(place, (len(docs), 1))
        lone, pairs = self.known.shape, (len(leads), len(docs), len(a) + 1)
        for name in ("squares", "shares", "own", "least"):
            setattr(self, name, np.zeros(lone))
        for name in ("both", "shared", "d_recall", "d_precision", "d_least"):
            setattr(self, name, np.zeros(pairs, bool if name == "both" else float))
        self.more_r, self.more_n = np.zeros(pairs[1:]), np.zeros(pairs[1:])
        self.gain = np.zeros(self.cells.shape)
        self.gains = np.zeros((len(self.cells), *(pairs if self.has["ceafe"] else (1, len(docs), 1))))
        for i in range(n):
            self._single(np.full(len(docs), i))
        for i in range(n):
            self._pairs(np.full(len(docs), i))
        self.recall, self.precision = (self.shares * self.seen).sum(-1) + 2 * dummies, self.own.sum(-1) + 2 * dummies
        self.all_r, self.n_r = (self.size * self.seen).sum(-1) + 2 * dummies, self.seen.sum(-1) + dummies
        self.base = np.tile(dummies, (len(leads), 1))

    def _single(self, at: np.ndarray) -> None:
        """What clusters `at`, one a document, are by themselves."""
        d = np.arange(len(at))
        cells, alone, size = self.cells[:, :, d, at], self.alone[:, d, at], self.size[d, at]
        self.seen[d, at] = seen = (size > (1 if self.v.view == "strip" else 0)).astype(float)
        self.squares[:, d, at] = squares = (cells * cells).sum(0) + alone
        self.shares[:, d, at] = (cells * cells * self.inverse).sum(0) + alone
        self.own[:, d, at] = seen * squares / np.maximum(size, 1)
        if self.has["ceafe"]:  # entities of one mention meet no other cluster, so all that they give is a least gain
            self.least[:, d, at] = least = np.where(alone > 0, 2 / (size + 1), 0) * seen
            self.gain[:, :, d, at] = np.maximum(2 * cells / np.maximum(size + self.of, 1) - least, 0) * seen

    def _pairs(self, at: np.ndarray) -> None:
        """What merges of clusters `at` with each other change."""
        d = np.arange(len(at))
        rows = (slice(None), d[:, None], self.place[at])
        mine = self.cells[:, :, d, at][..., None]
        products = self.cells * mine
        size = np.maximum(self.size + self.size[d, at][:, None], 1)
        self.both[rows] = self.known & self.known[:, d, at][..., None]
        self.shared[rows] = (products > 0).sum(0)
        seen = self.seen[d, at][:, None]
        self.more_r[rows[1:]] = size - self.seen * self.size - seen * self.size[d, at][:, None]
        self.more_n[rows[1:]] = 1 - self.seen - seen
        if self.has["b3"]:
            self.d_recall[rows] = self.shares * (1 - self.seen) + self.shares[:, d, at][..., None] * (1 - seen) + 2 * (products * self.inverse[..., None]).sum(0)
            self.d_precision[rows] = (self.squares + self.squares[:, d, at][..., None] + 2 * products.sum(0)) / size - self.own - self.own[:, d, at][..., None]
        if self.has["ceafe"]:
            least = np.where(self.alone + self.alone[:, d, at][..., None] > 0, 2 / (size + 1), 0)
            self.d_least[rows] = least - self.least - self.least[:, d, at][..., None]
            self.gains[(slice(None), *rows)] = np.maximum(2 * (self.cells + mine) / (size + self.of[..., None]) - least, 0)

    def _vote(self, change: np.ndarray) -> np.ndarray:
        return np.where(change > EPS, float(self.v.up), np.where(change < -EPS, float(self.v.down), 0.0))

    def _score(self, votes: np.ndarray) -> np.ndarray:
        total = np.zeros(votes.shape[1:])
        for w, x in zip(self.weights, votes):
            total += w * x
        return np.where(self.ok, total, LOW)

    def _plain(self) -> np.ndarray:
        """The change of F, or of the sum of several, without the alignment."""
        out = np.zeros(self.both.shape)
        if self.has["link"]:
            links, kept = self.links[..., None], self.kept[..., None]
            out += 2 * (kept + self.shared) / (links + 1) - np.where(links > 0, 2 * kept / np.maximum(links, 1), 0)
        if self.has["b3"]:
            out += self._b3(self.all_r[:, None] + self.more_r, self.recall[..., None] + self.d_recall, self.precision[..., None] + self.d_precision)
            out -= self._b3(self.all_r[:, None], self.recall[..., None], self.precision[..., None])
        return out

    def _b3(self, all_r: np.ndarray, recall: np.ndarray, precision: np.ndarray) -> np.ndarray:
        r, p = recall / np.maximum(self.all_k, 1)[..., None], precision / np.maximum(all_r, 1)
        return np.where((self.all_k > 0)[..., None] & (all_r > 0) & (p + r > 0), 2 * p * r / np.where(p + r > 0, p + r, 1), 0)

    def _scores(self) -> np.ndarray:
        if self.v.measure == "link":  # exact, in whole numbers
            return self._score(np.where(self.both, self._vote(self.shared * self.links[..., None] - self.kept[..., None]), 0))
        change = self._plain()
        if not self.has["ceafe"]:
            return self._score(np.where(self.both, self._vote(change / sum(self.has.values())), 0))
        n_e, n_s, n_d, n = self.gain.shape
        flat = self.gain.reshape(n_e, n_s * n_d, n)
        tables = _subsets(flat, keep=True)
        mate = _matched(flat, tables).reshape(n_s, n_d, n)
        full, table = (1 << n_e) - 1, tables[-1].reshape(-1, n_s, n_d)
        best = table[full]
        price = np.stack([best - table[full - (1 << n_e - 1 - e)] for e in range(n_e)])
        worth = np.maximum((self.gain - price[..., None]).max(0), 0)
        above = np.maximum((self.gains - price[..., None]).max(0), 0) - worth[..., self.a] - worth[..., self.b]
        below = self._below(mate)
        phi = self.base + self.least.sum(-1) + best
        before = (self.n_k + self.n_r)[..., None]
        after = before + self.more_n
        scale = 2 / np.maximum(after, 1)
        change += np.where(after > 0, scale * (phi[..., None] + self.d_least), 0) - np.where(before > 0, 2 * phi[..., None] / np.maximum(before, 1), 0)
        of = sum(self.has.values())
        low, high = (np.where(self.both, self._vote((change + scale * x) / of), 0) for x in (below, above))
        score, hope = self._score(low), self._score(high)
        sure = score.argmax(1)[:, None]
        most = np.take_along_axis(score, sure, 1)
        earlier = np.arange(score.shape[1]) < sure
        open_ = (hope > score) & (hope > self.v.theta) & ((hope > most) | (hope == most) & earlier)
        s, d, p = np.nonzero(open_ & (low != high))
        for at in range(0, len(s), SOLVED):
            i, j, k = (x[at : at + SOLVED] for x in (s, d, p))
            item, w = np.arange(len(i)), self.gain[:, i, j]
            w[:, item, self.a[k]] = self.gains[:, i, j, k]
            w[:, item, self.b[k]] = 0
            exact = _subsets(w)[0][full] - best[i, j]
            low[i, j, k] = self._vote((change[i, j, k] + scale[i, j, k] * exact) / of)
        return self._score(low) if len(s) else score

    def _below(self, mate: np.ndarray) -> np.ndarray:
        """What the alignment changes at least: others keep their mates, the merged cluster takes one of its two's or a free
        entity, and a mate that it gives up goes to a cluster without one."""
        alike = mate == np.arange(len(self.gain), dtype=np.int8)[:, None, None, None]
        value = (self.gain * alike).sum(0)
        spare = np.where(mate < 0, self.gain, 0).max(-1)
        spare = (spare[..., None] * alike).sum(0)
        first, second = mate[..., self.a], mate[..., self.b]
        both = (first >= 0) & (second >= 0)
        with_first, with_second = np.where(both, spare[..., self.b], 0), np.where(both, spare[..., self.a], 0)
        out = np.zeros(first.shape)
        for e, (gains, free) in enumerate(zip(self.gains, ~alike.any(-1))):
            np.maximum(out, gains + with_first, out=out, where=first == e)
            np.maximum(out, gains + with_second, out=out, where=second == e)
            if free.any():
                np.maximum(out, gains, out=out, where=free[..., None])
        return out - value[..., self.a] - value[..., self.b]

    def _take(self, go: np.ndarray) -> None:
        for names, axis in ((self.BY_DOCUMENT, 0), (self.BY_SYSTEM, 1), (self.BY_ENTITY, 2)):
            for name in names:
                setattr(self, name, np.compress(go, getattr(self, name), axis=axis))

    def grow(self, owner: np.ndarray) -> None:
        out = self.cluster.copy()
        while len(self.docs):
            score = self._scores()
            p = score.argmax(1)
            go = score[np.arange(len(p)), p] > max(self.v.theta, LOW)
            if not go.all():
                out[self.docs[~go]] = self.cluster[~go]
                self._take(go)
                p = p[go]
                if not len(p):
                    break
            self._merge(p)
        owner[self.rows[self.use]] = (self.first + out)[self.use]

    def _merge(self, p: np.ndarray) -> None:
        d, a, b = np.arange(len(p)), self.a[p], self.b[p]
        for total, change in ((self.kept, self.shared), (self.recall, self.d_recall), (self.precision, self.d_precision)):
            total += change[:, d, p]
        self.links += 1
        self.all_r += self.more_r[d, p]
        self.n_r += self.more_n[d, p]
        for x in (self.cells, self.alone, self.size):
            x[..., d, a] += x[..., d, b]
            x[..., d, b] = 0
        self.known[:, d, a] |= self.known[:, d, b]
        self.known[:, d, b] = False
        self.alive[d, b] = False
        self.ok[d[:, None], self.place[b]] = False
        self._single(a)
        self._single(b)
        self._pairs(a)
        self.cluster = np.where(self.cluster == b[:, None], a[:, None], self.cluster)


def consensus(rows: DataFrame, systems: Iterable[int], voting) -> DataFrame:
    """(doc_id, mention_id, entity_id) as `growth.consensus` has it, from wide rows."""
    systems = sorted(systems)
    if not covers(voting):
        raise ValueError("growth over many documents at once needs binary votes that are not stored, with up above 0 and down not")

    def kernel(c: Chunk) -> list:
        own = grow(c, systems, voting)
        use = own >= 0
        return [c.doc[use], c.mention[use], c.mention[own[use]]]

    return by_documents(rows, [column(s) for s in systems], kernel, "doc_id bigint, mention_id bigint, entity_id bigint")
