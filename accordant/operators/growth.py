"""Consensus growth: entities grow from single mentions by the merges that the components vote for.

Documents are independent, so a document is a group and its growth a kernel: one exchange by document, no iteration at the
driver.  Three kernels give the same partitions where they apply.  The first takes any measure and option: clusters that
stand alike to every component share a vote, so it scores classes of pairs and not pairs.  The second looks at the pairs one
by one and can store their votes.  The sparse one holds for link votes (each mention doubled) with a threshold of 0 or more:
there a vote depends on the two entities alone, and a pair that shares no entity of any component cannot win.
"""

from __future__ import annotations

import heapq
from bisect import bisect_left
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import manygrowth
from .assign import best_alignment, overlap_parts, part_gain
from .durable import durable
from .grouped import by_group

#: Changes of a measure under this are none.
EPS = 1e-12

#: Rows of a document beyond which link growth first cuts it into the parts of its co-entity graph.
LARGE = 20_000

VIEWS = ("twin", "keep", "strip", "pad")


@dataclass(frozen=True)
class Voting:
    """How pairs are scored and when growth stops."""

    measure: str = "link"  # link, b3, ceafe, avg3
    granularity: str = "binary"  # or continuous: weighted change of F
    up: float = 2
    down: float = -1
    weights: dict[int, float] = field(default_factory=dict)  # by system; 1 where absent
    theta: float = 0  # a merge needs a score above it
    memo: bool | None = None  # stored votes; None: `consensus` and `merge_log` use them where they stay right
    early_stop: bool = True
    view: str = "twin"  # mentions doubled; keep: as they are; strip: single mentions unseen; pad: see below
    represented: str = "any"  # an entity counts as known to a component by any, or by all, of its mentions
    approx: bool = False  # only pairs that share an entity, whatever the measure

    # Under `pad` a document gets as many dummy entities of two mentions as it has mentions, alike in both partitions, and its
    # own mentions stay as they are; under `twin` each mention's dummy stands in the mention's own entity.

    def __post_init__(self) -> None:
        for value, allowed in ((self.measure, ("link", "b3", "ceafe", "avg3")), (self.granularity, ("binary", "continuous")), (self.view, VIEWS), (self.represented, ("any", "all"))):
            if value not in allowed:
                raise ValueError(f"{value!r} is not one of {allowed}")

    @property
    def sparse(self) -> bool:
        return self.measure == "link" and self.view == "twin" and self.granularity == "binary" and self.represented == "any" and self.theta >= 0 and self.up > 0 >= self.down and all(w >= 0 for w in self.weights.values())

    @property
    def settled(self) -> Voting:
        """Votes are stored only if asked for by name, or for the link measure with doubled mentions: there they never change."""
        return self if self.memo is not None else replace(self, memo=self.measure == "link" and self.view == "twin")

    def weight(self, system: int) -> float:
        return self.weights.get(system, 1)


class Component:
    """One component's partition of a document against the growing one: parts of the measures, kept up to date.

    A merge changes only what its two entities touch: their cells for the link and B-cubed parts, and, for the
    alignment, those parts of the overlap graph that they lie in.
    """

    def __init__(self, entity_of: dict[int, int], mentions: list[int], voting: Voting) -> None:
        self.v, self.k = voting, {}
        for e in entity_of.values():
            self.k[e] = self.k.get(e, 0) + 1
        self.cells = {m: ({entity_of[m]: 1} if m in entity_of else {}) for m in mentions}
        self.size = dict.fromkeys(mentions, 1)
        fold = 2 if voting.view == "twin" else 1
        self.kept = sum(fold * n - 1 for c in self.cells.values() for n in c.values())
        self.links = sum(fold * n - 1 for n in self.k.values()) + (fold - 1) * len(mentions)
        self.has = {m: voting.measure in (m, "avg3") for m in ("link", "b3", "ceafe")}
        if voting.view == "strip":  # single mentions are seen by neither side
            self.k = {e: n for e, n in self.k.items() if n > 1}
        self.holders: dict[int, int] = {}  # clusters that hold mentions of an entity
        for e in entity_of.values():
            self.holders[e] = self.holders.get(e, 0) + 1
        dummies = len(mentions) if voting.view == "pad" else 0
        self.kept, self.links = self.kept + dummies, self.links + 2 * dummies
        self.all_k = sum(self.k.values()) + 2 * dummies
        self.all_r, self.n_r = 2 * dummies, dummies
        self.n_k = len(self.k) + dummies
        self.recall = self.precision = 2.0 * dummies
        self.phi = float(dummies)
        self.n_parts = 0
        self.kinds: dict[tuple, int] = {}
        self.deltas: dict[tuple[int, int], tuple] = {}
        self.own: dict[int, tuple[float, float]] = {}  # by cluster, what it adds to recall and precision
        self.part: dict[int, int] = {}
        self.parts: dict[int, tuple[tuple[int, ...], float]] = {}
        for c in mentions:
            self._enter(c)
        if self.has["ceafe"]:
            self._align([c for c in mentions if self._seen(c)])

    def _seen(self, c: int) -> bool:
        return self.v.view != "strip" or self.size[c] > 1

    def _b3(self, cells: dict[int, int], size: int) -> tuple[float, float]:
        if not self.has["b3"]:
            return 0.0, 0.0
        squares = [(n * n, self.k[e]) for e, n in cells.items() if e in self.k]
        return sum(q / k for q, k in squares), sum(q for q, _ in squares) / size

    def _enter(self, c: int, sign: int = 1) -> None:
        if self._seen(c):
            r, p = self.own[c] if sign < 0 else self.own.setdefault(c, self._b3(self.cells[c], self.size[c]))
            self.recall, self.precision = self.recall + sign * r, self.precision + sign * p
            self.all_r, self.n_r = self.all_r + sign * self.size[c], self.n_r + sign
            if sign < 0:
                del self.own[c]

    def _gains(self, cells: dict[int, int], size: int, c: int) -> dict[tuple, float]:
        return {(c, e): 2 * n / (size + self.k[e]) for e, n in cells.items() if e in self.k}

    def _align(self, clusters: list[int]) -> None:
        """Enter the overlap graph's parts of these clusters."""
        gains = {}
        for c in clusters:
            gains |= self._gains(self.cells[c], self.size[c], c)
        for cells in overlap_parts(gains):
            members = tuple({c for c, _, _ in cells})
            phi = part_gain(cells)
            self.n_parts += 1
            self.parts[self.n_parts] = (members, phi)
            self.phi += phi
            self.part.update(dict.fromkeys(members, self.n_parts))

    def _touched(self, a: int, b: int) -> set[int]:
        """Clusters in the overlap graph's parts that a merge can change.

        When single mentions are unseen, a first merge brings entities in that may lie anywhere.
        """
        if self.v.view == "strip":
            return set(self.part)
        return {m for c in (a, b) if c in self.part for m in self.parts[self.part[c]][0]}

    def knows(self, c: int) -> bool:
        n = sum(self.cells[c].values())
        return n == self.size[c] if self.v.represented == "all" else n > 0

    def merged(self, a: int, b: int) -> dict[int, int]:
        out = dict(self.cells[a])
        for e, n in self.cells[b].items():
            out[e] = out.get(e, 0) + n
        return out

    def kind(self, c: int) -> int:
        """Clusters of one kind are interchangeable for this component: what a merge with one changes, it changes with the other."""
        cells, size = self.cells[c], self.size[c]
        if all(self.holders[e] == 1 for e in cells):
            name = (size, *sorted((n, self.k.get(e, 0)) for e, n in cells.items()))
        else:
            name = (self.part.get(c, 0), size, -1, *sorted(cells.items()))
        return self.kinds.setdefault(name, len(self.kinds))

    def merge(self, a: int, b: int) -> set[int]:
        """Clusters whose kind may be another now."""
        both = self.cells[a].keys() & self.cells[b].keys()
        for e in both:
            self.holders[e] -= 1
        self.kept, self.links = self.kept + len(both), self.links + 1
        touched = self._touched(a, b)
        for c in (a, b):
            self._enter(c, -1)
        for c in touched:
            if c in self.part:
                self.phi -= self.parts.pop(self.part.pop(c), ((), 0.0))[1]
        self.cells[a] = self.merged(a, b)
        self.size[a] += self.size[b]
        del self.cells[b], self.size[b]
        self._enter(a)
        changed = {a, *touched} - {b}
        if self.has["ceafe"]:
            self._align([c for c in changed if self._seen(c)])
            if self.v.view == "strip":
                self.deltas.clear()
        return changed

    def link_sign(self, shared: int) -> int:
        """Exact: F is 2 kept / links, and a merge adds `shared` to the one and 1 to the other."""
        gain = shared * self.links - self.kept
        return (gain > 0) - (gain < 0)

    def _f(self, kept: int, links: int, recall: float, precision: float, all_r: int, phi: float, n_r: int) -> float:
        total = 0.0
        if self.has["link"] and links:
            total += 2 * kept / links
        if self.has["b3"] and self.all_k and all_r:
            r, p = recall / self.all_k, precision / all_r
            total += 2 * p * r / (p + r) if p + r else 0.0
        if self.has["ceafe"] and (self.n_k or n_r):
            total += 2 * phi / (self.n_k + n_r)
        return total / sum(self.has.values())

    def now(self) -> float:
        return self._f(self.kept, self.links, self.recall, self.precision, self.all_r, self.phi, self.n_r)

    def delta(self, a: int, b: int) -> tuple[int, float, float, int, float, int]:
        """What a merge adds to: kept links, recall, precision, mentions seen, the alignment, clusters seen."""
        shared = len(self.cells[a].keys() & self.cells[b].keys())
        if self.v.measure == "link":
            return shared, 0.0, 0.0, 0, 0.0, 0
        cells, size = self.merged(a, b), self.size[a] + self.size[b]
        recall, precision = self._b3(cells, size)
        all_r, n_r, phi = size, 1, 0.0
        for c in (a, b):
            if self._seen(c):
                r, p = self.own[c]
                recall, precision, all_r, n_r = recall - r, precision - p, all_r - self.size[c], n_r - 1
        if self.has["ceafe"]:
            gains, touched = self._gains(cells, size, a), self._touched(a, b)
            for c in touched:
                if c != a and c != b:
                    gains |= self._gains(self.cells[c], self.size[c], c)
            phi = best_alignment(gains) - sum(self.parts[name][1] for name in {self.part[c] for c in touched})
        return shared, recall, precision, all_r, phi, n_r

    def _vote_of(self, delta: tuple, now: float) -> float:
        shared, recall, precision, all_r, phi, n_r = delta
        if self.v.measure == "link" and self.v.granularity == "binary":
            sign = self.link_sign(shared)
        else:
            d = self._f(self.kept + shared, self.links + 1, self.recall + recall, self.precision + precision, self.all_r + all_r, self.phi + phi, self.n_r + n_r) - now
            if self.v.granularity == "continuous":
                return d
            sign = (d > EPS) - (d < -EPS)
        return self.v.up if sign > 0 else self.v.down if sign < 0 else 0

    def change(self, a: int, b: int) -> float:
        """Of F, by a merge."""
        shared, recall, precision, all_r, phi, n_r = self.delta(a, b)
        return self._f(self.kept + shared, self.links + 1, self.recall + recall, self.precision + precision, self.all_r + all_r, self.phi + phi, self.n_r + n_r) - self.now()

    def vote(self, a: int, b: int) -> float:
        return self._vote_of(self.delta(a, b), self.now()) if self.knows(a) and self.knows(b) else 0

    def votes(self, kinds: list[int], some: list[list[int]]) -> np.ndarray:
        """Votes between clusters of each two kinds, of which `some` are one or two clusters each."""
        out, now = np.zeros((len(kinds), len(kinds))), self.now()
        known = [i for i, clusters in enumerate(some) if self.knows(clusters[0])]
        for at, i in enumerate(known):
            for j in known[at:]:
                if i == j and len(some[i]) < 2:
                    continue
                name = (kinds[i], kinds[j]) if kinds[i] < kinds[j] else (kinds[j], kinds[i])
                delta = self.deltas.get(name)
                if delta is None:
                    delta = self.deltas[name] = self.delta(some[i][0], some[j][-1] if i == j else some[j][0])
                out[i, j] = out[j, i] = self._vote_of(delta, now)
        return out


def class_growth(systems: dict[int, dict[int, int]], mentions: list[int], v: Voting) -> tuple[dict[int, int], list[tuple]]:
    """(cluster of each mention, log) of the plain greedy, without stored votes; as `pair_growth` gives them.

    Clusters of the same kind for every component are a class.  Each scan scores the pairs of classes; the winner is the
    least pair of clusters among those of the best classes, so ties go as in a scan of the pairs, and so do the counts.
    """
    parts = {s: Component(e, mentions, v) for s, e in systems.items()}
    kind = {s: {c: p.kind(c) for c in mentions} for s, p in parts.items()}
    members, alive, log = {m: [m] for m in mentions}, sorted(mentions), []
    ceiling = v.up * sum(v.weight(s) for s in parts) if v.granularity == "binary" else None
    slack = EPS if v.granularity == "continuous" else 0
    step = 0
    while True:
        step, n = step + 1, len(alive)
        classes: dict[tuple, list[int]] = {}
        for c in alive:
            classes.setdefault(tuple(k[c] for k in kind.values()), []).append(c)
        total = np.zeros((len(classes), len(classes)))
        for at, (s, p) in enumerate(parts.items()):
            some: dict[int, list[int]] = {}
            for name, clusters in classes.items():
                some.setdefault(name[at], []).extend(clusters[:2])
            place = {k: i for i, k in enumerate(some)}
            pick = np.array([place[name[at]] for name in classes])
            total += v.weight(s) * p.votes(list(some), [x[:2] for x in some.values()])[np.ix_(pick, pick)]
        first = np.array([x[0] for x in classes.values()])
        low, high = np.minimum.outer(first, first), np.maximum.outer(first, first)
        alone = [i for i, x in enumerate(classes.values()) if len(x) < 2]
        np.fill_diagonal(high, [x[1] if len(x) > 1 else 0 for x in classes.values()])
        total[alone, alone] = -np.inf
        best = total.max()
        if n < 2 or best <= v.theta + slack:
            log.append((step, None, None, float(best) if n > 1 else None, n * (n - 1) // 2))
            return {m: c for c, ms in members.items() for m in ms}, log
        ties = total >= best - slack
        a = int(low[ties].min())
        b = int(high[ties & (low == a)].min())
        scored = n * (n - 1) // 2
        if v.early_stop and ceiling is not None and best >= ceiling:  # pairs up to this one
            i, j = bisect_left(alive, a), bisect_left(alive, b)
            scored = i * (n - 1) - i * (i - 1) // 2 + j - i
        log.append((step, a, b, float(best), scored))
        for s, p in parts.items():
            for c in p.merge(a, b):
                kind[s][c] = p.kind(c)
            del kind[s][b]
        members[a] += members.pop(b)
        alive.remove(b)


def dense_growth(systems: dict[int, dict[int, int]], mentions: list[int], v: Voting) -> tuple[dict[int, int], list[tuple]]:
    """(cluster of each mention, log), with any measure and option, for documents of any size."""
    stored = v.memo is not False and v.granularity == "binary"
    return (pair_growth if stored or v.approx else class_growth)(systems, mentions, v)


def pair_growth(systems: dict[int, dict[int, int]], mentions: list[int], v: Voting) -> tuple[dict[int, int], list[tuple]]:
    """(cluster of each mention, log), pair by pair, with stored votes unless `memo` is off.

    A log row is (iter, c1, c2, score, pairs scored), the last one without a merge.  A scan ends at the first pair with the
    highest score that there can be.
    """
    parts = {s: Component(e, mentions, v) for s, e in systems.items()}
    members, alive, memo, log = {m: [m] for m in mentions}, sorted(mentions), {}, []
    ceiling = v.up * sum(v.weight(s) for s in parts) if v.granularity == "binary" else None
    remember = v.memo is not False and v.granularity == "binary"
    step = 0
    while True:
        step, scored, best, full = step + 1, 0, None, False
        for i, a in enumerate(alive):
            votes = memo.setdefault(a, {})
            for b in alive[i + 1 :]:
                if v.approx and not any(p.cells[a].keys() & p.cells[b].keys() for p in parts.values()):
                    continue
                score = votes.get(b) if remember else None
                if score is None:
                    score, scored = sum(v.weight(s) * p.vote(a, b) for s, p in parts.items()), scored + 1
                    if remember:
                        votes[b] = score
                if best is None or score > best[0]:
                    best = (score, a, b)
                    full = v.early_stop and ceiling is not None and score >= ceiling
                    if full:
                        break
            if full:
                break
        if best is None or best[0] <= v.theta + (EPS if v.granularity == "continuous" else 0):
            log.append((step, None, None, best and float(best[0]), scored))
            return {m: c for c, ms in members.items() for m in ms}, log
        score, a, b = best
        log.append((step, a, b, float(score), scored))
        for p in parts.values():
            p.merge(a, b)
        members[a] += members.pop(b)
        alive.remove(b)
        memo.pop(b, None)
        memo[a] = {}
        for votes in memo.values():
            votes.pop(a, None), votes.pop(b, None)


def sparse_growth(systems: dict[int, dict[int, int]], mentions: list[int], v: Voting) -> tuple[dict[int, int], list[tuple]]:
    """As `dense_growth` for link votes: candidates are pairs that share an entity, best first from a heap."""
    order = {s: i for i, s in enumerate(systems)}
    weight = [v.weight(s) for s in systems]
    has: dict[int, dict[int, set]] = {m: {} for m in mentions}  # cluster: system: entities
    where: dict[tuple, set] = {}
    for s, entity_of in systems.items():
        for m, e in entity_of.items():
            has[m].setdefault(order[s], set()).add(e)
            where.setdefault((order[s], e), set()).add(m)
    age, owner, heap, log = dict.fromkeys(mentions, 0), {m: [m] for m in mentions}, [], []

    def score(a: int, b: int) -> float:
        x, y, total = has[a], has[b], 0
        for s, es in x.items():
            if (other := y.get(s)) is not None:
                total += weight[s] * (v.down if es.isdisjoint(other) else v.up)
        return total

    def offer(a: int, others: set) -> int:
        n = 0
        for b in others:
            if b != a:
                lo, hi = (a, b) if a < b else (b, a)
                if (x := score(lo, hi)) > v.theta:
                    heapq.heappush(heap, (-x, lo, hi, age[lo], age[hi]))
                n += 1
        return n

    scored = 0
    for a in mentions:
        scored += offer(a, {b for s, es in has[a].items() for e in es for b in where[s, e] if b > a})
    step = 0
    while heap:
        x, a, b, ta, tb = heapq.heappop(heap)
        if age.get(a) != ta or age.get(b) != tb:
            continue
        step += 1
        log.append((step, a, b, float(-x), scored))
        age[a] += 1
        del age[b]
        owner[a] += owner.pop(b)
        for s, es in has.pop(b).items():
            has[a].setdefault(s, set()).update(es)
            for e in es:
                where[s, e].discard(b)
                where[s, e].add(a)
        scored = offer(a, {c for s, es in has[a].items() for e in es for c in where[s, e]})
    log.append((step + 1, None, None, None, scored))
    return {m: c for c, ms in owner.items() for m in ms}, log


def grow_document(columns: dict[str, list], v: Voting, sparse: bool, counted: bool = True) -> tuple[dict[int, int], list[tuple], dict[int, int]]:
    """(cluster of each mention, log, support); large documents of link votes grow by classes if their log is not asked for."""
    systems: dict[int, dict[int, int]] = {}
    for s, m, e in zip(columns["system_id"], columns["mention_id"], columns["entity_id"]):
        systems.setdefault(s, {})[m] = e
    support: dict[int, int] = {}
    for entity_of in systems.values():
        for m in entity_of:
            support[m] = support.get(m, 0) + 1
    if sparse and not counted and len(support) > manygrowth.SIZES[-1] and manygrowth.whole(v):
        mentions = sorted(support)
        place, number = {m: i for i, m in enumerate(mentions)}, sorted(systems)
        leads = np.full((len(number), len(mentions)), -1)
        for row, s in zip(leads, number):
            first: dict[int, int] = {}
            for i, m in sorted((place[m], m) for m in systems[s]):
                row[i] = first.setdefault(systems[s][m], i)
        owners, _ = manygrowth.grow_large(list(leads), np.array([int(v.weight(s)) for s in number]), v)
        return {m: mentions[o] for m, o in zip(mentions, owners.tolist())}, [], support
    owner, log = (sparse_growth if sparse else dense_growth)(dict(sorted(systems.items())), sorted(support), v)
    return owner, log, support


def _use_sparse(v: Voting, engine: str) -> bool:
    if engine not in ("auto", "sparse", "dense"):
        raise ValueError(f"engine {engine!r}")
    if engine == "sparse" and not v.sparse:
        raise ValueError("the sparse kernel needs binary link votes, doubled mentions, and a threshold of 0 or more")
    return v.sparse and engine != "dense"


def consensus(resp: DataFrame, voting: Voting | None = None, engine: str = "auto", split: bool | None = None, **options) -> DataFrame:
    """CONSENSUS (doc_id, mention_id, entity_id, support): entities are named by their least mention.

    With `split`, for link votes, documents are first cut into the connected components of their co-entity graph, which
    grow apart with the same result; so one huge document does not end in one task.  Unless said otherwise this is done
    for documents of over LARGE rows, where the votes allow it.
    """
    v = (voting or Voting(**options)).settled
    sparse = _use_sparse(v, engine)
    rows = resp.select("doc_id", "system_id", "mention_id", "entity_id")
    if split and not v.sparse:
        raise ValueError("a split is exact only for binary link votes")
    if split is None and sparse and engine == "auto":
        large = durable(rows.groupBy("doc_id").agg(F.count("*").alias("n")).where(F.col("n") > LARGE).select("doc_id"))
        if not large.isEmpty():
            small = consensus(rows.join(large, "doc_id", "left_anti"), v, engine, split=False)
            return small.unionByName(consensus(rows.join(large, "doc_id", "left_semi"), v, engine, split=True))

    def grow(group: tuple, columns: dict[str, list]) -> Iterator[tuple]:
        owner, _, support = grow_document(columns, v, sparse, counted=False)
        for m in sorted(owner):
            yield group[0], m, owner[m], support[m]

    keys = ["doc_id"]
    if split:
        from .splitting import with_parts

        rows, keys = with_parts(rows), ["doc_id", "part"]
    return by_group(rows, keys, grow, "doc_id bigint, mention_id bigint, entity_id bigint, support int", deal=keys)


def consensus_of_ensembles(resp: DataFrame, ensembles: dict[int, Iterable[int]], voting: Voting | None = None, engine: str = "auto", **options) -> DataFrame:
    """(doc_id, system_id, mention_id, entity_id): the consensus of each ensemble of systems, as the system of its number.

    One pass over `resp` and one exchange for all: a row goes to each ensemble that its system is in.
    """
    v = (voting or Voting(**options)).settled
    sparse = _use_sparse(v, engine)
    of = {}
    for number, systems in ensembles.items():
        for s in systems:
            of.setdefault(s, []).append(number)
    numbers = F.create_map(*(x for s, ns in of.items() for x in (F.lit(s), F.array(*map(F.lit, ns)))))
    rows = resp.select("doc_id", "system_id", "mention_id", "entity_id", F.explode(F.try_element_at(numbers, F.col("system_id"))).alias("ensemble"))

    def grow(group: tuple, columns: dict[str, list]) -> Iterator[tuple]:
        for m, c in sorted(grow_document(columns, v, sparse, counted=False)[0].items()):
            yield *group, m, c

    return by_group(rows, ["doc_id", "ensemble"], grow, "doc_id bigint, system_id int, mention_id bigint, entity_id bigint", deal=["doc_id", "ensemble"])


def merge_log(resp: DataFrame, voting: Voting | None = None, engine: str = "auto", **options) -> DataFrame:
    """MERGELOG (doc_id, iter, c1, c2, score, n_scored): each merge, and a last row, without entities, for the end."""
    v = (voting or Voting(**options)).settled
    sparse = _use_sparse(v, engine)

    def grow(group: tuple, columns: dict[str, list]) -> Iterator[tuple]:
        for row in grow_document(columns, v, sparse)[1]:
            yield (*group, *row)

    rows = resp.select("doc_id", "system_id", "mention_id", "entity_id")
    return by_group(rows, ["doc_id"], grow, "doc_id bigint, iter int, c1 bigint, c2 bigint, score double, n_scored bigint")


def replay(resp: DataFrame, log: DataFrame, thetas: list[float]) -> DataFrame:
    """(theta, doc_id, mention_id, entity_id): partitions at several thresholds from one log, run at the least of them.

    Which pair is best never depends on the threshold, only when to stop: at the first score that is not above it.
    """
    def unroll(group: tuple, columns: dict[str, list]) -> Iterator[tuple]:
        mentions = sorted({m for m in columns["mention_id"] if m is not None})
        merges = sorted((i, a, b, s) for i, a, b, s in zip(columns["iter"], columns["c1"], columns["c2"], columns["score"]) if a is not None)
        for theta in thetas:
            owner = {m: m for m in mentions}
            for _, a, b, s in merges:
                if s <= theta:
                    break
                owner = {m: a if c == b else c for m, c in owner.items()}
            for m in mentions:
                yield float(theta), *group, m, owner[m]

    universe = resp.select("doc_id", "mention_id").distinct()
    rows = universe.unionByName(log.select("doc_id", "iter", "c1", "c2", "score"), allowMissingColumns=True)
    return by_group(rows, ["doc_id"], unroll, "theta double, doc_id bigint, mention_id bigint, entity_id bigint")


def singleton_start(resp: DataFrame) -> DataFrame:
    """All mentions of all components, each its own entity."""
    return resp.select("doc_id", "mention_id").distinct().withColumn("entity_id", F.col("mention_id"))
