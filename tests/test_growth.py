"""Kernels against a naive scorer that scores whole partitions before and after each candidate merge."""

import itertools
import random

import pytest

from accordant.operators.assign import best_alignment
from accordant.operators import growth
from accordant.operators.growth import Voting, class_growth, consensus, consensus_of_ensembles, dense_growth, merge_log, pair_growth, sparse_growth


def naive_f(entity_of, clusters, v):
    """F of a partition (list of sets) against a component's (dict), straight from the definitions."""
    key = {}
    for m, e in entity_of.items():
        key.setdefault(e, set()).add((m, 0))
    ks, rs = list(key.values()), [{(m, 0) for m in c} for c in clusters]
    if v.view == "twin":
        ks, rs = ([x | {(m, 1) for m, _ in x} for x in side] for side in (ks, rs))
    if v.view == "pad":
        dummies = [{("dummy", i, 0), ("dummy", i, 1)} for i in range(sum(map(len, clusters)))]
        ks, rs = ks + dummies, rs + dummies
    if v.view == "strip":
        ks, rs = ([x for x in side if len(x) > 1] for side in (ks, rs))
    out = []
    if v.measure in ("link", "avg3"):
        kept = sum(len(k & r) - 1 for k in ks for r in rs if k & r)
        links = sum(len(x) - 1 for x in ks + rs)
        out.append(2 * kept / links if links else 0)
    if v.measure in ("b3", "avg3"):
        nk, nr = sum(map(len, ks)), sum(map(len, rs))
        r = sum(len(a & b) ** 2 / len(a) for a in ks for b in rs) / nk if nk else 0
        p = sum(len(a & b) ** 2 / len(b) for a in ks for b in rs) / nr if nr else 0
        out.append(2 * p * r / (p + r) if p + r else 0)
    if v.measure in ("ceafe", "avg3"):
        gain = [[2 * len(a & b) / (len(a) + len(b)) for b in rs] for a in ks]
        if v.view == "pad":  # dummies align with themselves
            n = sum(map(len, clusters))
            gain, ks, rs = [row[: len(rs) - n] for row in gain[: len(ks) - n]], ks[: len(ks) - n], rs[: len(rs) - n]
        small, big = (len(ks), len(rs)) if len(ks) <= len(rs) else (len(rs), len(ks))
        g = gain if len(ks) <= len(rs) else [list(x) for x in zip(*gain)] or [[] for _ in rs]
        phi = max((sum(g[i][j] for i, j in enumerate(p)) for p in itertools.permutations(range(big), small)), default=0)
        dummy = sum(map(len, clusters)) if v.view == "pad" else 0
        out.append(2 * (phi + dummy) / (len(ks) + len(rs) + 2 * dummy) if ks or rs or dummy else 0)
    return sum(out) / len(out)


def naive_growth(systems, mentions, v):
    ceiling = v.up * sum(v.weight(s) for s in systems) if v.early_stop and v.granularity == "binary" else float("inf")
    clusters, runs, log = [{m} for m in sorted(mentions)], 0, []
    while True:
        best, full = None, False
        for i, j in itertools.combinations(range(len(clusters)), 2):
            if full:
                break
            runs += 1
            a, b = clusters[i], clusters[j]
            score = 0
            for s, e in systems.items():
                known = [[m in e for m in c] for c in (a, b)]
                if not all((all if v.represented == "all" else any)(k) for k in known):
                    continue
                rest = [c for n, c in enumerate(clusters) if n not in (i, j)]
                d = naive_f(e, [*rest, a | b], v) - naive_f(e, clusters, v)
                vote = d if v.granularity == "continuous" else v.up if d > 1e-12 else v.down if d < -1e-12 else 0
                score += v.weight(s) * vote
            if best is None or score > best[0] + (1e-12 if v.granularity == "continuous" else 0):
                best, full = (score, i, j), score >= ceiling
        if best is None or best[0] <= v.theta + (1e-12 if v.granularity == "continuous" else 0):
            return {m: min(c) for c in clusters for m in c}, log, runs
        _, i, j = best
        log.append((min(clusters[i]), min(clusters[j]), best[0]))
        clusters = sorted([c for n, c in enumerate(clusters) if n not in (i, j)] + [clusters[i] | clusters[j]], key=min)


def documents(n, size=6, seed=1, systems=3):
    rnd = random.Random(seed)
    for _ in range(n):
        mentions = rnd.sample(range(100), rnd.randint(1, size))
        gold = {m: rnd.randint(0, 2) for m in mentions}
        out = {}
        for s in range(systems):
            e = {m: (g if rnd.random() > 0.3 else rnd.choice([0, 1, 2, 100 + m])) for m, g in gold.items() if rnd.random() > 0.2}
            if e:
                out[s] = e
        if out:
            yield out, sorted({m for e in out.values() for m in e})


@pytest.mark.parametrize("measure", ["link", "b3", "ceafe", "avg3"])
@pytest.mark.parametrize("view", ["twin", "keep", "strip", "pad"])
@pytest.mark.parametrize("granularity", ["binary", "continuous"])
def test_kernel_is_the_naive_greedy(measure, view, granularity):
    for options in ({}, {"represented": "all"}, {"weights": {0: 2}, "theta": 1 if granularity == "binary" else 0.01}):
        v = Voting(measure=measure, view=view, granularity=granularity, memo=False, early_stop=False, **options)
        for systems, mentions in documents(12, 5, seed=len(options)):
            owner, log = dense_growth(systems, mentions, v)
            want, merges, runs = naive_growth(systems, mentions, v)
            assert owner == want
            assert [(a, b) for _, a, b, _, _ in log if a is not None] == [(a, b) for a, b, _ in merges]
            assert sum(n for *_, n in log) == runs


@pytest.mark.parametrize("measure", ["link", "b3", "ceafe", "avg3"])
def test_ceiling_stop_never_changes_the_result(measure):
    for systems, mentions in documents(150, 8, seed=3):
        runs = [dense_growth(systems, mentions, Voting(measure=measure, memo=False, early_stop=stop)) for stop in (False, True)]
        assert runs[0][0] == runs[1][0]
        assert sum(x[-1] for x in runs[0][1]) >= sum(x[-1] for x in runs[1][1])
    for systems, mentions in documents(25, 5, seed=6):  # the stop comes at the first pair with the highest score
        v = Voting(measure=measure, memo=False)
        assert sum(x[-1] for x in dense_growth(systems, mentions, v)[1]) == naive_growth(systems, mentions, v)[2]


def test_memo_and_sparse_are_exact_for_link():
    for systems, mentions in documents(300, 9, seed=4, systems=4):
        for theta in (0, 1, 3):
            plain = dense_growth(systems, mentions, Voting(memo=False, early_stop=False, theta=theta))
            assert plain[0] == dense_growth(systems, mentions, Voting(theta=theta))[0]
            sparse = sparse_growth(systems, mentions, Voting(theta=theta))
            assert plain[0] == sparse[0]
            assert [x[:4] for x in plain[1][:-1]] == [x[:4] for x in sparse[1][:-1]]


def test_memo_differs_at_times_for_the_alignment():
    differ = sum(dense_growth(s, m, Voting(measure="ceafe", memo=False))[0] != dense_growth(s, m, Voting(measure="ceafe"))[0] for s, m in documents(200, 8, seed=5))
    assert differ > 0


@pytest.mark.parametrize("measure, view", [("link", "keep"), ("b3", "twin"), ("ceafe", "twin"), ("avg3", "twin")])
def test_queries_store_no_votes_that_go_stale(spark, measure, view):
    """Without `memo` by name, what comes out is the plain greedy, with the stale b3 vote and where the alignment goes astray."""
    docs = list(documents(60, 8, seed=5))
    rows = [(i, s, m, e) for i, (systems, _) in enumerate(docs) for s, of in systems.items() for m, e in of.items()]
    resp = spark.createDataFrame(rows, "doc_id bigint, system_id int, mention_id bigint, entity_id bigint")
    want = {(i, m): c for i, (systems, mentions) in enumerate(docs) for m, c in dense_growth(systems, mentions, Voting(measure=measure, view=view, memo=False))[0].items()}
    for options in ({"measure": measure, "view": view}, {"voting": Voting(measure=measure, view=view)}):
        assert {(r["doc_id"], r["mention_id"]): r["entity_id"] for r in consensus(resp, **options).collect()} == want
    runs = [sum(r["n_scored"] for r in merge_log(resp, measure=measure, view=view, **memo).collect()) for memo in ({}, {"memo": True})]
    assert runs[0] > runs[1]


def test_counters_follow_the_formulas():
    for n in (1, 2, 5, 9):
        systems, mentions = {1: dict.fromkeys(range(n), 0)}, list(range(n))
        plain = dense_growth(systems, mentions, Voting(memo=False, early_stop=False))[1]
        memo = dense_growth(systems, mentions, Voting(memo=True, early_stop=False))[1]
        assert sum(x[-1] for x in plain) == n * (n * n - 1) // 6
        assert sum(x[-1] for x in memo) == (n - 1) ** 2


def test_vote_of_b3_can_reverse():
    """A pair that helps while the rest is single hurts once the rest is one entity, so a stored vote is stale."""
    from accordant.operators.growth import Component

    entity_of = {0: 0, 1: 1, 2: 2, 5: 2, 6: 2, 3: 3, 4: 3}
    part = Component(entity_of, list(range(7)), Voting(measure="b3"))
    part.merge(3, 5)
    assert part.change(3, 6) == pytest.approx(0.045469, abs=1e-6)
    for other in (1, 2, 4):
        part.merge(0, other)
    assert part.change(3, 6) == pytest.approx(-0.004947, abs=1e-6)


def test_threshold_stops_at_the_first_low_score():
    systems = {1: {0: 0, 1: 0, 2: 2, 3: 3}, 2: {0: 0, 1: 0, 2: 2, 3: 2}}
    _, log = sparse_growth(systems, [0, 1, 2, 3], Voting())
    assert [(a, b, s) for _, a, b, s, _ in log[:-1]] == [(0, 1, 4.0), (2, 3, 1.0)]
    assert sparse_growth(systems, [0, 1, 2, 3], Voting(theta=1))[0] == {0: 0, 1: 0, 2: 2, 3: 3}


def test_edges():
    assert dense_growth({1: {5: 0}}, [5], Voting())[0] == {5: 5}
    same = {s: {1: 0, 2: 0, 3: 1} for s in range(3)}
    for m in ("link", "b3", "avg3"):
        assert dense_growth(same, [1, 2, 3], Voting(measure=m))[0] == {1: 1, 2: 1, 3: 3}
    apart = {1: {1: 0}, 2: {2: 0}}
    assert dense_growth(apart, [1, 2], Voting())[0] == {1: 1, 2: 2}


@pytest.mark.parametrize("measure", ["link", "b3", "ceafe", "avg3"])
def test_classes_of_clusters_are_the_pairs(measure):
    """Scoring classes is scoring pairs: partitions, merges, scores and counts, on documents of up to 40 mentions."""
    for n, (systems, mentions) in enumerate(documents(8, 40, seed=7, systems=4)):
        for view in ("twin", "strip"):
            v = Voting(measure=measure, view=view, memo=False, early_stop=n % 2 == 0)
            a, b = class_growth(systems, mentions, v), pair_growth(systems, mentions, v)
            assert a[0] == b[0] and [x[:3] + x[4:] for x in a[1]] == [x[:3] + x[4:] for x in b[1]]


def test_large_documents_grow_by_any_measure():
    rnd = random.Random(9)
    gold = {m: rnd.randrange(40) for m in range(600)}
    systems = {s: {m: (g if rnd.random() > 0.1 else 1000 + m) for m, g in gold.items() if rnd.random() > 0.1} for s in range(3)}
    owner, log = dense_growth(systems, sorted(gold), Voting(measure="avg3", memo=False))
    together = sum(owner[a] == owner[b] for a, b in itertools.combinations(gold, 2) if gold[a] == gold[b])
    assert len(log) > 400 and together > 0.6 * sum(gold[a] == gold[b] for a, b in itertools.combinations(gold, 2))


def test_ensembles_grow_in_one_pass_and_large_documents_in_parts(spark, monkeypatch):
    docs = list(documents(40, 9, seed=8, systems=5))
    resp = spark.createDataFrame([(i, s, m, e) for i, (systems, _) in enumerate(docs) for s, of in systems.items() for m, e in of.items()], "doc_id bigint, system_id int, mention_id bigint, entity_id bigint")
    groups = {7: (0, 1, 2), 8: (1, 2, 3, 4)}
    rows = consensus_of_ensembles(resp, groups).collect()
    for g, ss in groups.items():
        want = {(r["doc_id"], r["mention_id"], r["entity_id"]) for r in consensus(resp.where(resp["system_id"].isin(*ss))).collect()}
        assert {(r["doc_id"], r["mention_id"], r["entity_id"]) for r in rows if r["system_id"] == g} == want
    whole = sorted(map(tuple, consensus(resp).collect()))
    monkeypatch.setattr(growth, "LARGE", 15)
    assert sorted(map(tuple, consensus(resp).collect())) == whole


def test_alignment_of_large_parts():
    rnd = random.Random(2)
    for n, m in ((9, 9), (10, 12), (12, 9)):
        gain = {(i, j): rnd.random() for i in range(n) for j in range(m) if rnd.random() < 0.6}
        best = {0: 0.0}
        for i in range(n):
            new = dict(best)
            for used, value in best.items():
                for j in range(m):
                    if (i, j) in gain and not used >> j & 1:
                        new[used | 1 << j] = max(new.get(used | 1 << j, 0), value + gain[i, j])
            best = new
        assert best_alignment(gain) == pytest.approx(max(best.values()))
