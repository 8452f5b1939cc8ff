"""Growth over many documents at once against the growth of each, and the queries that use it."""

import random

import numpy as np
import pytest

from accordant.operators import growth, measuregrowth, wide
from accordant.operators.growth import Voting, class_growth
from accordant.plans import catalog

DIR = "/root/testdata/sf0.001"


def documents(n, size, entities, seed):
    rnd = random.Random(seed)
    for _ in range(n):
        gold = {m: rnd.randint(0, entities) for m in rnd.sample(range(500), rnd.randint(1, size))}
        yield {s: {m: (g if rnd.random() > 0.3 else rnd.choice([*range(entities + 1), 1000 + m, 1000 + m])) for m, g in gold.items() if rnd.random() > 0.15} for s in range(3)}


def chunk(docs):
    at = [(i, m) for i, systems in enumerate(docs) for m in range(500) if any(m in e for e in systems.values()) or m == 0]  # mention 0 is at times known to none
    said = {wide.column(s): (np.array([docs[i][s].get(m, 0) for i, m in at]), np.array([m in docs[i][s] for i, m in at])) for s in range(3)}
    return wide._chunk(*(np.array(x) for x in zip(*at)), said)


@pytest.mark.parametrize("measure", ["link", "b3", "ceafe", "avg3"])
@pytest.mark.parametrize("view", ["twin", "keep", "strip", "pad"])
def test_many_documents_grow_as_each_by_itself(measure, view):
    for options, size, entities in (({}, 14, 4), ({"weights": {0: 2}, "theta": 1}, 20, 9), ({"up": 1, "down": 0}, 35, 3)):
        docs, v = list(documents(12, size, entities, seed=size)), Voting(measure=measure, view=view, memo=False, **options)
        c = chunk(docs)
        own = measuregrowth.grow(c, [0, 1, 2], v)
        for i, systems in enumerate(docs):
            mentions = sorted({m for e in systems.values() for m in e})
            rows = [r for r in range(c.start[i], c.start[i + 1]) if own[r] >= 0]
            assert {c.mention[r]: c.mention[own[r]] for r in rows} == (class_growth(systems, mentions, v)[0] if mentions else {})


def test_votes_that_are_not_covered_are_refused():
    for options in ({"granularity": "continuous"}, {"represented": "all"}, {"approx": True}, {"measure": "ceafe", "memo": True}, {"down": 1}, {"weights": {1: -1}}):
        assert not measuregrowth.covers(Voting(**options))


@pytest.mark.parametrize("name, options", [("consensus_pad_view", {"measure": "ceafe", "view": "pad"}), ("consensus_ceafe", {"measure": "ceafe"})])
def test_queries_grow_many_documents_at_once(spark, name, options):
    df = catalog.QUERIES[name](spark, DIR)
    assert "Generate" not in df._jdf.queryExecution().executedPlan().toString()  # rows are not repeated for each component
    want = growth.consensus(catalog.resp_of(spark, DIR, catalog.T1), **options).select("doc_id", "mention_id", "entity_id")
    assert sorted(map(tuple, df.collect())) == sorted(map(tuple, want.collect()))


def test_ensembles_with_votings_of_their_own(spark):
    """Sums of ensembles and components behind one exchange are those of partitions grown one by one."""
    from accordant.operators import evaluate, manygrowth, measures

    key, resp = catalog.key_of(spark, DIR).where("doc_id % 5 = 1"), catalog.resp_of(spark, DIR, catalog.T1).where("doc_id % 5 = 1")
    votings = {11: Voting(), 12: Voting(measure="avg3"), 13: Voting(measure="b3", view="strip"), 14: Voting(measure="ceafe", view="pad")}
    scores = evaluate.score_ensembles(key, {n: growth.consensus(resp, v) for n, v in votings.items()}).unionByName(measures.all_parts(key, resp))
    sums = manygrowth.ensemble_sums(catalog.wide_of(spark, DIR, catalog.T1, where="doc_id % 5 = 1"), dict.fromkeys(votings, catalog.T1), evaluate.MEASURES, votings, beside=catalog.T1)
    got, want = ({(r["system_id"], r["measure"]): r["f"] for r in evaluate.report(x).collect()} for x in (sums, scores))
    assert got == pytest.approx(want, abs=1e-9) and len(got) == 21


@pytest.mark.parametrize("name", ["ablation_view", "tiers_avg3", "tier1_by_measure", "strong3"])
def test_reports_grow_all_ensembles_behind_one_exchange(spark, name):
    plan = catalog.QUERIES[name](spark, DIR)._jdf.queryExecution().executedPlan().toString()
    assert "Generate" not in plan and plan.count("Exchange hashpartitioning(doc_id") == 1 and plan.count("REPARTITION_BY_NUM") == 1
