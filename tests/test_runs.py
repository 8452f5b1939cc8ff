"""Counts of scored pairs, told from merges, against kernels that count one by one."""

import random

import numpy as np
import pytest

from accordant.operators import growth, runs
from accordant.operators.growth import Voting, dense_growth, sparse_growth

WAYS = {"plain": {"memo": False, "early_stop": False}, "stop": {"memo": False}, "memo": {"memo": True, "early_stop": False}, "memo and stop": {"memo": True}}


@pytest.mark.parametrize("options", [{}, {"theta": 1}, {"up": 1}, {"weights": {0: 2}}])
def test_counts_are_those_of_the_kernels(options):
    rnd = random.Random(4)
    for size in (1, 2, 3, 5, 8, 13, 25, 40) * 4:
        gold = {m: rnd.randint(0, 1 + size // 5) for m in range(size)}
        systems = {s: {m: (g if rnd.random() > 0.25 else rnd.choice([0, 1, 100 + m])) for m, g in gold.items() if rnd.random() > 0.15 or s == 2} for s in range(3)}
        leads = [np.array([min((x for x in e if e[x] == e[m])) if (e := systems[s]) and m in e else -1 for m in range(size)]) for s in range(3)]
        v = Voting(**options)
        got, merges = runs.counts(leads, np.array([int(v.weight(s)) for s in range(3)]), v)
        systems = {s: e for s, e in systems.items() if e}
        logs = {n: dense_growth(systems, list(range(size)), Voting(**options, **way))[1] for n, way in WAYS.items()}
        logs["sparse"] = sparse_growth(systems, list(range(size)), v)[1]
        assert dict(zip(runs.OPTIONS, got)) == {n: sum(x[-1] for x in log) for n, log in logs.items()}
        assert all(len(log) - 1 == merges for log in logs.values())


def test_cost_counters_does_not_scan_pairs(spark):
    from accordant.plans import catalog

    df = catalog.cost_counters(spark, "/root/testdata/sf0.001")
    assert df._jdf.queryExecution().executedPlan().toString().count("MapInArrow") == 1
    log = growth.merge_log(catalog.resp_of(spark, "/root/testdata/sf0.001", catalog.T1, catalog.NATIONS), engine="dense").agg({"n_scored": "sum", "c1": "count"}).first()
    assert {r["option"]: (r["runs"], r["merges"]) for r in df.collect()}["memo and stop"] == tuple(log)
