"""Wide rows and their kernels, against narrow rows, plain sums and the kernels that take one document at a time."""

import inspect
import random
import time

import numpy as np
import pytest

from accordant.operators import evaluate, growth, manygrowth, measures, wide
from accordant.operators.assign import best_alignment
from accordant.operators.growth import Voting, sparse_growth
from accordant.plans import catalog
from accordant.plans.facts import plan_facts, plan_text

DIR = "/root/testdata/sf0.001"


def exchanges_of_mentions(df, last=0):
    """Only mentions cross the exchange: no rows are made for components, pairs or ensembles but `last` of results."""
    tree = plan_text(df).split("\n\n")[0]
    assert tree.count("Generate (") == last and "Union" not in tree and "Join" not in tree
    return plan_facts(df)["exchanges"]


def messy(seed, docs=40, most=14):
    """Leads of two partitions of several documents, and the document of each row."""
    rng, k, r, number = random.Random(seed), [], [], []
    for d in range(docs):
        at, n, size = len(k), rng.randint(1, most), rng.choice((2, 4, 30))
        for side in (k, r):
            said, first = [rng.randrange(size) if rng.random() < 0.8 else None for _ in range(n)], {}
            for i, e in enumerate(said):
                side.append(-1 if e is None else first.setdefault(e, at + i))
        number += [d] * n
    return np.array(k), np.array(r), np.array(number)


@pytest.mark.parametrize("seed", range(6))
def test_sums_are_those_of_single_documents(seed):
    k, r, number = messy(seed, most=14 if seed % 2 else 60)
    got = wide.sums(k, r, number, evaluate.MEASURES)
    phi, whole = 0.0, [0.0, 0.0]
    for d in range(number.max() + 1):
        cells, ks, rs = {}, {}, {}
        for a, b in zip(k[number == d], r[number == d]):
            if a >= 0:
                ks[a] = ks.get(a, 0) + 1
            if b >= 0:
                rs[b] = rs.get(b, 0) + 1
            if a >= 0 and b >= 0:
                cells[a, b] = cells.get((a, b), 0) + 1
        phi += best_alignment({(a, b): 2 * n / (ks[a] + rs[b]) for (a, b), n in cells.items()})
        whole = [whole[0] + sum(n * n / ks[a] for (a, _), n in cells.items()), whole[1] + sum(n * n / rs[b] for (_, b), n in cells.items())]
    assert got["ceafe"] == pytest.approx((phi, (k == np.arange(len(k))).sum(), phi, (r == np.arange(len(r))).sum()))
    assert got["b3"] == pytest.approx((whole[0], (k >= 0).sum(), whole[1], (r >= 0).sum()))


def test_wide_rows_are_the_narrow_ones(spark):
    rows = catalog.wide_of(spark, DIR, catalog.T1)
    narrow = wide.wide(catalog.resp_of(spark, DIR, catalog.T1), catalog.T1, catalog.key_of(spark, DIR))
    assert sorted(map(tuple, rows.drop("_at").collect())) == sorted(map(tuple, narrow.collect()))


def test_agreement_of_narrow_rows_is_that_of_cells(spark):
    """Every two systems, held against the measures with the one as the key."""
    resp = catalog.resp_of(spark, DIR, (1, 8, 15))
    got = {(r["s1"], r["s2"], r["measure"]): r["f"] for r in evaluate.agreement(resp).collect()}
    want = {}
    for a, b in ((1, 8), (1, 15), (8, 15)):
        key = resp.where(f"system_id = {a}").drop("system_id")
        for r in evaluate.report(measures.all_parts(key, resp.where(f"system_id = {b}"))).collect():
            want[a, b, r["measure"]] = r["f"]
    assert got == pytest.approx(want)


@pytest.mark.parametrize("name", ["agree_all_pairs", "agree_extremes", "agree_extremes_avg3"])
def test_agreement_shuffles_mentions_and_not_pairs_of_systems(spark, name):
    assert exchanges_of_mentions(catalog.QUERIES[name](spark, DIR), last=int(name != "agree_all_pairs")) <= 4


def test_documents_larger_than_a_chunk_and_null_ids(spark, monkeypatch):
    monkeypatch.setattr(wide, "CHUNK", 3)
    rows = [(d, m, m % 2) for d in (None, 1, 2) for m in range(8)]
    key = spark.createDataFrame(rows, "doc_id bigint, mention_id bigint, entity_id bigint")
    assert [len(c.doc) for c in wide.chunks(wide.dealt(key).repartition(1).sortWithinPartitions("doc_id", "mention_id").toArrow().to_batches(4), ["entity_id"])] == [8, 8, 8]


def random_chunk(seed):
    """A chunk of small and large documents, and what each system says of each mention of each document."""
    rng = random.Random(seed)
    n, doc, mention, said = rng.choice((2, 3, 6)), [], [], []
    for d in range(9):
        size = rng.choice((2, 5, 9, 40))
        for m in range(rng.choice((1, 2, 5, 9, 15, 70, 130))):
            doc.append(d), mention.append(3 * m + 1)
            said.append([rng.randrange(size) if rng.random() < 0.6 else 1000 + m if rng.random() < 0.5 else None for _ in range(n)])
    columns = {wide.column(s): (np.array([x[s] or 0 for x in said]), np.array([x[s] is not None for x in said])) for s in range(n)}
    columns[wide.KEY] = np.array([x % 3 for x in mention]), np.ones(len(doc), bool)
    return wide._chunk(np.array(doc), np.array(mention), columns), said, n, rng


@pytest.mark.parametrize("seed", range(12))
def test_growth_by_masks_is_the_sparse_kernel(seed):
    c, said, n, rng = random_chunk(seed)
    v = Voting(up=rng.choice((1, 2)), theta=rng.choice((0, 0, 1, 2)), weights=rng.choice(({}, {0: 3, 1: 2})))
    got = manygrowth.grow(c, list(range(n)), v)
    for d in range(9):
        rows = np.flatnonzero(c.doc == d).tolist()
        systems = {s: {r: said[r][s] for r in rows if said[r][s] is not None} for s in range(n)}
        owner, _ = sparse_growth(systems, sorted({r for e in systems.values() for r in e}), v)
        assert {r: got[r] for r in rows if got[r] >= 0} == owner


@pytest.mark.parametrize("seed", range(6))
def test_sweep_is_growth_at_each_threshold(seed):
    c, _, n, _ = random_chunk(seed)
    sweep = manygrowth.Sweep(2 * n)
    manygrowth.grow(c, list(range(n)), Voting(), sweep)
    for t, (kept, merges) in enumerate(zip(np.cumsum(sweep.kept), np.cumsum(sweep.merges)[:-1])):
        link = wide.sums(c.lead[wide.KEY], manygrowth.grow(c, list(range(n)), Voting(theta=t)), c.number, ("link",))["link"]
        assert (kept, merges) == (link[0], link[3])


@pytest.mark.parametrize("name", ["pool_sizes", "table_pools_link", "pool_sizes_long", "pool_sizes_long_all", "pool_sizes_lines_all", "pool_sizes_best_theta", "table_pools_best_theta", "pool_sizes_long_best_theta"])
def test_ensembles_grow_and_are_scored_behind_one_exchange_of_the_key(spark, name):
    lines = int("lines" in name)  # its mentions are numbered by a window first
    assert exchanges_of_mentions(catalog.QUERIES[name](spark, DIR)) <= 3 + lines


def test_gains_come_from_one_pass(spark):
    rows = catalog.wide_of(spark, DIR)
    assert exchanges_of_mentions(manygrowth.ensemble_sums(rows, {101: catalog.T1}, ("link",), Voting(), beside=catalog.T1)) <= 2
    assert "measures.all_parts" not in inspect.getsource(catalog.gain_vs_best)


@pytest.mark.parametrize("seed", range(4))
def test_large_documents_grow_by_classes_with_the_same_result(seed):
    """A document in which nearly all pairs share an entity; the heap of the sparse kernel holds them all."""
    rng = random.Random(seed)
    rows = [(s, m, rng.randrange(4)) for s in range(3) for m in range(150) if rng.random() < 0.9]
    columns = dict(zip(("system_id", "mention_id", "entity_id"), map(list, zip(*rows))))
    owner, log, _ = growth.grow_document(columns, Voting(), True)
    assert growth.grow_document(columns, Voting(), True, counted=False)[0] == owner and log


def test_a_document_of_ten_thousand_mentions_grows_without_its_pairs():
    """Twenty-five million pairs share an entity here."""
    n = 10_000
    columns = {"system_id": [s for s in range(2) for _ in range(n)], "mention_id": [*range(n)] * 2, "entity_id": [m % 4 for m in range(n)] + [m // 7 % 4 for m in range(n)]}
    start = time.process_time()
    owner, _, support = growth.grow_document(columns, Voting(), True, counted=False)
    assert len(owner) == len(support) == n and time.process_time() - start < 20


def test_coassociation_meets_pairs_inside_a_kernel(spark, monkeypatch):
    assert exchanges_of_mentions(catalog.coassoc_components(spark, DIR)) <= 1
    resp = catalog.resp_of(spark, DIR, catalog.T1)
    want = sorted(map(tuple, catalog.coassoc_components(spark, DIR).collect()))
    assert sorted(map(tuple, evaluate.coassociation(resp).collect())) == want
    monkeypatch.setattr(wide, "MET", 16)  # several blocks to a document
    c = random_chunk(3)[0]
    blocks = wide.joined(c, ["s0", "s1"], 0.5)
    monkeypatch.undo()
    assert (blocks == wide.joined(c, ["s0", "s1"], 0.5)).all()
