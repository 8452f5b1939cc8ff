import pytest
from pyspark.sql import functions as F

from accordant.operators import cleanup, evaluate, growth, measures, splitting, votes
from accordant.plans import example
from accordant.schema import violations
from accordant.sources import planted


def rows(df, *cols):
    return sorted(tuple(r) for r in (df.select(*cols) if cols else df).collect())


def key_and_resp(spark, key, resp):
    k = spark.createDataFrame([(1, m, e) for e, ms in enumerate(key) for m in ms], "doc_id bigint, mention_id bigint, entity_id bigint")
    r = spark.createDataFrame([(1, 1, m, e) for e, ms in enumerate(resp) for m in ms], "doc_id bigint, system_id int, mention_id bigint, entity_id bigint")
    return k, r


def test_hand_scores(spark):
    rep = evaluate.report(measures.all_parts(*key_and_resp(spark, [[1, 2, 3], [4, 5]], [[1, 2], [3, 4, 5]])))
    got = {r["measure"]: (r["recall"], r["precision"], r["f"]) for r in rep.collect()}
    assert got["link"] == pytest.approx((2 / 3, 2 / 3, 2 / 3))
    assert got["b3"] == pytest.approx((11 / 15, 11 / 15, 11 / 15))
    assert got["ceafe"] == pytest.approx((4 / 5, 4 / 5, 4 / 5))
    assert evaluate.with_mean(rep).first()["avg3"] == pytest.approx(11 / 15)


def test_identical_partitions_score_one_and_twinless_mentions_count(spark):
    rep = evaluate.report(measures.all_parts(*key_and_resp(spark, [[1, 2], [3, 4, 5]], [[1, 2], [3, 4, 5]])))
    assert {r["f"] for r in rep.collect()} == {1.0}
    rep = {r["measure"]: r for r in evaluate.report(measures.all_parts(*key_and_resp(spark, [[1, 2, 3]], [[1, 2, 9]]))).collect()}
    assert rep["link"]["recall"] == pytest.approx(1 / 2)
    assert rep["b3"]["recall"] == pytest.approx(4 / 9)
    assert rep["ceafe"]["recall"] == pytest.approx(2 / 3)


def test_measures_are_symmetric(spark):
    k, r = key_and_resp(spark, [[1, 2, 3], [4, 5], [6]], [[1, 2], [3, 4], [5, 6, 7]])
    a = evaluate.report(measures.all_parts(k, r))
    swapped = (r.drop("system_id"), k.withColumn("system_id", F.lit(1)))
    b = evaluate.report(measures.all_parts(*swapped))
    for x, y in zip(a.orderBy("measure").collect(), b.orderBy("measure").collect()):
        assert (x["recall"], x["precision"]) == pytest.approx((y["precision"], y["recall"]))


PRINTED = "pc mc|att bomb datt|n17 them|carried attacked you1 you2|we1 we2|ye yes|ali sal his|inv1 inv2"


def grouped(df):
    out = {}
    for r in df.collect():
        out.setdefault(r["entity_id"], set()).add(example.MENTIONS[r["mention_id"]])
    return {frozenset(x) for x in out.values()}


def named(text):
    return {frozenset(g.split()) for g in text.split("|")}


@pytest.mark.parametrize("measure", ["link", "b3", "avg3"])
def test_worked_example(spark, measure):
    assert grouped(example.grown_example(spark, measure=measure)) == named(PRINTED)


def test_worked_example_by_scope_of_the_lone_rule(spark):
    resp, spans = example.example_response(spark), example.example_spans(spark)
    cons = growth.consensus(resp)
    assert grouped(cleanup.clean(cons, resp, spans, scope="consensus", pool_variants=True)) == named(PRINTED)
    assert frozenset({"att", "datt"}) in grouped(cleanup.clean(cons, resp, spans, scope="consensus"))


def test_nested_cleanup_by_popularity_and_length(spark):
    spans = spark.createDataFrame([(1, 1, 0, 9), (1, 2, 0, 4), (1, 3, 5, 9)], "doc_id bigint, mention_id bigint, start int, end int")
    for popularity, stays in (((2, 1, 1), {1}), ((1, 2, 1), {2, 3}), ((1, 1, 1), {2, 3})):
        cons = spark.createDataFrame([(1, m, 1, p) for m, p in zip((1, 2, 3), popularity)], "doc_id bigint, mention_id bigint, entity_id bigint, support int")
        assert {r["mention_id"] for r in cleanup.nested(cons, spans).collect()} == stays
        assert {r["mention_id"] for r in cleanup.nested_pairwise(cons, spans).collect()} <= stays


def test_lone_mentions_need_exactly_one_popular_companion(spark):
    for companions, kept in ((0, False), (1, True), (2, False)):
        data = [(1, 1, 10, 0)] + [(1, s, m, 0) for m in range(companions) for s in (1, 2)]
        resp = spark.createDataFrame(data, "doc_id bigint, system_id int, mention_id bigint, entity_id bigint")
        cons = resp.select("doc_id", "mention_id").distinct().withColumn("entity_id", F.lit(0).cast("long"))
        assert (10 in {r["mention_id"] for r in cleanup.lone(cons, resp).collect()}) == kept


def small(spark, systems=planted.tier_systems(1)):
    key = spark.createDataFrame([(d, 100 * d + m, m % 3) for d in range(40) for m in range(1 + d % 9)], "doc_id bigint, mention_id bigint, entity_id bigint")
    return key, planted.planted(key, 5, systems)


def test_engines_agree(spark):
    _, resp = small(spark)
    want = rows(growth.consensus(resp), "doc_id", "mention_id", "entity_id")
    assert rows(growth.consensus(resp, engine="dense"), "doc_id", "mention_id", "entity_id") == want
    assert rows(growth.consensus(resp, split=True), "doc_id", "mention_id", "entity_id") == want
    assert rows(votes.grow_by_rounds(resp), "doc_id", "mention_id", "entity_id") == want


def test_result_is_a_partition_of_the_universe(spark):
    _, resp = small(spark)
    cons = growth.consensus(resp, measure="avg3")
    assert rows(cons, "doc_id", "mention_id") == rows(resp.select("doc_id", "mention_id").distinct())
    assert cons.where("entity_id > mention_id").count() == 0


def test_replay_is_a_run_at_each_threshold(spark):
    _, resp = small(spark)
    parts = growth.replay(resp, growth.merge_log(resp), [0.0, 1.0, 3.0])
    for theta in (0.0, 1.0, 3.0):
        one = parts.where(F.col("theta") == theta)
        assert rows(one, "doc_id", "mention_id", "entity_id") == rows(growth.consensus(resp, theta=theta), "doc_id", "mention_id", "entity_id")


def test_order_of_systems_does_not_matter(spark):
    _, resp = small(spark)
    turned = resp.withColumn("system_id", (10 - F.col("system_id")).cast("int"))
    assert rows(growth.consensus(turned)) == rows(growth.consensus(resp))


def test_violations(spark):
    bad = spark.createDataFrame([(1, 1, 5, 0), (1, 1, 5, 1), (None, 1, 6, 0)], "doc_id bigint, system_id int, mention_id bigint, entity_id bigint")
    assert rows(violations(bad)) == [("null key", 1), ("two entities", 1)]


def test_options_are_checked():
    for options in ({"measure": "x"}, {"view": "x"}, {"granularity": "x"}):
        with pytest.raises(ValueError):
            growth.Voting(**options)


def test_weights_by_agreement_share_a_vote(spark):
    _, resp = small(spark, (1, 2, 3))
    twins = resp.unionByName(resp.where("system_id = 1").withColumn("system_id", F.lit(9)))
    got = dict(rows(evaluate.weights_by_agreement(twins, 0.999)))
    assert got[1] == got[9] == 0.5 and got[2] == 1.0


def test_parts_are_connected_components(spark):
    resp = spark.createDataFrame([(1, 1, m, e) for m, e in ((5, 0), (4, 0), (9, 2))] + [(1, 2, 4, 1), (1, 2, 3, 1)], "doc_id bigint, system_id int, mention_id bigint, entity_id bigint")
    assert dict(rows(splitting.with_parts(resp), "mention_id", "part")) == {3: 3, 4: 3, 5: 3, 9: 9}
