"""Experiments, and operators on fixtures that the given tables do not have."""

import random

import pytest
from pyspark.sql import functions as F

from slotshare import queries
from slotshare.functions import ranks
from slotshare.operators import budget, sharing
from slotshare.plans import planner
from slotshare.sources import market, store
from slotshare.streaming import rounds as stream
from tests.test_plans import instances


def test_ranks_of_a_key_that_spans_tasks(spark):
    rng = random.Random(1)
    rows = [(0 if rng.random() < 0.7 else rng.randrange(1, 5), rng.randrange(40), i) for i in range(2000)]
    frame = spark.createDataFrame(rows, "k int, v int, i int").repartition(5)
    parts = ranks.spread(frame, ["k"], [F.desc("v"), F.asc("i")], 6)
    assert parts.where("k = 0").select("part").distinct().count() > 1
    got = {(r.k, r.i): r.pos for r in ranks.ranked(frame, ["k"], [F.desc("v"), F.asc("i")], parts=6).collect()}
    for k in range(5):
        order = sorted((r for r in rows if r[0] == k), key=lambda r: (-r[1], r[2]))
        assert [got[k, r[2]] for r in order] == list(range(1, len(order) + 1))


def test_late_rows(spark):
    rng = random.Random(2)
    rows = [(i, 1000 * i + rng.randrange(60_000), i % 3) for i in range(500)]
    frame = spark.createDataFrame(rows, "search_id long, at long, phrase_id int").selectExpr("search_id", "cast(timestamp_micros(at) as timestamp_ntz) as ts", "phrase_id")
    seen, late = 0, set()
    for i, at, _ in rows:
        if seen - 5_000 > (at // 10_000 + 1) * 10_000:
            late.add(i)
        seen = max(seen, at)
    out = stream.late_rows(frame, 10_000, 5_000)
    assert {r.search_id for r in out.collect()} == late and late and out.columns == frame.columns


def test_views_for_sql(spark, folder):
    market.register_views(spark, folder, "v_")
    assert spark.sql("SELECT count(*) FROM v_interest JOIN v_bids USING (advertiser_id) JOIN v_factors USING (advertiser_id)").first()[0] == market.interest(spark, folder).count()
    assert spark.sql("SELECT max(slot) FROM v_slots").first()[0] == 4


def test_stored_plan_gives_the_same_rows(spark, folder, tmp_path):
    m = queries.Market(spark, folder)
    store.write_plan(m.plan, str(tmp_path / "plan"))
    again = spark.read.parquet(str(tmp_path / "plan"))
    asked = m.occurring.where("round_id % 7 = 0")
    want = {tuple(r) for r in m.resolve(asked, 3).collect()}
    assert {tuple(r) for r in sharing.run_shared(again, m.problem[2], m.problem[1], m.scores, asked, 3).collect()} == want and want


def test_large_plans_are_joined(spark, folder, monkeypatch):
    m = queries.Market(spark, folder)
    asked = m.occurring.where("round_id % 11 = 0")
    want = {tuple(r) for r in m.resolve(asked, 3).collect()}
    monkeypatch.setattr(sharing, "SENT_ENTRIES", 0)
    assert {tuple(r) for r in m.resolve(asked, 3).collect()} == want and want


@pytest.mark.parametrize("seed", range(10))
def test_subtracting_plans(seed):
    queries_, rates = instances(seed, n=7, m=5)
    plain = planner.plan_shared(queries_, 7, rates, disjoint=True)
    plan = planner.plan_shared(queries_, 7, rates, disjoint=True, invertible=True)
    assert not planner.violations(plan, queries_)
    assert planner.expected_cost(plan, rates) <= planner.expected_cost(plain, rates) + 1e-9
    values = [random.Random(seed).randrange(100) for _ in range(7)]
    found = list(values)
    for node in sorted(plan.children):
        u, v = plan.children[node]
        found.append(found[u] + plan.signs[node] * found[v])
    assert all(found[plan.answers[q]] == sum(x for i, x in enumerate(values) if t >> i & 1) for q, t in queries_.items())


def test_curves_rise_with_the_probability(spark, folder):
    rows = queries.QUERIES["cost_by_query_probability_seeds"](spark, folder).collect()
    for source in ("coin", "data"):
        curve = [r for r in sorted(rows, key=lambda r: r.probability) if r.source == source]
        assert len(curve) == 20
        for name in ("saved_full_mean", "saved_pruned_mean"):
            assert [r[name] for r in curve] == sorted(r[name] for r in curve)
        assert all(r.saved_full_least <= r.saved_full_mean <= r.saved_full_largest for r in curve)


def test_replanning_is_a_lower_reference(spark, folder):
    rows = queries.QUERIES["replanned_cost_rounds"](spark, folder).collect()
    apart = {r.round_id: r.merges for r in queries.QUERIES["round_cost_apart"](spark, folder).collect()}
    assert {r.round_id for r in rows} == set(apart)
    assert sum(r.replanned for r in rows) <= sum(r.offline for r in rows) < sum(apart.values())


def test_searches_compared(spark, folder):
    rows = {r.plan: r for r in queries.QUERIES["plan_search_compare"](spark, folder).collect()}
    assert all(r.extra >= 0 and r.above == r.base + r.extra for r in rows.values())
    assert rows["all pairs"].expected_cost <= rows["fragments only"].expected_cost
    assert rows["pairs of covers"].expected_cost <= 1.02 * rows["all pairs"].expected_cost


def test_subtraction_saves_merges(spark, folder):
    rows = {r.plan: r for r in queries.QUERIES["subtracting_plan_cost"](spark, folder).collect()}
    assert rows["subtracting"].merges < rows["disjoint"].merges and rows["subtracting"].subtractions > 0


def test_too_large_simulations_are_refused(spark, folder, monkeypatch):
    monkeypatch.setattr(budget, "SIMULATED", 3)
    with pytest.raises(ValueError, match="too many"):
        queries.QUERIES["policy_revenue"](spark, folder)


@pytest.mark.parametrize("listed", [2, 512])
def test_policies_from_lists_equal_the_plain_simulation(spark, listed, monkeypatch):
    rng = random.Random(5)
    people = [(a, rng.randrange(1, 60), rng.choice([0, 30, 100, 900])) for a in range(80)]
    edges = [(q, a) for q in range(5) for a in range(80) if rng.random() < 0.5]
    asked = [(r, q) for r in range(30) for q in range(5) if rng.random() < 0.6]
    monkeypatch.setattr(budget, "LISTED", listed)
    monkeypatch.setattr(budget, "SIMULATED", len(asked))  # fewer than the interests: only auctions are bound
    got = budget.policy_revenue(spark.createDataFrame(people, "advertiser_id long, bid long, budget long"), spark.createDataFrame(asked, "round_id long, phrase_id int"), spark.createDataFrame(edges, "phrase_id int, advertiser_id long"))
    by_phrase = {q: [a for p, a in edges if p == q] for q in range(5)}
    assert {tuple(r) for r in got.collect()} == {budget.simulate(p, people, asked, by_phrase) for p in budget.POLICIES} and len(edges) > len(asked)


def test_auctions_are_counted_once_an_advertiser(spark):
    rng = random.Random(6)
    edges = {(rng.choice([0, 1, 31, 63, 64, 130]), rng.randrange(40)) for _ in range(120)}
    asked = {(rng.randrange(9), rng.choice([0, 1, 31, 63, 64, 130, 700])) for _ in range(25)}
    want = {}
    for r, q in asked:
        for p, a in edges:
            if p == q:
                want[r, a] = want.get((r, a), 0) + 1
    out = budget.auction_counts(spark.createDataFrame(sorted(asked), "round_id long, phrase_id int"), spark.createDataFrame(sorted(edges), "phrase_id int, advertiser_id long"))
    assert {(r.round_id, r.advertiser_id): r.m for r in out.collect()} == want
    assert "SortMergeJoin" not in (plan := out._jdf.queryExecution().optimizedPlan().toString()) and "Join Cross" in plan


def test_products_beyond_the_range_of_doubles(spark):
    masks = spark.createDataFrame([(0, 1, a) for a in range(4)] + [(0, 3, 9)], "cluster int, mask long, advertiser_id long")
    clusters = spark.createDataFrame([(0, 0, 0), (1, 0, 1)], "phrase_id int, cluster int, bit int")
    values = spark.createDataFrame([(a, 1e-200) for a in (0, 1, 2, 3, 9)], "advertiser_id long, v double")
    got = {r.phrase_id: round(r.result, 6) for r in sharing.shared_aggregate(masks, clusters, values, "v", "log_product").collect()}
    assert got == {0: -1000, 1: -200}
