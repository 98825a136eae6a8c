"""Every market query with SQL gives the rows of its SQL."""

import pytest

from slotshare import queries
from tests.conftest import plain


@pytest.mark.parametrize("name", list(queries.ORACLE))
def test_equals_sql(spark, duck, folder, name):
    frame = queries.QUERIES[name](spark, folder)
    rel = duck.execute(queries.ORACLE[name])
    columns = [c[0] for c in rel.description]
    want = rel.fetchall()
    assert sorted(frame.columns) == sorted(columns)
    got = [tuple(r[c] for c in columns) for r in frame.collect()]
    assert plain(got, columns) == plain(want, columns)


@pytest.mark.parametrize("name", ["shared_plan_cost", "cost_by_query_probability", "policy_revenue", "throttle_bounds_refined", "shared_sort_cost"])
def test_runs(spark, folder, name):
    rows = queries.QUERIES[name](spark, folder).collect()
    assert rows
    if name == "shared_plan_cost":
        cost = {r.plan: r for r in rows}
        assert cost["shared, expected"].expected_cost < cost["fragments only"].expected_cost < cost["apart"].expected_cost
    if name == "cost_by_query_probability":
        saved = [r.saved for r in sorted(rows, key=lambda r: r.probability)]
        assert saved == sorted(saved) and saved[-1] > 0.3  # the more certain the queries, the more is saved
    if name == "policy_revenue":
        by = {r.policy: r for r in rows}
        assert by["ignore"].forgiven >= by["expected"].forgiven
    if name == "throttle_bounds_refined":
        assert all(r.missed == 0 for r in rows if r.variant == "sound")
    if name == "shared_sort_cost":
        by = {}
        for r in rows:
            by[r.method] = by.get(r.method, 0) + r.invocations
        assert by["shared on demand"] <= by["apart on demand"] <= by["apart upfront"]


def test_policies_see_all_rounds(spark, folder):
    m = queries.Market(spark, folder)
    rounds = m.occurring.select("round_id").distinct().count()
    assert rounds > 40 and {r.rounds for r in queries.QUERIES["policy_revenue"](spark, folder).collect()} == {rounds}


def test_sort_cost_covers_all_phrases(spark, folder):
    phrases = {r.phrase_id for r in queries.Market(spark, folder).interest.select("phrase_id").distinct().collect()}
    assert {r.cluster for r in queries.QUERIES["shared_sort_cost"](spark, folder).collect()} == {p // 4 for p in phrases}


def test_changing_bids_in_all_rounds(spark, folder):
    rounds = {r.round_id for r in queries.sharing.batch_rounds(queries.Market(spark, folder).searches, 24 * queries.HOUR).select("round_id").distinct().collect()}
    got = {r.round_id for r in queries.QUERIES["shared_topk_daily_bids"](spark, folder).select("round_id").distinct().collect()}
    assert got == rounds and any(r % 10 for r in got)


def test_entry_imports():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
