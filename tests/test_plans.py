"""Planner, covers, sort plans and costs on worked examples and random instances."""

import math
import random
from itertools import combinations

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from slotshare.plans import planner, sort_plan

SHOES = ({0: 0b011, 1: 0b101}, [200, 40, 30])  # general stores; sports stores; fashion stores


def test_shoe_stores():
    queries, sizes = SHOES
    plan = planner.plan_shared(queries, 3, {0: 1.0, 1: 1.0}, search="full")
    assert not planner.violations(plan, queries)
    assert sum(sizes) == 270 and planner.total_cost(plan, sizes) == 269
    apart = sum(sum(n for i, n in enumerate(sizes) if q >> i & 1) for q in queries.values())
    assert apart == 470 and apart - len(queries) == 468
    assert round(100 * (1 - 270 / 470), 1) == 42.6


def instances(seed, n=6, m=4):
    rng = random.Random(seed)
    found = {}
    while len(found) < m:
        target = rng.randrange(1, 1 << n)
        if target & (target - 1) and target not in found.values():
            found[len(found)] = target
    return found, {q: rng.choice([0.1, 0.5, 0.9, 1.0]) for q in found}


@pytest.mark.parametrize("seed", range(12))
@pytest.mark.parametrize("search", ["full", "pruned"])
@pytest.mark.parametrize("disjoint", [False, True])
def test_plans_are_valid_and_no_dearer_than_apart(seed, search, disjoint):
    queries, rates = instances(seed)
    plan = planner.plan_shared(queries, 6, rates, search=search, disjoint=disjoint)
    assert not planner.violations(plan, queries)
    assert planner.total_cost(plan) >= len(queries)
    assert planner.total_cost(plan) <= planner.total_cost(planner.plan_without_sharing(queries, 6))
    if disjoint:
        assert all(plan.sets[u] & plan.sets[v] == 0 for u, v in plan.children.values())


@pytest.mark.parametrize("seed", range(4))
def test_against_optimum(seed):
    queries, _ = instances(seed, n=4, m=3)
    best = planner.plan_optimal(queries, 4)
    assert not planner.violations(best, queries)
    greedy = planner.plan_shared(queries, 4, dict.fromkeys(queries, 1.0), search="full")
    extra, least = planner.total_cost(greedy) - len(queries), planner.total_cost(best) - len(queries)
    assert least <= extra <= least * (1 + math.log(4)) + 1


def test_invertible_plan_subtracts():
    queries = {0: 0b111111, 1: 0b011111}
    plan = planner.plan_shared(queries, 6, {0: 1.0, 1: 1.0}, disjoint=True, invertible=True)
    assert not planner.violations(plan, queries)


def test_greedy_cover_can_grow():
    sets = [0b000111, 0b111000, 0b000011, 0b011000]
    target = 0b111111
    assert len(planner.greedy_cover(target, sets)) == 2
    assert len(planner.greedy_cover(target, [*sets, 0b011011])) == 3


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(1, 255), min_size=1, max_size=8))
def test_greedy_cover_ratio(sets):
    target = 0
    for s in sets:
        target |= s
    greedy, best = planner.greedy_cover(target, sets), planner.minimum_cover(target, sets)
    assert len(greedy) <= len(best) * (1 + math.log(target.bit_count()))


def test_hard_instance_has_cover_cost():
    queries, n = planner.hard_instance([{1, 2}, {2, 3}, {3, 4}, {1, 4}], closed=True)
    plan = planner.plan_shared(queries, n, dict.fromkeys(queries, 1.0), search="full")
    assert not planner.violations(plan, queries)
    assert planner.total_cost(plan) == len(queries)


def test_expected_cost_by_enumeration():
    queries, rates = instances(3)
    plan = planner.plan_shared(queries, 6, rates)
    total = 0.0
    for r in range(len(queries) + 1):
        for some in combinations(queries, r):
            chance = math.prod(rates[q] if q in some else 1 - rates[q] for q in queries)
            total += chance * planner.realised_cost(plan, set(some))
    assert abs(total - planner.expected_cost(plan, rates)) < 1e-9


@given(st.lists(st.floats(0, 1), min_size=1, max_size=6))
def test_sort_saving_is_expected_repeats(rates):
    total = 0.0
    for r in range(len(rates) + 1):
        for some in combinations(range(len(rates)), r):
            chance = math.prod(x if i in some else 1 - x for i, x in enumerate(rates))
            total += chance * max(0, len(some) - 1)
    assert abs(total - sort_plan.sort_saving(rates)) < 1e-9


@pytest.mark.parametrize("seed", range(6))
@pytest.mark.parametrize("share", [True, False])
def test_merge_network_sorts(seed, share):
    rng = random.Random(seed)
    interest = {q: set(rng.sample(range(20), rng.randrange(1, 16))) for q in range(4)}
    rates = {q: rng.random() for q in interest}
    bids = {a: rng.randrange(10) for a in range(20)}
    plan = sort_plan.plan_shared_sort(interest, rates, share)
    network = sort_plan.MergeNetwork(plan, bids)
    for q, ids in interest.items():
        assert list(network.order(q)) == sorted(ids, key=lambda a: (-bids[a], a))
        assert set(plan.members(plan.roots[q])) == ids
    for node, sent in network.sent.items():
        assert len(sent) <= plan.sizes[node]
    for u, v in plan.children.values():
        assert not set(plan.members(u)) & set(plan.members(v))
    worst, expected = sort_plan.full_sort_cost(plan, rates)
    alone = sort_plan.full_sort_cost(sort_plan.plan_shared_sort(interest, rates, False), rates)
    assert network.invocations() == worst and expected <= worst
    assert (network.invocations(), network.hits) == sort_plan.full_sort_reads(plan)
    if share:
        assert expected <= alone[1] + sum(len(s) for s in interest.values())


def test_network_is_lazy():
    interest = {0: set(range(64))}
    plan = sort_plan.plan_shared_sort(interest, {0: 1.0})
    network = sort_plan.MergeNetwork(plan, {a: a for a in range(64)})
    assert next(network.order(0)) == 63
    assert network.invocations() == 63 and sort_plan.full_sort_cost(plan, {0: 1.0})[0] == 64 * 6


def test_sort_plans_take_few_bytes_an_advertiser():
    import tracemalloc

    rng = random.Random(3)
    interest = {q: set(rng.sample(range(20_000), 10_000)) for q in range(4)}
    tracemalloc.start()
    plan = sort_plan.plan_shared_sort(interest, dict.fromkeys(interest, 0.9))
    list(zip(range(50), sort_plan.MergeNetwork(plan, [a % 500 for a in range(20_000)]).order(0), strict=False))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 600 * 20_000
