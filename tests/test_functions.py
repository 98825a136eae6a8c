"""Bounds, algebra and k-lists."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from slotshare.functions import algebra, bounds, klist
from slotshare.operators import auction, pricing


def cases(n, seed=5):
    rng = random.Random(seed)
    for _ in range(n):
        ads = [(rng.randrange(1, 12), rng.random()) for _ in range(rng.randrange(0, 7))]
        yield rng.randrange(0, 20), rng.randrange(-2, 60), rng.randrange(1, 5), ads


def test_exact_methods_agree_and_bounds_hold():
    printed_misses = 0
    for bid, budget, m, ads in cases(400):
        exact = bounds.throttle_exact(bid, budget, m, ads)
        assert abs(exact - bounds.throttle_exact(bid, budget, m, ads, "enumerate")) < 1e-9
        for form in ("joint", "separate"):
            for tail in ("hoeffding", "chebyshev", "best"):
                for order in bounds.ORDERS:
                    for depth in (0, 1, 3, len(ads)):
                        lo, hi = bounds.throttle_bounds(bid, budget, m, ads, depth, form, order, tail=tail)
                        assert lo - 1e-9 <= exact <= hi + 1e-9
        lo, hi = bounds.throttle_bounds(bid, budget, m, ads, len(ads))
        assert abs(hi - lo) < 1e-9
        for x in (0, sum(p * c for p, c in ads), sum(p for p, _ in ads)):
            true = sum(p for s, p in bounds.spend_distribution(ads, 10**6).items() if s < x)
            lo, hi = bounds.prob_bounds(x, ads)
            assert lo - 1e-9 <= true <= hi + 1e-9
            lo, hi = bounds.prob_bounds(x, ads, "printed")
            printed_misses += not lo - 1e-9 <= true <= hi + 1e-9
    assert printed_misses > 0


def test_one_likely_ad_refutes_the_median_bound():
    ads = [(1, 0.9)]
    assert bounds.prob_bounds(0.9, ads, "printed")[0] >= 0.5 > 0.1
    lo, hi = bounds.prob_bounds(0.9, ads)
    assert lo <= 0.1 <= hi


def test_compare_throttled():
    for (a, b) in zip(cases(150, 1), cases(150, 2), strict=True):
        sign, _ = bounds.compare_throttled(a, b)
        x, y = (bounds.throttle_exact(*c) for c in (a, b))
        if abs(x - y) > 1e-9:
            assert sign == (1 if x > y else -1)


def test_support_is_small():
    ads = [(3, 0.5)] * 12
    assert len(bounds.spend_distribution(ads, 100)) == 13
    assert len(bounds.spend_distribution([(1 << i, 0.5) for i in range(10)], 50)) <= 51


def test_klist_is_a_semilattice(spark):
    lists = [[], [(5, 1)], [(5, 2), (4, 1)], [(9, 3), (5, 1), (1, 4)], [(5, 1), (5, 2), (1, 4)]]
    frame = spark.createDataFrame([(i, [{"score": s, "advertiser_id": a} for s, a in x]) for i, x in enumerate(lists)], "i int, l array<struct<score:bigint,advertiser_id:bigint>>")
    pairs = frame.alias("x").crossJoin(frame.alias("y"))
    merged = {(r.i, r.j): [tuple(e) for e in r.m] for r in pairs.select(F.col("x.i"), F.col("y.i").alias("j"), klist.merge_klists(F.col("x.l"), F.col("y.l"), 3).alias("m")).collect()}
    for (i, j), m in merged.items():
        assert m == merged[(j, i)]
        assert m == sorted(set(lists[i]) | set(lists[j]), key=lambda e: (-e[0], e[1]))[:3]
        if i == j or not lists[j]:
            assert m == lists[i]


def test_axioms_and_classes():
    values = list(range(5))
    assert [k for k, v in algebra.check_axioms(max, values).items() if v is None] == ["A1", "A2", "A3", "A4"]
    assert all(v is None for k, v in algebra.check_axioms(lambda a, b: (a + b) % 5, values).items() if k != "A3")
    assert algebra.check_axioms(lambda a, b: (a - b) % 5, values)["A1"]
    for a in algebra.AGGREGATES.values():
        assert algebra.sharing_complexity(a.flags) == "NP-complete"
    assert algebra.sharing_complexity((False,) * 5) == "PTime"
    assert algebra.sharing_complexity((True, True, True, False, True)) == "O(1)"
    assert algebra.sharing_complexity((True, False, False, False, False)) == "open"


def test_canonical_forms():
    e, f = (("x", "y"), "z"), ("x", ("y", "z"))
    none, semi = (False,) * 5, (True, True, True, True, False)
    assert algebra.canonical(e, none) != algebra.canonical(f, none)
    assert algebra.canonical(e, semi) == algebra.canonical((("z", "x"), ("y", "x")), semi) and algebra.same_query(e, f)
    assert algebra.canonical((("x", "x"), "y"), (True, True, False, True, True)) == "x+x+y"
    commutative = (False, False, False, True, False)
    assert len(algebra.plan_syntactic([("x", "y"), (("x", "y"), "z")])) == 2
    assert len(algebra.plan_syntactic([("x", "y"), (("y", "x"), "z")])) == 3
    assert len(algebra.plan_syntactic([("x", "y"), (("y", "x"), "z")], commutative)) == 2


def test_three_bidders(spark):
    bids = spark.createDataFrame([(1, 14), (2, 15), (3, 10)], "advertiser_id long, bid long")
    factors = spark.createDataFrame([(1, 12000), (2, 11000), (3, 13000)], "advertiser_id long, factor long")
    slots = spark.createDataFrame([(1, 3000), (2, 2000)], "slot int, factor long")
    won = auction.winners(bids, factors, slots, 2).orderBy("slot").collect()
    assert [r.advertiser_id for r in won] == [1, 2]
    assert abs(sum(r.score * r.slot_factor for r in won) / 1e8 - 8.34) < 1e-9
    rows = auction.winners_by_phrase(bids.select(F.lit(0).alias("phrase_id"), "advertiser_id"), bids, factors, 3)
    placed = pricing.placed(rows, slots)
    price = lambda rule: [round(r.price, 6) for r in pricing.price(placed, rule).orderBy("rank").collect()]
    assert price("first") == [14, 15] and price("next") == [13.75, 11.818182] and price("externality") == [11.805556, 11.818182]
    fit = auction.factor_ctr(auction.compose_ctr(factors, slots))
    assert fit.agg(F.max("residual")).first()[0] < 1e-12


@pytest.mark.parametrize("seed", range(8))
def test_assignment_is_optimal(seed):
    rng = np.random.default_rng(seed)
    values = rng.random((4, 3)).round(2) * (rng.random((4, 3)) > 0.2)
    found = auction.best_assignment(values)
    assert len({r for r in found if r >= 0}) == sum(r >= 0 for r in found)
    assert abs(sum(values[r, j] for j, r in enumerate(found) if r >= 0) - auction.brute_assignment(values)) < 1e-9
