"""Expected affordable bids under outstanding clicks: exact values and interval bounds.

An outstanding ad is (price, ctr); S is the sum of the prices of the ads that get clicked.  The
throttled bid is the mean of min(b, max(0, beta - S) / m).
"""

from __future__ import annotations

import math
from itertools import product

Ad = tuple[int, float]


def affordable(spent: float, bid: int, budget: int, auctions: int) -> float:
    return min(bid, max(0, budget - spent) / auctions)


def spend_distribution(ads: list[Ad], budget: int) -> dict[int, float]:
    """Chances of min(budget, S): at most min(2 ** ads, budget + 1) values."""
    dist = {0: 1.0}
    for price, ctr in ads:
        new: dict[int, float] = {}
        for spent, p in dist.items():
            new[spent] = new.get(spent, 0.0) + p * (1 - ctr)
            more = min(spent + price, max(budget, 0))
            new[more] = new.get(more, 0.0) + p * ctr
        dist = new
    return dist


def throttle_exact(bid: int, budget: int, auctions: int, ads: list[Ad], method: str = "dp") -> float:
    """The throttled bid, by the distribution of the spend or by all outcomes."""
    if auctions <= 0:
        raise ValueError("an advertiser in no auction has no throttled bid")
    if budget <= 0:
        return 0.0
    if sum(p for p, _ in ads) <= budget - auctions * bid:
        return float(bid)
    if method == "enumerate":
        total = 0.0
        for clicks in product((0, 1), repeat=len(ads)):
            chance = math.prod(c if x else 1 - c for x, (_, c) in zip(clicks, ads, strict=True))
            total += chance * affordable(sum(p for x, (p, _) in zip(clicks, ads, strict=True) if x), bid, budget, auctions)
        return total
    return sum(p * affordable(s, bid, budget, auctions) for s, p in spend_distribution(ads, budget).items())


def _tail(t: float, squares: float, variance: float, tail: str) -> float:
    """Upper bound of the chance to be t > 0 beyond the mean."""
    hoeffding = math.exp(-2 * t * t / squares) if squares > 0 else 0.0
    chebyshev = variance / (variance + t * t) if variance > 0 else 0.0
    return {"hoeffding": hoeffding, "chebyshev": chebyshev, "best": min(hoeffding, chebyshev)}[tail]


def prob_bounds(x: float, ads: list[Ad], variant: str = "sound", tail: str = "hoeffding") -> tuple[float, float]:
    """Bounds of Pr(S < x).

    ``printed`` treats the mean as a median and counts S = x as below x; it can exclude the true value
    and is kept to show that."""
    omega = sum(p for p, _ in ads)
    mean = sum(p * c for p, c in ads)
    squares = sum(p * p for p, _ in ads)
    variance = sum(p * p * c * (1 - c) for p, c in ads)
    if variant == "printed":
        if omega <= x:
            return 1.0, 1.0
        tail_value = math.exp(-2 * (x - mean) ** 2 / squares) if squares else 0.0
        return (max(0.5, 1 - tail_value), 1.0) if x >= mean else (0.0, min(0.5, tail_value))
    if x <= 0:
        return 0.0, 0.0
    low = 1.0 if omega < x else 0.0 if x <= mean else 1 - _tail(x - mean, squares, variance, tail)
    high = 1.0 if x >= mean else _tail(mean - x, squares, variance, tail)
    return low, high


def range_prob_bounds(x: float, y: float, ads: list[Ad], **options) -> tuple[float, float]:
    """Bounds of Pr(x <= S < y)."""
    (lx, ux), (ly, uy) = prob_bounds(x, ads, **options), prob_bounds(y, ads, **options)
    return max(0.0, ly - ux), min(1.0, max(0.0, uy - lx))


def partial_mean_bounds(x: float, y: float, ads: list[Ad], **options) -> tuple[float, float]:
    """Bounds of the mean of S where x <= S < y, and 0 elsewhere."""
    low, high = range_prob_bounds(x, y, ads, **options)
    return max(0.0, x) * low, max(0.0, y) * high


def _interval(bid: int, budget: float, auctions: int, ads: list[Ad], form: str, **options) -> tuple[float, float]:
    if budget <= 0:
        return 0.0, 0.0
    edge = budget - auctions * bid
    if sum(p for p, _ in ads) <= edge:
        return float(bid), float(bid)
    if not ads:
        value = affordable(0, bid, budget, auctions)
        return value, value
    (l1, u1), (_, ub) = prob_bounds(edge, ads, **options), prob_bounds(budget, ads, **options)
    if form == "joint":
        return bid * l1, min(bid, budget / auctions) * ub
    low, high = range_prob_bounds(edge, budget, ads, **options)
    m_low, m_high = partial_mean_bounds(edge, budget, ads, **options)
    lo = bid * l1 + budget / auctions * low - m_high / auctions
    hi = bid * u1 + budget / auctions * high - m_low / auctions
    return min(bid, max(0.0, lo)), min(bid, max(0.0, hi))


ORDERS = {
    "price_desc": lambda a: (-a[0], a[1]),
    "price_asc": lambda a: (a[0], a[1]),
    "ctr": lambda a: (-a[1], -a[0]),
    "random": lambda a: ((a[0] * 2654435761 + int(a[1] * 1e6) * 40503) % 65521, a[0]),
}


def throttle_bounds(bid: int, budget: int, auctions: int, ads: list[Ad], depth: int = 0, form: str = "joint", order: str = "price_desc", variant: str = "sound", tail: str = "hoeffding") -> tuple[float, float]:
    """Interval of the throttled bid after conditioning on the first ``depth`` ads of the order.

    Outcomes of equal spend are one; outcomes that are surely broke or surely affordable are closed.
    At full depth the two ends meet in the exact value."""
    ordered = sorted(ads, key=ORDERS[order])
    depth = min(depth, len(ordered))
    states = {0: 1.0}
    for price, ctr in ordered[:depth]:
        new: dict[int, float] = {}
        for spent, p in states.items():
            if spent >= budget:
                new[spent] = new.get(spent, 0.0) + p
                continue
            new[spent] = new.get(spent, 0.0) + p * (1 - ctr)
            new[spent + price] = new.get(spent + price, 0.0) + p * ctr
        states = new
    lo = hi = 0.0
    for spent, p in states.items():
        a, b = _interval(bid, budget - spent, auctions, ordered[depth:], form, variant=variant, tail=tail)
        lo += p * a
        hi += p * b
    return lo, hi


def compare_throttled(one: tuple, two: tuple, **options) -> tuple[int, int]:
    """(sign, depth): which of two (bid, budget, auctions, ads) has the larger throttled bid, refined
    only until their intervals part; 0 if equal at full depth."""
    most = max(len(one[3]), len(two[3]))
    for depth in range(most + 1):
        a, b = (throttle_bounds(*x, depth=depth, **options) for x in (one, two))
        if a[0] > b[1]:
            return 1, depth
        if b[0] > a[1]:
            return -1, depth
    return 0, most
