"""Shared merge-sort plans, and the on-demand network that runs them."""

from __future__ import annotations

import heapq
import math
from array import array
from collections import deque
from collections.abc import Mapping
from dataclasses import dataclass, field

import numpy as np


def sort_saving(rates: list[float]) -> float:
    """Expected occurrences beyond the first among independent phrases."""
    miss = math.prod(1 - r for r in rates)
    return sum(rates) - 1 + miss


class Pairs(Mapping):
    """Children of the inner nodes, which follow one another from ``start`` on: two numbers each."""

    def __init__(self):
        self.start, self.left, self.right = 0, array("i"), array("i")

    def __getitem__(self, node: int) -> tuple[int, int]:
        if node not in self:
            raise KeyError(node)
        return self.left[node - self.start], self.right[node - self.start]

    def __contains__(self, node) -> bool:
        return self.start <= node < self.start + len(self.left)

    def __iter__(self):
        return iter(range(self.start, self.start + len(self.left)))

    def __len__(self) -> int:
        return len(self.left)


@dataclass
class SortPlan:
    """Nodes over leaves (advertisers), which come first; ``serves[i]`` are the phrases whose tree has node i.
    A node takes some dozen bytes, as there are as many as advertisers."""

    sizes: array = field(default_factory=lambda: array("i"))
    leaves: array = field(default_factory=lambda: array("q"))
    serves: list[frozenset[int]] = field(default_factory=list)
    children: Pairs = field(default_factory=Pairs)
    roots: dict[int, int] = field(default_factory=dict)

    def leaf(self, advertiser: int, serves: frozenset[int]) -> int:
        self.sizes.append(1)
        self.leaves.append(advertiser)
        self.serves.append(serves)
        self.children.start = len(self.leaves)
        return len(self.sizes) - 1

    def merge(self, left: int, right: int, serves: frozenset[int]) -> int:
        self.sizes.append(self.sizes[left] + self.sizes[right])
        self.serves.append(serves)
        self.children.left.append(left)
        self.children.right.append(right)
        return len(self.sizes) - 1

    def members(self, node: int) -> list[int]:
        """Advertisers below a node."""
        found, stack = [], [node]
        while stack:
            at = stack.pop()
            if at in self.children:
                stack.extend(self.children[at])
            else:
                found.append(self.leaves[at])
        return sorted(found)


def plan_shared_sort(interest: Mapping, rates: dict[int, float], share: bool = True) -> SortPlan:
    """Bottom-up: merge the two roots of equal size that have phrases in common and whose node saves
    most in expectation, as long as any saves; then close each phrase's tree, smallest roots first.
    ``interest`` has the advertisers of each phrase, in any collection of numbers.

    A node is open for the phrases in which it still is a root; a merge takes its phrases from both
    sides.  The roots open for a phrase hold each of its advertisers once, so two that share a phrase
    are disjoint.  Roots with the same open phrases and size are alike: the search runs over pairs of such
    classes.  A pair has one entry in the heap, which is no later than its two first roots demand: if these
    have changed when the entry comes up, it goes back with what they are now.  So the heap grows with the
    classes, and not with the advertisers.
    """
    plan = SortPlan()
    phrases = sorted(interest)
    found = [np.fromiter(interest[q], dtype=np.int64, count=len(interest[q])) for q in phrases]
    everyone = np.unique(np.concatenate(found)) if found else np.zeros(0, np.int64)
    kinds: dict[frozenset[int], frozenset[int]] = {}
    same = lambda s: kinds.setdefault(s, s)
    kind = np.zeros(len(everyone), dtype=np.int64)
    several: list[frozenset[int]] = [same(frozenset())]
    for q, ids in zip(phrases, found, strict=True):
        # the sets of phrases so far, with and without this one
        held = np.zeros(len(everyone), dtype=bool)
        held[np.searchsorted(everyone, ids)] = True
        old, kind = np.unique(2 * kind + held, return_inverse=True)
        several = [same(several[x >> 1] | {q}) if x & 1 else several[x >> 1] for x in old.tolist()]
    classes: dict[tuple[int, frozenset[int]], deque[int]] = {}
    by_size: dict[int, set[frozenset[int]]] = {}
    heap: list[tuple] = []
    latest: dict[tuple, tuple] = {}
    saving: dict[frozenset[int], float] = {}
    changed: set[tuple[int, frozenset[int]]] = set()
    names: dict[frozenset[int], tuple[int, ...]] = {}

    def put(node: int, of: frozenset[int]) -> None:
        if of:
            key = (plan.sizes[node], of)
            if key not in classes:
                classes[key] = deque()
                by_size.setdefault(key[0], set()).add(of)
                names[of] = tuple(sorted(of))
            classes[key].append(node)
            if len(classes[key]) < 3:  # a later root is not among the two first
                changed.add(key)

    def take(key: tuple[int, frozenset[int]]) -> None:
        queue = classes[key]
        before = queue[0], queue[1] if len(queue) > 1 else None
        queue.popleft()
        if queue and (queue[0] < before[0] or len(queue) > 1 and (before[1] is None or queue[1] < before[1])):
            changed.add(key)

    def entry(size: int, p: frozenset[int], r: frozenset[int]) -> tuple | None:
        both = same(p & r)
        left, right = classes[size, p], classes[size, r]
        if len(both) < 2 or not left or not right or p is r and len(left) < 2:
            return None
        if both not in saving:
            saving[both] = sort_saving([rates[q] for q in both])
        u, v = left[0], left[1] if p is r else right[0]
        if u > v:
            u, v, p, r = v, u, r, p
        return -2 * size * saving[both], -size, u, v, names[p], names[r]

    def offer(size: int, p: frozenset[int], r: frozenset[int]) -> None:
        pair = (size, p, r) if names[p] <= names[r] else (size, r, p)
        now = entry(*pair)
        if now is not None and (pair not in latest or now < latest[pair]):
            latest[pair] = now
            heapq.heappush(heap, now)

    for a, x in zip(everyone.tolist(), kind.tolist(), strict=True):
        put(plan.leaf(a, several[x]), several[x])
    while share:
        for size, p in changed:
            for r in by_size[size]:
                offer(size, p, r)
        changed.clear()
        if not heap or -heap[0][0] <= 1e-12:
            break
        top = heapq.heappop(heap)
        size, p, r = -top[1], same(frozenset(top[4])), same(frozenset(top[5]))
        pair = (size, p, r) if names[p] <= names[r] else (size, r, p)
        if latest.get(pair) != top:  # an earlier entry has taken its place
            continue
        del latest[pair]
        if entry(*pair) != top:
            offer(*pair)
            continue
        u, v, both = top[2], top[3], same(p & r)
        take((size, p))
        take((size, r))
        node = plan.merge(u, v, both)
        put(node, both)
        put(u, same(p - r))
        put(v, same(r - p))
        changed.update(key for key in ((size, p), (size, r)) if pair not in latest and classes[key])
    for q in phrases:
        roots = [(plan.sizes[n], n) for (_, of), nodes in classes.items() if q in of for n in nodes]
        heapq.heapify(roots)
        own = same(frozenset([q]))
        while len(roots) > 1:
            (_, u), (_, v) = heapq.heappop(roots), heapq.heappop(roots)
            node = plan.merge(u, v, own)
            heapq.heappush(roots, (plan.sizes[node], node))
        if roots:
            plan.roots[q] = roots[0][1]
    return plan


def full_sort_cost(plan: SortPlan, rates: dict[int, float]) -> tuple[int, float]:
    """Values sent by all merge operators when every phrase is sorted to the end: worst case, and in
    expectation over the phrases that occur."""
    worst, expected = 0, 0.0
    for node in plan.children:
        size = plan.sizes[node]
        worst += size
        expected += size * (1 - math.prod(1 - rates[q] for q in plan.serves[node]))
    return worst, expected


def full_sort_reads(plan: SortPlan) -> tuple[int, int]:
    """Values that operators produce, and those read again, when every phrase is sorted to the end: each
    reader of a node reads all of it, and only the first has it produced."""
    start, n = plan.children.start, len(plan.children)
    read = np.concatenate([np.array(list(plan.roots.values()), dtype=np.int64), np.frombuffer(plan.children.left, dtype=np.int32), np.frombuffer(plan.children.right, dtype=np.int32)]) if n else np.zeros(0, np.int64)
    readers = np.bincount(read[read >= start] - start, minlength=n)
    sizes = np.array(plan.sizes[start:], dtype=np.int64)
    return int(sizes[readers > 0].sum()), int((sizes * np.maximum(readers - 1, 0)).sum())


class MergeNetwork:
    """The plan's operators on demand: each keeps what it has sent, fills an empty register from its
    child and sends the larger register's value, so no value is merged before someone asks.

    Values are places in the order of all bids.  Every operator is asked for one value at least, so the
    first of each is in an array, like its registers; only what follows is in lists."""

    def __init__(self, plan: SortPlan, bids):
        self.plan = plan
        leaves = np.frombuffer(plan.leaves, dtype=np.int64) if len(plan.leaves) else np.zeros(0, np.int64)
        of = np.fromiter((bids[a] for a in plan.leaves), dtype=np.int64, count=len(leaves))
        order = np.lexsort((leaves, -of))
        place = np.empty(len(order), dtype=np.int32)
        place[order] = np.arange(len(order), dtype=np.int32)
        self.ids, self.place = array("q", leaves[order].tobytes()), array("i", place.tobytes())
        n = len(plan.children)
        self.first, self.count = array("i", bytes(4 * n)), array("i", bytes(4 * n))
        self.registers, self.read = array("i", b"\xff" * 8 * n), array("i", bytes(8 * n))
        self.rest: dict[int, array] = {}
        self.hits = 0

    @property
    def sent(self) -> dict[int, list[int]]:
        """Advertisers that each operator has sent."""
        start = self.plan.children.start
        return {start + j: [self.ids[x] for x in (self.first[j], *self.rest.get(j, ()))] for j, n in enumerate(self.count) if n}

    def at(self, node: int, i: int) -> int:
        """The i-th value that the node sends, or -1 past its end."""
        pairs = self.plan.children
        j = node - pairs.start
        if j < 0:
            return self.place[node] if i == 0 else -1
        if i < self.count[j]:
            self.hits += 1
            return self.first[j] if i == 0 else self.rest[j][i - 1]
        registers, read = self.registers, self.read
        while self.count[j] <= i:
            for side, child in ((2 * j, pairs.left[j]), (2 * j + 1, pairs.right[j])):
                if registers[side] < 0 and read[side] >= 0:
                    registers[side] = self.at(child, read[side])
                    read[side] = read[side] + 1 if registers[side] >= 0 else -1
            x, y = registers[2 * j], registers[2 * j + 1]
            if x < 0 and y < 0:
                return -1
            side = 2 * j if y < 0 or 0 <= x <= y else 2 * j + 1
            if self.count[j]:
                self.rest.setdefault(j, array("i")).append(registers[side])
            else:
                self.first[j] = registers[side]
            self.count[j] += 1
            registers[side] = -1
        return self.first[j] if i == 0 else self.rest[j][i - 1]

    def order(self, phrase: int):
        """Advertisers of a phrase by falling bid, each pulled when asked for."""
        i = 0
        while (entry := self.at(self.plan.roots[phrase], i)) >= 0:
            yield self.ids[entry]
            i += 1

    def invocations(self) -> int:
        """Values that merge operators produced; those read again do not count."""
        return sum(self.count)
