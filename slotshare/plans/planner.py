"""Plans that share aggregation over the queries of one cluster.

Sets of fragments are Python integers used as bit sets.  A plan is a list of nodes, each the union of
two earlier ones; leaves are fragments.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field
from itertools import combinations

import pandas as pd


@dataclass
class Plan:
    """``sets[i]`` is the fragment set of node i, the first ``leaves`` of them single fragments;
    ``children[i]`` its two inputs; ``signs`` the sign of the second for an invertible aggregate."""

    leaves: int
    sets: list[int]
    children: dict[int, tuple[int, int]] = field(default_factory=dict)
    signs: dict[int, int] = field(default_factory=dict)
    answers: dict[int, int] = field(default_factory=dict)
    trace: list[tuple[int, int, float, bool, float]] = field(default_factory=list)

    def add(self, left: int, right: int, sign: int = 1) -> int:
        self.sets.append(self.sets[left] | self.sets[right] if sign > 0 else self.sets[left] & ~self.sets[right])
        self.children[len(self.sets) - 1] = (left, right)
        self.signs[len(self.sets) - 1] = sign
        return len(self.sets) - 1

    def levels(self) -> list[int]:
        out = [0] * len(self.sets)
        for node in sorted(self.children):
            out[node] = 1 + max(out[c] for c in self.children[node])
        return out

    def reach(self) -> dict[int, set[int]]:
        """Queries in whose computation each node is used."""
        found: dict[int, set[int]] = {i: set() for i in range(len(self.sets))}
        for query, node in self.answers.items():
            stack = [node]
            while stack:
                at = stack.pop()
                if query not in found[at]:
                    found[at].add(query)
                    stack.extend(self.children.get(at, ()))
        return found


def start(queries: dict[int, int], n_fragments: int) -> Plan:
    """The plan after stage one: fragments, and the queries that are a single one."""
    plan = Plan(n_fragments, [1 << i for i in range(n_fragments)])
    for query, target in queries.items():
        if target and target & (target - 1) == 0:
            plan.answers[query] = target.bit_length() - 1
    return plan


def greedy_cover(target: int, sets: list[int], disjoint: bool = False) -> list[int]:
    """Nodes inside the target, each time the one with most of what is uncovered; lower nodes first
    among equals.  ``disjoint`` nodes only take part for aggregates that count twice."""
    fitting = [(i, s) for i, s in enumerate(sets) if s and s & ~target == 0]
    left, chosen = target, []
    while left:
        best, gain = -1, 0
        for i, s in fitting:
            if disjoint and s & ~left:
                continue
            new = (s & left).bit_count()
            if new > gain:
                best, gain = i, new
        if best < 0:
            raise ValueError("the target has an element that no node has")
        chosen.append(best)
        left &= ~sets[best]
    return chosen


def minimum_cover(target: int, sets: list[int]) -> list[int]:
    """A smallest cover by trying sizes in turn; tiny instances only."""
    fitting = [i for i, s in enumerate(sets) if s and s & ~target == 0]
    for size in range(1, len(fitting) + 1):
        for chosen in combinations(fitting, size):
            union = 0
            for i in chosen:
                union |= sets[i]
            if union == target:
                return list(chosen)
    raise ValueError("the target has an element that no node has")


def coverage(plan: Plan, queries: dict[int, int], rates: dict[int, float] | None = None, disjoint: bool = False) -> float:
    """Total size of the greedy covers, weighted by search rates if given."""
    return sum((1.0 if rates is None else rates[q]) * (1 if q in plan.answers else len(greedy_cover(t, plan.sets, disjoint))) for q, t in queries.items())


def complete(plan: Plan, query: int, cover: list[int], shape: str = "chain") -> None:
    """Joins a cover to the query's node: one after another, or in balanced pairs."""
    nodes = list(cover)
    while len(nodes) > 1:
        if shape == "chain":
            nodes = [plan.add(nodes[0], nodes[1]), *nodes[2:]]
        else:
            nodes = [plan.add(*nodes[i : i + 2]) if i + 1 < len(nodes) else nodes[i] for i in range(0, len(nodes), 2)]
    plan.answers[query] = nodes[0]


def plan_without_sharing(queries: dict[int, int], n_fragments: int, shape: str = "chain") -> Plan:
    """Each query joins its fragments by itself: no node above the fragments is shared."""
    plan = start(queries, n_fragments)
    for query, target in queries.items():
        if query not in plan.answers:
            complete(plan, query, [i for i in range(n_fragments) if target >> i & 1], shape)
    return plan


def plan_shared(queries: dict[int, int], n_fragments: int, rates: dict[int, float], mode: str = "expected", search: str = "pruned", unit: str = "count", disjoint: bool = False, invertible: bool = False) -> Plan:
    """Greedy sharing across fragments by (expected) coverage gain.

    Each step joins the pair of nodes whose union lowers the rate-weighted sizes of the covers most;
    a pair that makes a missing query comes first.  ``search='full'`` tries all feasible pairs and
    renews greedy covers each time; ``'pruned'`` tries pairs of one current cover and replaces them in
    the covers that have both, which any cover allows.  ``unit='expected'`` divides the gain by the
    node's probability of being used.  ``disjoint`` keeps covers partitions, for aggregates that are
    not idempotent; ``invertible`` also allows one subtraction per query.  Queries are distinct sets.
    """
    weight = {q: 1.0 for q in queries} if mode == "certain" else dict(rates)
    options = (mode, search, unit, disjoint)
    plan = start(queries, n_fragments)
    known = {s: i for i, s in enumerate(plan.sets)}
    (_full if search == "full" else _pruned)(plan, queries, weight, known, unit, disjoint)
    taken = differences(queries) if invertible else {}
    if not taken:
        return plan
    # what is subtracted is a query of its own; the plan that subtracts is taken if it is cheaper
    asked = {q: t for q, t in queries.items() if q not in taken}
    for small, (_, extra) in taken.items():
        if extra not in asked.values():
            asked[("less", small)] = extra
    other = plan_shared(asked, n_fragments, {q: rates[q if q in rates else q[1]] for q in asked}, *options)
    at = {t: other.answers[q] for q, t in asked.items()}
    other.answers = {q: node for q, node in other.answers.items() if q in queries}
    for small, (large, extra) in taken.items():
        other.answers[small] = other.add(at[queries[large]], at[extra], -1)
    return min(plan, other, key=lambda p: expected_cost(p, weight))


def differences(queries: dict[int, int]) -> dict[int, tuple[int, int]]:
    """For an invertible aggregate: queries that are a larger one but for few fragments, with the larger
    one and what it has more, where one subtraction takes fewer merges.  The larger one is not such a
    query itself."""
    taken: dict[int, tuple[int, int]] = {}
    order = sorted(queries, key=lambda q: (-queries[q].bit_count(), q))
    for small in order:
        around = [(queries[q] & ~queries[small]).bit_count() for q in order]
        for extra, large in sorted(zip(around, order, strict=True)):
            fits = large != small and large not in taken and not queries[small] & ~queries[large] and extra
            if fits and extra < queries[small].bit_count() - 1:
                taken[small] = large, queries[large] & ~queries[small]
                break
    return taken


def _answer(plan: Plan, queries: dict[int, int], known: dict[int, int]) -> None:
    for query, target in queries.items():
        if query not in plan.answers and target in known:
            plan.answers[query] = known[target]


def _used(of: list[int], weight: dict[int, float]) -> float:
    miss = 1.0
    for q in of:
        miss *= 1 - weight[q]
    return max(1 - miss, 1e-9)


def _full(plan: Plan, queries, weight, known, unit, disjoint) -> None:
    while missing := [q for q in queries if q not in plan.answers]:
        covers = {q: len(greedy_cover(queries[q], plan.sets, disjoint)) for q in missing}
        best = None
        for u, v in combinations(range(len(plan.sets)), 2):
            union = plan.sets[u] | plan.sets[v]
            if union in known or disjoint and plan.sets[u] & plan.sets[v]:
                continue
            of = [q for q in missing if union & ~queries[q] == 0]
            if not of:
                continue
            gain = sum(weight[q] * (covers[q] - len(greedy_cover(queries[q], [*plan.sets, union], disjoint))) for q in of)
            if unit == "expected":
                gain /= _used(of, weight)
            makes = any(queries[q] == union for q in of)
            key = (makes, gain, union.bit_count(), -u, -v)
            if best is None or key > best[0]:
                best = (key, u, v)
        if best is None or (not best[0][0] and best[0][1] <= 0):
            query = max(missing, key=lambda q: (weight[q], -q))
            complete(plan, query, greedy_cover(queries[query], plan.sets, disjoint))
            known.update((s, i) for i, s in enumerate(plan.sets) if s not in known)
            _answer(plan, queries, known)
            plan.trace.append((-1, -1, 0.0, True, coverage(plan, queries, weight, disjoint)))
            continue
        _, u, v = best
        known[plan.sets[u] | plan.sets[v]] = plan.add(u, v)
        _answer(plan, queries, known)
        plan.trace.append((u, v, best[0][1], best[0][0], coverage(plan, queries, weight, disjoint)))


def _pruned(plan: Plan, queries, weight, known, unit, disjoint) -> None:
    _answer(plan, queries, known)
    covers = {q: set(greedy_cover(t, plan.sets, disjoint)) for q, t in queries.items() if q not in plan.answers}
    shared: dict[tuple[int, int], set[int]] = {}
    heap: list[tuple] = []

    def push(pair):
        of = sorted(shared[pair])
        gain = sum(weight[q] for q in of)
        if unit == "expected":
            gain /= _used(of, weight)
        makes = any(len(covers[q]) == 2 for q in of)
        union = plan.sets[pair[0]] | plan.sets[pair[1]]
        heapq.heappush(heap, (-makes, -gain, -union.bit_count(), pair, len(of)))

    for q, cover in covers.items():
        for pair in combinations(sorted(cover), 2):
            shared.setdefault(pair, set()).add(q)
    for pair in shared:
        push(pair)
    while covers:
        makes, gain, _, (u, v), count = heapq.heappop(heap)
        of = {q for q in shared.get((u, v), ()) if q in covers}
        if not of:
            continue
        if len(of) != count or any(len(covers[q]) == 2 for q in of) != bool(makes):
            shared[(u, v)] = of
            push((u, v))
            continue
        union = plan.sets[u] | plan.sets[v]
        node = known.get(union)
        if node is None:
            node = known[union] = plan.add(u, v)
        fresh = set()
        for q in of:
            cover = covers[q]
            cover -= {u, v}
            for w in cover:
                pair = (min(w, node), max(w, node))
                shared.setdefault(pair, set()).add(q)
                fresh.add(pair)
                for x in (u, v):
                    old = (min(w, x), max(w, x))
                    if old in shared:
                        shared[old].discard(q)
                        if len(cover) == 1:
                            fresh.add(old)
            cover.add(node)
            if len(cover) == 1:
                plan.answers[q] = node
                del covers[q]
            elif len(cover) == 2:
                fresh.add(tuple(sorted(cover)))
        shared.pop((u, v), None)
        for pair in fresh:
            if any(q in covers for q in shared.get(pair, ())):
                shared[pair] = {q for q in shared[pair] if q in covers}
                push(pair)
        left = sum(weight[q] * (len(covers[q]) if q in covers else 1) for q in queries)
        plan.trace.append((u, v, -gain, bool(makes), left))


def plan_optimal(queries: dict[int, int], n_fragments: int, most: int = 12) -> Plan:
    """A plan of least cost by iterative deepening; tiny instances only."""
    wanted = {t for t in queries.values() if t & (t - 1)}

    def search(sets: list[int], steps: list[tuple[int, int]], left: int):
        missing = wanted - set(sets)
        if not missing:
            return steps
        if len(missing) > left:
            return None
        for u, v in combinations(range(len(sets)), 2):
            union = sets[u] | sets[v]
            if union not in sets and any(union & ~t == 0 for t in missing):
                found = search([*sets, union], [*steps, (u, v)], left - 1)
                if found is not None:
                    return found
        return None

    for cost in range(len(wanted), most + 1):
        steps = search([1 << i for i in range(n_fragments)], [], cost)
        if steps is not None:
            plan = start(queries, n_fragments)
            for u, v in steps:
                plan.add(u, v)
            _answer(plan, queries, {s: i for i, s in enumerate(plan.sets)})
            return plan
    raise ValueError("no plan within the given cost")


def total_cost(plan: Plan, sizes: list[int] | None = None) -> int:
    """Merges: the nodes above the leaves, and what the fragments need inside themselves."""
    return len(plan.children) + (sum(n - 1 for n in sizes) if sizes else 0)


def expected_cost(plan: Plan, rates: dict[int, float], sizes: list[int] | None = None) -> float:
    """Expected number of merges in a round: each node's probability of being used."""
    total = 0.0
    for node, of in plan.reach().items():
        miss = 1.0
        for q in of:
            miss *= 1 - rates[q]
        weight = 1 if node in plan.children else (sizes[node] - 1 if sizes else 0)
        total += weight * (1 - miss)
    return total


def realised_cost(plan: Plan, occurring: set[int], sizes: list[int] | None = None) -> int:
    """Merges in a round with the given queries."""
    return sum((1 if node in plan.children else (sizes[node] - 1 if sizes else 0)) for node, of in plan.reach().items() if of & occurring)


def violations(plan: Plan, queries: dict[int, int]) -> list[str]:
    """What is wrong with a plan: inputs that are no earlier nodes, labels that are no union of the
    inputs, queries without a node of their set."""
    wrong = []
    for node, (u, v) in plan.children.items():
        if not (0 <= u < node and 0 <= v < node and u != v):
            wrong.append(f"node {node}: inputs {u}, {v}")
        elif plan.signs[node] > 0 and plan.sets[node] != plan.sets[u] | plan.sets[v]:
            wrong.append(f"node {node}: label is no union")
        elif plan.signs[node] < 0 and (plan.sets[v] & ~plan.sets[u] or plan.sets[node] != plan.sets[u] & ~plan.sets[v]):
            wrong.append(f"node {node}: label is no difference")
    for node in range(plan.leaves, len(plan.sets)):
        if node not in plan.children:
            wrong.append(f"node {node}: no inputs")
    for query, target in queries.items():
        if query not in plan.answers or plan.sets[plan.answers[query]] != target:
            wrong.append(f"query {query}: not computed")
    return wrong


# --- clusters of phrases, one per task -------------------------------------------------------------

NODES = "cluster int, node_id int, level int, kind string, members array<int>, n_advertisers long, left_child int, right_child int, sign int, phrases array<int>, answers array<int>"
TRACE = "cluster int, step int, left_node int, right_node int, gain double, completes boolean, coverage_after double"


def problem_of(frame: pd.DataFrame) -> tuple[dict[int, int], dict[int, float], list[int], list[int]]:
    """(queries, rates, fragment sizes, fragment masks) from rows of a cluster: fragments with
    ``mask`` and ``size``, and phrases with ``phrase_id``, ``bit`` and ``sr``."""
    pieces = frame[frame["mask"].notna()].sort_values("mask")
    asked = frame[frame["phrase_id"].notna()].sort_values("phrase_id")
    fragment_masks = [int(x) for x in pieces["mask"]]
    queries, rates = {}, {}
    for row in asked.itertuples():
        bits = sum(1 << i for i, m in enumerate(fragment_masks) if m >> int(row.bit) & 1)
        if bits:
            queries[int(row.phrase_id)] = bits
            rates[int(row.phrase_id)] = float(row.sr)
    return queries, rates, [int(x) for x in pieces["size"]], fragment_masks


def canonical(queries: dict[int, int], rates: dict[int, float]) -> tuple[dict[int, int], dict[int, float], dict[int, int]]:
    """Queries without duplicates, the chance that any duplicate occurs, and each query's stand-in."""
    first: dict[int, int] = {}
    alias: dict[int, int] = {}
    miss: dict[int, float] = {}
    for q in sorted(queries):
        alias[q] = first.setdefault(queries[q], q)
        miss[alias[q]] = miss.get(alias[q], 1.0) * (1 - rates[q])
    return {q: queries[q] for q in miss}, {q: 1 - m for q, m in miss.items()}, alias


def make_plan(kind: str, queries: dict[int, int], n_fragments: int, rates: dict[int, float], **options) -> Plan:
    return plan_without_sharing(queries, n_fragments) if kind == "fragments" else plan_shared(queries, n_fragments, rates, **options)


def node_rows(kind: str = "shared", **options):
    """For ``applyInPandas``: the nodes of a cluster's plan."""

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        queries, rates, sizes, fragment_masks = problem_of(frame)
        few, chance, alias = canonical(queries, rates)
        plan = make_plan(kind, few, len(sizes), chance, **options)
        levels, reach = plan.levels(), plan.reach()
        cluster, rows = int(frame["cluster"].iloc[0]), []
        for i, s in enumerate(plan.sets):
            members = [k for k in range(len(sizes)) if s >> k & 1]
            left, right = plan.children.get(i, (None, None))
            of = sorted(q for q, a in alias.items() if a in reach[i])
            answers = sorted(q for q, a in alias.items() if plan.answers[a] == i)
            rows.append((cluster, i, levels[i], "fragment" if i < plan.leaves else "inner", members, sum(sizes[k] for k in members), left, right, plan.signs.get(i), of, answers))
        out = pd.DataFrame(rows, columns=[c.split()[0] for c in NODES.split(", ")])
        for c in ("left_child", "right_child", "sign"):
            out[c] = out[c].astype("Int32")
        return out

    return run


def trace_rows(frame: pd.DataFrame) -> pd.DataFrame:
    """For ``applyInPandas``: the planner's steps."""
    queries, rates, sizes, _ = problem_of(frame)
    few, chance, _ = canonical(queries, rates)
    plan = plan_shared(few, len(sizes), chance)
    cluster = int(frame["cluster"].iloc[0])
    return pd.DataFrame([(cluster, i, *step) for i, step in enumerate(plan.trace)], columns=[c.split()[0] for c in TRACE.split(", ")])


def hard_instance(sets: list[set[int]], closed: bool = False) -> tuple[dict[int, int], int]:
    """Queries by which a smallest plan would solve set cover: the sets, and their union; ``closed``
    adds the prefixes of each set, so that only the union has a cost of its own."""
    universe = sorted(set().union(*sets))
    place = {x: i for i, x in enumerate(universe)}
    wanted: list[int] = []
    for s in sets:
        bits, order = 0, sorted(s)
        for i, x in enumerate(order):
            bits |= 1 << place[x]
            if closed or i == len(order) - 1:
                wanted.append(bits)
    wanted.append((1 << len(universe)) - 1)
    return dict(enumerate(dict.fromkeys(w for w in wanted if w & (w - 1)))), len(universe)
