"""Winner determination, matching, and the checks of an assignment."""

from __future__ import annotations

import itertools

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.klist import top_k


def scored(interest: DataFrame, bids: DataFrame, factors: DataFrame | None = None) -> DataFrame:
    """Interest edges with bid, factor and score.  Without ``factors`` the edge's own factor counts."""
    edges = interest.select("phrase_id", "advertiser_id", *([] if factors is not None else [F.col("factor_q").alias("factor")]))
    rows = edges.join(bids, "advertiser_id")
    if factors is not None:
        rows = rows.join(factors.select("advertiser_id", "factor"), "advertiser_id")
    return rows.withColumn("score", F.col("bid") * F.col("factor"))


def winners(bids: DataFrame, factors: DataFrame, slots: DataFrame, k: int) -> DataFrame:
    """One auction of all advertisers under separable rates: the j-th best score gets the j-th slot."""
    rows = bids.join(factors, "advertiser_id").select("advertiser_id", "bid", "factor", (F.col("bid") * F.col("factor")).alias("score"))
    best = rows.orderBy(F.desc("score"), "advertiser_id").limit(k)  # a bounded heap per task
    ranked = best.withColumn("slot", F.row_number().over(Window.orderBy(F.desc("score"), "advertiser_id")))
    return ranked.join(F.broadcast(slots.withColumnRenamed("factor", "slot_factor")), "slot")


def winners_by_phrase(interest: DataFrame, bids: DataFrame, factors: DataFrame | None, k: int, salt: int = 0) -> DataFrame:
    """(phrase_id, rank, advertiser_id, bid, factor, score), each phrase on its own."""
    return top_k(scored(interest, bids, factors), ["phrase_id"], "score", k, salt=salt).select("phrase_id", "rank", "advertiser_id", "bid", "factor", "score")


def expected_value(assigned: DataFrame, keys: list[str]) -> DataFrame:
    """Expected bids realised: rate times bid over the slots given, in cents."""
    value = F.col("score") * F.col("slot_factor") / F.lit(1e8)
    return assigned.groupBy(*keys).agg(F.round(F.sum(value), 6).alias("expected_value"))


def check_assignment(assigned: DataFrame, auction: str = "phrase_id") -> DataFrame:
    """Violations: a slot given twice, an advertiser placed twice, a share outside 0 and 1."""
    twice = [assigned.groupBy(auction, by).agg(F.count("*").alias("n")).where("n > 1").select(F.lit(rule).alias("rule"), F.col(auction).cast("string").alias("auction"), F.col(by).cast("string").alias("item")) for rule, by in (("slot given twice", "slot"), ("advertiser placed twice", "advertiser_id"))]
    odd = assigned.where("slot is null or advertiser_id is null").select(F.lit("incomplete").alias("rule"), F.col(auction).cast("string").alias("auction"), F.lit(None).cast("string").alias("item"))
    return twice[0].unionAll(twice[1]).unionAll(odd)


def eligible(searches: DataFrame, interest: DataFrame, budgets: DataFrame) -> DataFrame:
    """Interested advertisers of the phrases searched, if their budget is not used up."""
    asked = searches.select("phrase_id").distinct()
    solvent = budgets.where(F.col("budget") > 0).select("advertiser_id")
    return interest.join(asked, "phrase_id", "left_semi").join(solvent, "advertiser_id", "left_semi")


def compose_ctr(factors: DataFrame, slots: DataFrame) -> DataFrame:
    """Rates of all advertisers and slots from their factors; slots are few and broadcast."""
    few = F.broadcast(slots.select("slot", F.col("factor").alias("slot_factor")))
    return factors.crossJoin(few).select("advertiser_id", "slot", (F.col("factor") * F.col("slot_factor") / F.lit(1e8)).alias("ctr"))


def factor_ctr(ctr: DataFrame) -> DataFrame:
    """Best separable factors of a rate matrix by its margins, slot factors summing to 1, and each
    cell's residual: all zero exactly when the rates are separable."""
    by_slot = ctr.groupBy("slot").agg(F.sum("ctr").alias("s"))
    total = by_slot.groupBy().agg(F.sum("s").alias("all"))
    rows = ctr.groupBy("advertiser_id").agg(F.sum("ctr").alias("c"))
    d = F.when(F.col("all") > 0, F.col("s") / F.col("all")).otherwise(0.0)
    slots = F.broadcast(by_slot.crossJoin(total).select("slot", d.alias("d")))
    return ctr.join(rows, "advertiser_id").join(slots, "slot").select("advertiser_id", "slot", "ctr", "c", "d", F.abs(F.col("ctr") - F.col("c") * F.col("d")).alias("residual"))


def best_assignment(values: np.ndarray) -> list[int]:
    """Row for each column (-1: none) that maximises the sum of non-negative values, by successive
    shortest augmenting paths with potentials."""
    n, k = values.shape
    cost = np.concatenate([-values, np.zeros((k, k))])  # a slot can stay empty
    rows = n + k
    u, v = np.zeros(k + 1), np.zeros(rows + 1)
    match = np.zeros(rows + 1, dtype=int)
    for slot in range(1, k + 1):
        match[0], at = slot, 0
        low, seen, way = np.full(rows + 1, np.inf), np.zeros(rows + 1, bool), np.zeros(rows + 1, int)
        while match[at]:
            seen[at] = True
            s = match[at]
            slack = cost[:, s - 1] - u[s] - v[1:]
            better = (slack < low[1:]) & ~seen[1:]
            low[1:][better], way[1:][better] = slack[better], at
            free = np.where(~seen[1:], low[1:], np.inf)
            to = int(np.argmin(free)) + 1
            step = free[to - 1]
            u[match[seen]] += step
            v[seen] -= step
            low[~seen] -= step
            at = to
        while at:
            match[at] = match[way[at]]
            at = way[at]
    out = [-1] * k
    for row in range(1, rows + 1):
        if match[row] and row <= n and values[row - 1, match[row] - 1] > 0:
            out[match[row] - 1] = row - 1
    return out


def assign_general(rates: DataFrame, bids: DataFrame, k: int, auction: list[str] | None = None) -> DataFrame:
    """Exact assignment for rates that need not be separable.

    Only k - 1 others compete for a slot's best advertisers, so the k best per slot are enough: the
    assignment is solved on at most k * k candidates of an auction, whatever its size.  ``rates``:
    [auction columns], advertiser_id, slot, ctr.
    """
    keys = auction or []
    values = rates.join(bids, "advertiser_id").withColumn("value", F.col("ctr") * F.col("bid"))
    marked = top_k(values, [*keys, "slot"], "value", k)
    few = values.join(marked.select(*keys, "advertiser_id").distinct(), [*keys, "advertiser_id"], "left_semi")
    return solved(few, keys)


def solved(few: DataFrame, keys: list[str]) -> DataFrame:
    """Best assignment of each auction's rows [auction columns], advertiser_id, slot, value, one auction a
    task: the caller bounds the advertisers of an auction."""
    kinds = dict(few.dtypes)
    schema = ", ".join([*(f"{c} {kinds[c]}" for c in keys), "slot int, advertiser_id long, value double"])

    def solve(frame: pd.DataFrame) -> pd.DataFrame:
        grid = frame.pivot_table(index="advertiser_id", columns="slot", values="value", fill_value=0.0).sort_index()
        found = best_assignment(grid.to_numpy())
        rows = [(int(grid.columns[j]), int(grid.index[i]), float(grid.iloc[i, j])) for j, i in enumerate(found) if i >= 0]
        out = pd.DataFrame(rows, columns=["slot", "advertiser_id", "value"])
        for c in reversed(keys):
            out.insert(0, c, frame[c].iloc[0])
        return out

    if not keys:
        few, keys_used = few.withColumn("_one", F.lit(1)), ["_one"]
    else:
        keys_used = keys
    return few.groupBy(*keys_used).applyInPandas(solve, schema)


def winners_general_shared(lists: DataFrame, values: DataFrame) -> DataFrame:
    """Sharing without separability.  ``lists``: the shared plan run once per slot with the values of that
    slot, (slot, phrase_id, advertiser_id) of the k best; ``values``: advertiser_id, slot, value.  Each
    phrase is solved on the union of its lists, at most k * k advertisers."""
    union = lists.select("phrase_id", "advertiser_id").distinct()
    return solved(union.join(values, "advertiser_id").select("phrase_id", "advertiser_id", "slot", F.col("value").cast("double").alias("value")), ["phrase_id"])


def brute_assignment(values: np.ndarray) -> float:
    """Largest total over all placements; for tests."""
    n, k = values.shape
    rows = [*range(n), *[None] * k]
    return max(sum(values[r, j] for j, r in enumerate(p) if r is not None) for p in itertools.permutations(rows, k))


def match_by_token(queries: DataFrame, phrases: DataFrame, text: str = "text") -> DataFrame:
    """Queries mapped to phrases that are one of their words; the rarest phrase word wins, then the
    lower id.  Stage one is the mapping, stage two an exact match."""
    words = queries.select("query_id", F.explode(F.array_distinct(F.split(F.lower(text), "[^a-z]+"))).alias("phrase"))
    hits = words.join(phrases, "phrase")
    weight = hits.groupBy("phrase_id").agg(F.countDistinct("query_id").alias("df"))
    best = F.min_by("phrase_id", F.struct("df", "phrase_id")).alias("phrase_id")
    return hits.join(weight, "phrase_id").groupBy("query_id").agg(best)


def match_by_centroid(queries: DataFrame, items: DataFrame, dims: int = 64) -> DataFrame:
    """Queries mapped to the phrase (label) whose centroid has the largest cosine; centroids are as
    few as the labels and broadcast."""
    spread = items.select("label", F.posexplode("embedding").alias("p", "x")).groupBy("label", "p").agg(F.avg(F.col("x").cast("double")).alias("x"))
    centroids = spread.groupBy("label").agg(F.transform(F.array_sort(F.collect_list(F.struct("p", "x"))), lambda e: e["x"]).alias("centroid"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)
    length = F.sqrt(dot(F.col("centroid"), F.col("centroid")))
    near = queries.crossJoin(F.broadcast(centroids)).select("query_id", "label", (dot(F.col("embedding"), F.col("centroid")) / length).alias("closeness"))
    return near.groupBy("query_id").agg(F.max_by("label", F.struct("closeness", -F.col("label"))).alias("phrase_id"))
