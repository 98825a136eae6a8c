"""Phrases with factors of their own: shared sorting feeds the threshold algorithm."""

from __future__ import annotations

from array import array

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.sort_plan import MergeNetwork, full_sort_cost, full_sort_reads, plan_shared_sort, sort_saving
from .threshold import pull

CLUSTER = 4
RESULT = "cluster int, phrase_id int, rank int, advertiser_id long, score long, stop_stage long, random_accesses long"
COST = "cluster int, method string, worst_cost long, expected_cost double, invocations long, cache_reads long"


def sort_clusters(interest: DataFrame, size: int = CLUSTER) -> DataFrame:
    """(phrase_id, cluster): phrases in groups whose members are sorted in one worker."""
    return interest.select("phrase_id").distinct().select("phrase_id", F.expr(f"cast(phrase_id div {size} as int)").alias("cluster"))


def sort_input(interest: DataFrame, bids: DataFrame, rates: DataFrame, size: int = CLUSTER) -> DataFrame:
    rows = interest.join(bids, "advertiser_id").withColumn("cluster", F.expr(f"cast(phrase_id div {size} as int)"))
    return rows.join(rates, "phrase_id").select("cluster", "phrase_id", "advertiser_id", "bid", "factor_q", "sr")


def _tables(frame: pd.DataFrame):
    """Advertisers in order of their ids, by whose places the rest goes: places by phrase, rates, bids, factors."""
    ids = np.unique(frame["advertiser_id"].to_numpy())
    place = np.searchsorted(ids, frame["advertiser_id"].to_numpy())
    bids = np.zeros(len(ids), dtype=np.int64)
    bids[place] = frame["bid"].to_numpy()
    phrase, factor_q, sr = (frame[c].to_numpy() for c in ("phrase_id", "factor_q", "sr"))
    interest, rates, factors = {}, {}, {}
    for q in np.unique(phrase).tolist():
        own = phrase == q
        of = np.zeros(len(ids), dtype=np.int64)
        of[place[own]] = factor_q[own]
        interest[q], rates[q], factors[q] = np.unique(place[own]), float(sr[own][0]), array("q", of.tobytes())
    return ids, interest, rates, array("q", bids.tobytes()), factors


def _resolve(network: MergeNetwork, interest, bids, factors, k: int):
    for q in sorted(interest):
        own = interest[q]
        by_factor = own[np.lexsort((own, -np.frombuffer(factors[q], dtype=np.int64)[own]))]
        yield q, *pull(network.order(q), map(int, by_factor), bids, factors[q], k, "exact")


def _run(k: int, share: bool):
    def run(frame: pd.DataFrame) -> pd.DataFrame:
        ids, interest, rates, bids, factors = _tables(frame)
        network = MergeNetwork(plan_shared_sort(interest, rates, share), bids)
        cluster = int(frame["cluster"].iloc[0])
        rows = [(cluster, q, r + 1, int(ids[a]), s, stage, random) for q, best, stage, random in _resolve(network, interest, bids, factors, k) for r, (s, a) in enumerate(best)]
        return pd.DataFrame(rows, columns=[c.split()[0] for c in RESULT.split(", ")])

    return run


def run_shared_sort(rows: DataFrame, k: int, share: bool = True) -> DataFrame:
    """Top k of each phrase; the phrases of a cluster pull from one network."""
    return rows.groupBy("cluster").applyInPandas(_run(k, share), RESULT)


def _costs(k: int):
    """One plan and its network at a time."""

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        _, interest, rates, bids, factors = _tables(frame)
        cluster, rows = int(frame["cluster"].iloc[0]), []
        for name, share in (("shared", True), ("apart", False)):
            plan = plan_shared_sort(interest, rates, share)
            cost = full_sort_cost(plan, rates)
            network = MergeNetwork(plan, bids)
            for _ in _resolve(network, interest, bids, factors, k):
                pass
            rows.append((cluster, f"{name} on demand", *cost, network.invocations(), network.hits))
            del network
            rows.append((cluster, f"{name} upfront", *cost, *full_sort_reads(plan)))
        return pd.DataFrame(rows, columns=[c.split()[0] for c in COST.split(", ")])

    return run


def sort_costs(rows: DataFrame, k: int) -> DataFrame:
    """Cost of sorting shared and apart, on demand and upfront, per cluster."""
    return rows.groupBy("cluster").applyInPandas(_costs(k), COST)


def saving_pairs(rates: DataFrame) -> DataFrame:
    """(a, b, saving): expected occurrences beyond the first for each pair of phrases, in closed form."""
    other = rates.select(F.col("phrase_id").alias("b"), F.col("sr").alias("sb"))
    pairs = rates.select(F.col("phrase_id").alias("a"), F.col("sr").alias("sa")).join(F.broadcast(other), F.col("a") < F.col("b"))
    return pairs.select("a", "b", F.round(F.col("sa") + F.col("sb") - 1 + (1 - F.col("sa")) * (1 - F.col("sb")), 6).alias("saving"))


__all__ = ["run_shared_sort", "saving_pairs", "sort_clusters", "sort_costs", "sort_input", "sort_saving"]
