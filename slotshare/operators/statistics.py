"""Statistics that bidding programs ask for, and overlaps of interest."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def phrase_set_stats(phrase_sets: DataFrame, interest: DataFrame, bids: DataFrame, searches: DataFrame) -> DataFrame:
    """(set_name, phrases, advertisers, max_bid, mean_bid, searches, searchers) for named sets of
    phrases; an advertiser or a user in several phrases of a set counts once.

    Distinct members come from one aggregation before any statistics."""
    sets = phrase_sets
    members = interest.select("phrase_id", "advertiser_id").join(sets, "phrase_id").select("set_name", "advertiser_id").distinct()
    by_bid = members.join(bids, "advertiser_id").groupBy("set_name").agg(F.count("*").alias("advertisers"), F.max("bid").alias("max_bid"), F.round(F.avg("bid"), 6).alias("mean_bid"))
    by_search = searches.join(sets, "phrase_id").groupBy("set_name").agg(F.count("*").alias("searches"), F.countDistinct("user_id").alias("searchers"))
    sizes = phrase_sets.groupBy("set_name").agg(F.count("*").alias("phrases"))
    return sizes.join(by_bid, "set_name", "left").join(by_search, "set_name", "left")


def approximate_searchers(phrase_sets: DataFrame, searches: DataFrame) -> DataFrame:
    """(set_name, searchers): from one mergeable sketch per phrase, so any set of phrases is answered
    without reading searches again."""
    sketches = searches.groupBy("phrase_id").agg(F.hll_sketch_agg("user_id").alias("sketch"))
    return sketches.join(phrase_sets, "phrase_id").groupBy("set_name").agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("searchers"))


def rollup_bids(customers: DataFrame, nations: DataFrame, bids: DataFrame) -> DataFrame:
    """Bids by region and nation, with subtotals: laminar sets share through grouping sets."""
    rows = customers.join(bids, F.col("c_custkey") == F.col("advertiser_id")).join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey"))
    return rows.rollup("n_regionkey", "n_name").agg(F.count("*").alias("advertisers"), F.sum("bid").alias("sum_bid"), F.max("bid").alias("max_bid"))


def overlap_pairs(interest: DataFrame) -> DataFrame:
    """(a, b, common, jaccard) of phrase pairs that share advertisers.

    Advertisers are first folded into fragments, so a pair is counted per class of equal advertisers
    and not per advertiser."""
    from ..plans.fragments import fragments

    classes = fragments(interest)
    left = classes.select("signature", "size", F.explode("signature").alias("a"))
    pairs = left.select("a", "size", F.explode("signature").alias("b")).where("a < b").groupBy("a", "b").agg(F.sum("size").alias("common"))
    sizes = interest.groupBy("phrase_id").agg(F.count("*").alias("n"))
    both = pairs.join(sizes.select(F.col("phrase_id").alias("a"), F.col("n").alias("na")), "a").join(sizes.select(F.col("phrase_id").alias("b"), F.col("n").alias("nb")), "b")
    return both.select("a", "b", "common", F.round(F.col("common") / (F.col("na") + F.col("nb") - F.col("common")), 6).alias("jaccard"))
