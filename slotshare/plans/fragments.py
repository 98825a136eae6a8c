"""Stage one of sharing: advertisers with the same phrases, and the phrase clusters planned apart."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

CLUSTER = 8


def signatures(interest: DataFrame) -> DataFrame:
    """(advertiser_id, signature): the sorted phrases of each advertiser."""
    return interest.groupBy("advertiser_id").agg(F.array_sort(F.collect_set("phrase_id")).alias("signature"))


def fragments(interest: DataFrame, method: str = "hash") -> DataFrame:
    """(signature, size): classes of advertisers that are in the same interest sets; at most one per
    advertiser.  ``sorted`` groups by an ordered index instead of a hash table."""
    rows = signatures(interest)
    if method == "sorted":
        rows = rows.repartition("signature").sortWithinPartitions("signature")
    return rows.groupBy("signature").agg(F.count("*").alias("size"))


def phrase_clusters(interest: DataFrame, size: int = CLUSTER, by: str = "size") -> DataFrame:
    """(phrase_id, cluster, bit, advertisers): phrases in groups of ``size``, so that a membership
    string fits a long.  Phrases are ordered by the number of advertisers, as large sets share most; or
    by ``overlap``, for which phrases with the same least hashes of their advertisers stand together.
    The catalogue of phrases is small by nature; its numbering is the only sort in one partition."""
    least = [F.min(F.xxhash64("advertiser_id", F.lit(i))).alias(f"h{i}") for i in range(3)]
    counts = interest.groupBy("phrase_id").agg(F.count("*").alias("advertisers"), *least)
    first = [F.desc("advertisers")] if by == "size" else [F.asc(f"h{i}") for i in range(3)]
    order = F.row_number().over(Window.orderBy(*first, "phrase_id")) - 1
    return counts.withColumn("o", order).select("phrase_id", F.expr(f"cast(o div {size} as int)").alias("cluster"), (F.col("o") % size).cast("int").alias("bit"), "advertisers")


def masks(interest: DataFrame, clusters: DataFrame) -> DataFrame:
    """(cluster, mask, advertiser_id): membership strings as bits; one aggregation on the edges."""
    edges = interest.select("phrase_id", "advertiser_id").join(clusters.select("phrase_id", "cluster", "bit"), "phrase_id")
    return edges.groupBy("cluster", "advertiser_id").agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("bit"))).alias("mask"))


def cluster_fragments(member_masks: DataFrame) -> DataFrame:
    """(cluster, mask, size)."""
    return member_masks.groupBy("cluster", "mask").agg(F.count("*").alias("size"))


def normalise_queries(interest: DataFrame) -> DataFrame:
    """(phrase_id, canonical_phrase_id, advertisers): phrases of equal interest sets share the lowest
    id.  Sets are compared by size and two order-free digests, not moved whole."""
    digest = interest.groupBy("phrase_id").agg(F.count("*").alias("advertisers"), F.bit_xor(F.xxhash64("advertiser_id")).alias("x"), F.sum(F.xxhash64("advertiser_id", F.lit(1)).cast("decimal(38,0)")).alias("y"))
    same = Window.partitionBy("advertisers", "x", "y")
    return digest.select("phrase_id", F.min("phrase_id").over(same).alias("canonical_phrase_id"), "advertisers")


def search_rates(searches: DataFrame, width_micros: int) -> DataFrame:
    """(phrase_id, sr): the share of rounds in which each phrase is searched."""
    from ..sources.market import micros

    rounds = searches.select(F.expr("0").alias("z"), (F.floor(micros(F.col("ts")) / width_micros)).alias("round_id"), "phrase_id").select("round_id", "phrase_id").distinct()
    total = rounds.agg(F.countDistinct("round_id").alias("n"))
    return rounds.groupBy("phrase_id").agg(F.count("*").alias("c")).crossJoin(F.broadcast(total)).select("phrase_id", F.round(F.col("c") / F.col("n"), 6).alias("sr"))
