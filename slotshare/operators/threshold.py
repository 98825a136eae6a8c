"""The threshold algorithm: relational, pulled in a worker, and in blocks.

Per phrase, advertisers are seen in two orders, by bid and by factor.  After stage s no unseen
advertiser can beat bid at s times factor at s; once k seen scores reach that product, they are the
top k.  With ``ties='exact'`` they must exceed it, so that equal scores are ranked by id.
"""

from __future__ import annotations

import heapq
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import ranks
from ..functions.klist import top_k
from ..sources import store

TRACE = "phrase_id int, rank int, advertiser_id long, score long, stop_stage long, sorted_accesses long, random_accesses long"


def ctr_order(interest: DataFrame) -> DataFrame:
    """(phrase_id, pos, advertiser_id, factor_q): the fixed order by factor, made once offline."""
    rows = interest.select("phrase_id", "advertiser_id", "factor_q")
    return ranks.ranked(rows, ["phrase_id"], [F.desc("factor_q"), F.asc("advertiser_id")]).select("phrase_id", "pos", "advertiser_id", "factor_q")


def write_ctr_order(interest: DataFrame, name: str, buckets: int = 64) -> None:
    """The same as a table bucketed by phrase and sorted, so that rounds read it without a shuffle."""
    ctr_order(interest).write.bucketBy(buckets, "phrase_id").sortBy("phrase_id", "pos").mode("overwrite").saveAsTable(name)


def bid_order(interest: DataFrame, bids: DataFrame) -> DataFrame:
    """(phrase_id, pos, advertiser_id, bid)."""
    order = Window.partitionBy("phrase_id").orderBy(F.desc("bid"), "advertiser_id")
    return interest.select("phrase_id", "advertiser_id").join(bids, "advertiser_id").select("phrase_id", F.row_number().over(order).alias("pos"), "advertiser_id", "bid")


def shared_positions(interest: DataFrame, bids: DataFrame) -> DataFrame:
    """(phrase_id, pos, advertiser_id, bid) for all phrases from one order of all bids: each bid gets its
    place among all once, and phrases sort places only."""
    one = F.lit(0).alias("market")
    placed = ranks.ranked(bids.select(one, "advertiser_id", "bid"), ["market"], [F.desc("bid"), F.asc("advertiser_id")], "place").select("advertiser_id", "bid", "place")
    order = Window.partitionBy("phrase_id").orderBy("place")
    return interest.select("phrase_id", "advertiser_id").join(placed, "advertiser_id").select("phrase_id", F.row_number().over(order).alias("pos"), "advertiser_id", "bid")


def assert_bid_global(bids: DataFrame) -> DataFrame:
    """Advertisers with several bids: sorting cannot be shared over phrases then."""
    return bids.groupBy("advertiser_id").agg(F.countDistinct("bid").alias("bids")).where("bids > 1")


def stages(interest: DataFrame, bids: DataFrame, k: int, ties: str = "plain") -> tuple[DataFrame, DataFrame]:
    """(seen rows with score and stage, phrase_id with stop_stage), as relations."""
    by_bid = Window.partitionBy("phrase_id").orderBy(F.desc("bid"), "advertiser_id")
    by_factor = Window.partitionBy("phrase_id").orderBy(F.desc("factor_q"), "advertiser_id")
    rows = interest.join(bids, "advertiser_id").select("phrase_id", "advertiser_id", "bid", "factor_q", (F.col("bid") * F.col("factor_q")).alias("score"))
    rows = rows.withColumn("rb", F.row_number().over(by_bid)).withColumn("rc", F.row_number().over(by_factor)).withColumn("seen", F.least("rb", "rc"))
    at = rows.select("phrase_id", F.explode(F.array(F.struct(F.col("rb").alias("stage"), F.col("bid").alias("b"), F.lit(None).cast("long").alias("c")), F.struct(F.col("rc").alias("stage"), F.lit(None).cast("long").alias("b"), F.col("factor_q").alias("c")))).alias("x"))
    limits = at.groupBy("phrase_id", "x.stage").agg((F.max("x.b") * F.max("x.c")).alias("threshold"))
    # a row counts from the stage at which it is seen and its score reaches the limit.  Limits fall with
    # the stage, so the number of limits above the score tells that stage: one window over rows and
    # limits in the order of their values, and no pair of them.  The k-th row to count stops the phrase
    late = 1 if ties == "exact" else -1  # of equal values, limits stand before or after rows
    marks = limits.select("phrase_id", F.col("threshold").alias("value"), F.lit(0).alias("kind"), F.lit(None).cast("long").alias("seen"), F.lit(1).alias("limit"))
    entries = rows.select("phrase_id", F.col("score").alias("value"), F.lit(late).alias("kind"), F.col("seen").cast("long").alias("seen"), F.lit(0).alias("limit"))
    falling = Window.partitionBy("phrase_id").orderBy(F.desc("value"), "kind").rowsBetween(Window.unboundedPreceding, 0)
    reached = marks.unionAll(entries).withColumn("above", F.sum("limit").over(falling)).where("limit = 0")
    first = reached.select("phrase_id", F.greatest("seen", F.col("above") + 1).alias("ready"))
    size = rows.groupBy("phrase_id").agg(F.count("*").alias("n"))
    first = first.withColumn("r", F.row_number().over(Window.partitionBy("phrase_id").orderBy("ready"))).where(F.col("r") <= k)
    kth = first.where(F.col("r") == k).join(size, "phrase_id").where("ready <= n").select("phrase_id", F.col("ready").alias("stop"))
    stop = size.join(kth, "phrase_id", "left").select("phrase_id", F.coalesce("stop", "n").cast("long").alias("stop_stage"), "n")
    return rows, stop


def threshold_topk(interest: DataFrame, bids: DataFrame, k: int, ties: str = "exact") -> DataFrame:
    """Top k per phrase from the rows seen by the stop stage, with the stage and the accesses."""
    rows, stop = stages(interest, bids, k, ties)
    seen = rows.join(stop, "phrase_id").where(F.col("seen") <= F.col("stop_stage"))
    counted = seen.groupBy("phrase_id").agg(F.count("*").alias("random_accesses"))
    best = top_k(seen.select("phrase_id", "advertiser_id", "score", "stop_stage"), ["phrase_id"], "score", k)
    return best.join(counted, "phrase_id").select("phrase_id", "rank", "advertiser_id", "score", "stop_stage", (2 * F.col("stop_stage")).alias("sorted_accesses"), "random_accesses")


def pull(by_bid, by_factor, bid: dict, factor: dict, k: int, ties: str = "plain"):
    """The algorithm on two iterators of advertisers: (best as (score, id), stop stage, random
    accesses).  Nothing is read beyond the stop stage."""
    best: list[tuple[int, int]] = []  # smallest first: (score, -id)
    seen: set[int] = set()
    stage = 0
    for i, j in zip(by_bid, by_factor, strict=True):
        stage += 1
        for x in (i, j):
            if x not in seen:
                seen.add(x)
                entry = (bid[x] * factor[x], -x)
                if len(best) < k:
                    heapq.heappush(best, entry)
                elif entry > best[0]:
                    heapq.heapreplace(best, entry)
        limit = bid[i] * factor[j]
        if len(best) == k and (best[0][0] > limit or ties == "plain" and best[0][0] == limit):
            break
    return [(s, -i) for s, i in sorted(best, reverse=True)], stage, len(seen)


def _pull_phrase(k: int, ties: str):
    def run(frame: pd.DataFrame) -> pd.DataFrame:
        ids = frame["advertiser_id"].tolist()
        bid = dict(zip(ids, frame["bid"].tolist(), strict=True))
        factor = dict(zip(ids, frame["factor_q"].tolist(), strict=True))
        best, stage, random = pull(iter(sorted(ids, key=lambda i: (-bid[i], i))), iter(sorted(ids, key=lambda i: (-factor[i], i))), bid, factor, k, ties)
        phrase = int(frame["phrase_id"].iloc[0])
        return pd.DataFrame([(phrase, r + 1, i, s, stage, 2 * stage, random) for r, (s, i) in enumerate(best)], columns=[c.split()[0] for c in TRACE.split(", ")])

    return run


def threshold_pulled(interest: DataFrame, bids: DataFrame, k: int, ties: str = "exact") -> DataFrame:
    """The same in a worker per phrase: for phrases that fit a task."""
    rows = interest.join(bids, "advertiser_id").select("phrase_id", "advertiser_id", "bid", "factor_q")
    return rows.groupBy("phrase_id").applyInPandas(_pull_phrase(k, ties), TRACE)


@F.udtf(returnType="phrase_id int, stage int, threshold long, seen int, kth long")
class ThresholdTrace:
    """Stages of the algorithm on the rows (phrase_id, advertiser_id, bid, factor_q) of one phrase: the limit
    for unseen advertisers, how many are seen, and the k-th best score so far (null before there is one).

    Called as ``threshold_trace(TABLE(rows) PARTITION BY (phrase_id), k)``: a phrase must fit a task."""

    def __init__(self):
        self.rows, self.k = [], 0

    def eval(self, row, k: int):
        self.rows.append((row["advertiser_id"], row["bid"], row["factor_q"], row["phrase_id"]))
        self.k = k

    def terminate(self):
        by_bid = sorted(self.rows, key=lambda r: (-r[1], r[0]))
        by_factor = sorted(self.rows, key=lambda r: (-r[2], r[0]))
        best, seen = [], set()
        for stage, (x, y) in enumerate(zip(by_bid, by_factor, strict=True), 1):
            for r in (x, y):
                if r[0] not in seen:
                    seen.add(r[0])
                    heapq.heappush(best, r[1] * r[2])
                    if len(best) > self.k:
                        heapq.heappop(best)
            limit, kth = x[1] * y[2], best[0] if len(best) == self.k else None
            yield x[3], stage, limit, len(seen), kth
            if kth is not None and kth > limit:
                return


def register_functions(spark) -> None:
    """``threshold_trace`` for SQL."""
    spark.udtf.register("threshold_trace", ThresholdTrace)


def write_orders(interest: DataFrame, bids: DataFrame, first: int = 64) -> DataFrame:
    """Edges with their places in both orders, written once: the rows that the first ``first`` places of
    either order name, then those of twice as many, and so on, each block a partition of its own."""
    by_bid = Window.partitionBy("phrase_id").orderBy(F.desc("bid"), "advertiser_id")
    by_factor = Window.partitionBy("phrase_id").orderBy(F.desc("factor_q"), "advertiser_id")
    rows = interest.join(bids, "advertiser_id").select("phrase_id", "advertiser_id", "bid", "factor_q", (F.col("bid") * F.col("factor_q")).alias("score"))
    rows = rows.withColumn("rb", F.row_number().over(by_bid)).withColumn("rc", F.row_number().over(by_factor))
    block = F.greatest(F.lit(0), F.ceil(F.log2(F.least("rb", "rc") / F.lit(float(first))))).cast("int")
    return store.written(rows.withColumn("block", block), by=["block"])[0]


def threshold_blocks(orders: DataFrame, k: int, first: int = 64) -> DataFrame:
    """The same over stored orders: prefixes of both double until every phrase has stopped, so a round
    takes about log2 of the largest stop stage in steps and reads at most twice as far.  Each step
    reads only the blocks of its prefix, and writes what it has found.

    (phrase_id, rank, advertiser_id, score, prefix)."""
    found, stopped, prefix, block = [], None, first, 0
    while True:
        part = orders.where(F.col("block") <= block)
        part = part if stopped is None else part.join(stopped, "phrase_id", "left_anti")
        limit = part.groupBy("phrase_id").agg((F.max(F.when(F.col("rb") == prefix, F.col("bid"))) * F.max(F.when(F.col("rc") == prefix, F.col("factor_q")))).alias("limit"))
        best = top_k(part, ["phrase_id"], "score", k)
        of = Window.partitionBy("phrase_id")
        state = best.withColumn("have", F.count("*").over(of)).withColumn("kth", F.min("score").over(of)).join(limit, "phrase_id")
        step, _ = store.written(state.select("phrase_id", "rank", "advertiser_id", "score", F.lit(prefix).alias("prefix"), (F.col("limit").isNull() | ((F.col("have") == k) & (F.col("kth") > F.col("limit")))).alias("over")))
        found.append(step.where("over").drop("over"))
        over = step.where("over").select("phrase_id").distinct()
        stopped = over if stopped is None else stopped.unionAll(over)
        if step.where("not over").isEmpty():
            return reduce(DataFrame.unionAll, found)
        prefix, block = prefix * 2, block + 1
