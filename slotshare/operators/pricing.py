"""Prices of winners and their checks.

Input rows are ranked to k + 1 with ``slot_factor`` (null beyond the last slot), so that the best
loser sets the last price.  Prices are in cents, rounded to six places.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def placed(ranked: DataFrame, slots: DataFrame) -> DataFrame:
    """Ranked rows (k + 1 of them) with the factor of the slot of the same rank."""
    few = F.broadcast(slots.select(F.col("slot").alias("rank"), F.col("factor").alias("slot_factor")))
    return ranked.join(few, "rank", "left")


def price(rows: DataFrame, rule: str = "next", keys: tuple[str, ...] = ("phrase_id",), reserve: float = 0.0) -> DataFrame:
    """``rows`` of slots with their ``price``.

    first: the own bid.  next: the least bid that keeps the slot, the next score over the own factor.
    externality: what the others lose by the winner's presence, per click.  Without a next bidder the
    reserve is the price; a factor of zero has none."""
    own = Window.partitionBy(*keys).orderBy("rank")
    below = F.coalesce(F.lead("score").over(own), F.lit(reserve) * F.col("factor"))
    if rule == "first":
        value = F.col("bid").cast("double")
    elif rule == "next":
        value = below / F.col("factor")
    elif rule == "externality":
        step = F.coalesce("slot_factor", F.lit(0)) - F.coalesce(F.lead("slot_factor").over(own), F.lit(0))
        rows = rows.withColumn("_lost", step * below)
        after = own.rowsBetween(Window.currentRow, Window.unboundedFollowing)
        value = F.sum("_lost").over(after) / (F.col("slot_factor") * F.col("factor"))
    else:
        raise ValueError(f"no such rule: {rule}")
    fine = (F.col("factor") > 0) & (F.col("slot_factor") > 0)
    return rows.withColumn("price", F.when(fine, F.round(value, 6))).where("slot_factor is not null").drop("_lost")


def check_prices(priced: DataFrame) -> DataFrame:
    """Prices above the bid."""
    return priced.where(F.col("price") > F.col("bid") + 1e-6)


def check_envy_free(priced: DataFrame, keys: tuple[str, ...] = ("phrase_id",)) -> DataFrame:
    """Winners who would rather have a neighbouring slot at its price."""
    own = Window.partitionBy(*keys).orderBy("rank")
    # an advertiser takes a slot at the price that its holder pays, in units of score
    rows = priced.withColumn("_paid", F.col("price") * F.col("factor"))
    here = F.col("slot_factor") * (F.col("score") - F.col("_paid"))
    moves = [f("slot_factor").over(own) * (F.col("score") - f("_paid").over(own)) for f in (F.lag, F.lead)]
    slack = 1e-6 * (F.abs(here) + F.col("slot_factor") * F.col("score"))
    tested = rows.withColumn("_up", moves[0]).withColumn("_down", moves[1])
    return tested.where((F.col("_up") > here + slack) | (F.col("_down") > here + slack)).drop("_up", "_down", "_paid")


def check_truthful(ranked: DataFrame, slots: DataFrame, k: int, rule: str = "externality", percents: tuple[int, ...] = (50, 90, 95, 98, 99, 101, 110, 200)) -> DataFrame:
    """(phrase_id, advertiser_id, percent): another bid, in percent of the value, that would serve an
    advertiser better than the value itself.  ``ranked`` has k + 2 rows of each phrase, by true values.

    The auction is resolved anew for each of them: the place among the others, the price there, and what
    is left of the value of the clicks, all in units of score."""
    d = [r.factor for r in slots.orderBy("slot").limit(k).collect()] + [0]
    entry = F.struct("rank", "advertiser_id", "score")
    lists = ranked.groupBy("phrase_id").agg(F.array_sort(F.collect_list(entry)).alias("all"))
    rows = lists.select("phrase_id", "all", F.explode("all").alias("x"))
    rows = rows.withColumn("others", F.filter("all", lambda y: y.advertiser_id != F.col("x.advertiser_id")))
    factors = F.lit(d)

    def gain(percent) -> F.Column:
        mine = F.col("x.score") * percent
        ahead = F.size(F.filter("others", lambda y: (y.score * 100 > mine) | (y.score * 100 == mine) & (y.advertiser_id < F.col("x.advertiser_id"))))
        after = lambda j: F.coalesce(F.get("others", j)["score"], F.lit(0))
        if rule == "externality":
            pays = F.aggregate(F.sequence(ahead, F.lit(k - 1)), F.lit(0).cast("long"), lambda s, j: s + (F.get(factors, j) - F.get(factors, j + 1)) * after(j))
        else:
            pays = F.get(factors, ahead) * after(ahead)
        return F.when(ahead < k, F.get(factors, ahead) * F.col("x.score") - pays).otherwise(0)

    tried = rows.withColumn("percent", F.explode(F.array(*map(F.lit, percents))))
    return tried.where(gain(F.col("percent")) > gain(F.lit(100))).select("phrase_id", "x.advertiser_id", "percent")


def charge(clicks: DataFrame, budgets: DataFrame) -> DataFrame:
    """What each click is charged: its price as far as the budget goes, in click order.

    ``clicks``: advertiser_id, ad_id, click_ts, price."""
    before = F.coalesce(F.sum("price").over(Window.partitionBy("advertiser_id").orderBy("click_ts", "ad_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rows = clicks.join(budgets, "advertiser_id").withColumn("before", before)
    return rows.withColumn("charged", F.greatest(F.lit(0), F.least("price", F.col("budget") - F.col("before")))).withColumn("forgiven", F.col("price") - F.col("charged")).drop("before")
