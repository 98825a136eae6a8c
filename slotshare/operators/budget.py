"""Budgets under outstanding clicks: ledgers, throttled bids, their bounds, and ranking by them.

A ledger row has advertiser_id, budget (remaining), bid, m (auctions of the round) and ``ads``, an
array of (price, ctr).
"""

from __future__ import annotations

import hashlib
import heapq

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..functions import bounds
from ..sources.market import DAY, NOW, micros
from ..sources.store import written

ADS = "array<struct<price:bigint,ctr:double>>"


def remaining_budget(budgets: DataFrame, charges: DataFrame) -> DataFrame:
    """(advertiser_id, budget): what the clicks charged so far leave."""
    spent = charges.groupBy("advertiser_id").agg(F.sum("charged").alias("spent"))
    return budgets.join(spent, "advertiser_id", "left").select("advertiser_id", F.greatest(F.lit(0), F.col("budget") - F.coalesce("spent", F.lit(0))).alias("budget"))


def auction_counts(occurring: DataFrame, interest: DataFrame) -> DataFrame:
    """(round_id, advertiser_id, m): of an advertiser's phrases, those that occur in the round; repeated rows
    count once.

    Both sides become sets of bits, 64 phrases a word, so an advertiser meets a round once and not once a
    phrase, and nothing is shuffled by round.  What is broadcast is the rounds: 16 bytes for each word that
    has a phrase in them."""
    mark = F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("phrase_id").bitwiseAND(F.lit(63))).cast("int"))).alias("mask")

    def words(rows: DataFrame, key: str) -> DataFrame:
        marks = rows.where("phrase_id is not null").groupBy(key, F.shiftright("phrase_id", 6).cast("long").alias("word")).agg(mark)
        return marks.groupBy(key).agg(F.collect_list(F.struct("word", "mask")).alias("words"))

    own = words(interest.select("phrase_id", "advertiser_id"), "advertiser_id").select("advertiser_id", F.col("words").alias("own"))
    asked = words(occurring.select("round_id", "phrase_id"), "round_id").select("round_id", F.map_from_entries("words").alias("asked"))
    both = F.aggregate("own", F.lit(0), lambda n, w: n + F.coalesce(F.bit_count(w["mask"].bitwiseAND(F.try_element_at("asked", w["word"]))), F.lit(0)))
    return own.crossJoin(F.broadcast(asked)).select("round_id", "advertiser_id", both.cast("long").alias("m")).where("m > 0")


def decay_ctr(age_micros: Column, limit_days: int = 10, base: float = 0.6, shape: str = "linear", scale_days: float = 3.0) -> Column:
    """Click probability of an ad of an age: falling, and 0 from the limit on."""
    limit = limit_days * DAY
    alive = age_micros < limit
    value = {"linear": base * F.greatest(F.lit(0.0), 1 - age_micros / F.lit(float(limit))), "step": F.lit(base), "exp_cut": base * F.exp(-age_micros / F.lit(scale_days * DAY))}[shape]
    return F.when(alive, value).otherwise(0.0)


def with_ctr(outstanding: DataFrame, limit_days: int = 10, shape: str = "linear", now: str = NOW) -> DataFrame:
    age = micros(F.lit(now).cast("timestamp_ntz")) - micros(F.col("shown_at"))
    return outstanding.withColumn("ctr", decay_ctr(age, limit_days, shape=shape))


def ledger(budgets: DataFrame, bids: DataFrame, ads: DataFrame, m: DataFrame | int) -> DataFrame:
    """Ledger rows; an advertiser without outstanding ads has an empty list."""
    own = ads.groupBy("advertiser_id").agg(F.array_sort(F.collect_list(F.struct("price", "ctr"))).cast(ADS).alias("ads"))
    rows = budgets.join(bids, "advertiser_id")
    rows = rows.withColumn("m", F.lit(m).cast("long")) if isinstance(m, int) else rows.join(m.select("advertiser_id", "m"), "advertiser_id")
    return rows.join(own, "advertiser_id", "left").select("advertiser_id", "budget", "bid", "m", F.coalesce("ads", F.array().cast(ADS)).alias("ads"))


def debt_moments(rows: DataFrame) -> DataFrame:
    """omega, mu, variance and the sum of squared prices of the outstanding ads."""
    add = lambda f: F.aggregate("ads", F.lit(0.0), lambda s, a: s + f(a))
    price = lambda a: a["price"].cast("double")
    return rows.select(
        "*", F.aggregate("ads", F.lit(0).cast("long"), lambda s, a: s + a["price"]).alias("omega"), add(lambda a: price(a) * a["ctr"]).alias("mu"),
        add(lambda a: price(a) * price(a) * a["ctr"] * (1 - a["ctr"])).alias("variance"), add(lambda a: price(a) * price(a)).alias("squares"),
    )


def throttle_simple() -> Column:
    """Bid by the remaining budget alone."""
    return F.least(F.col("bid").cast("double"), F.greatest(F.lit(0), F.col("budget")) / F.col("m"))


def throttle_known(debt: Column) -> Column:
    """Bid when the debt is known."""
    return F.least(F.col("bid").cast("double"), F.greatest(F.lit(0.0), F.col("budget") - debt) / F.col("m"))


def surely_affordable() -> Column:
    """Whatever is clicked, the bid is affordable in all auctions (needs ``omega``)."""
    return F.col("omega") <= F.col("budget") - F.col("m") * F.col("bid")


def _ads(value) -> list:
    return [(int(a["price"]), float(a["ctr"])) for a in value]


@F.pandas_udf(T.DoubleType())
def throttled_bid(bid: pd.Series, budget: pd.Series, m: pd.Series, ads: pd.Series) -> pd.Series:
    """Exact throttled bid of ledger rows."""
    return pd.Series([bounds.throttle_exact(int(b), int(x), int(k), _ads(a)) for b, x, k, a in zip(bid, budget, m, ads, strict=True)], dtype=float)


def register_functions(spark) -> None:
    """``throttled_bid(bid, budget, m, ads)`` for SQL."""
    spark.udf.register("throttled_bid", throttled_bid)


def throttle_exact(rows: DataFrame) -> DataFrame:
    """Ledger rows with ``throttled``; only rows that need it go to Python.  Those in no auction are
    left out."""
    rows = debt_moments(rows.where("m > 0"))
    plain = F.when(F.col("budget") <= 0, F.lit(0.0)).when(surely_affordable(), F.col("bid").cast("double")).when(F.size("ads") == 0, throttle_simple())
    easy = rows.withColumn("throttled", plain).where("throttled is not null")
    hard = rows.where(plain.isNull()).withColumn("throttled", throttled_bid("bid", "budget", "m", "ads"))
    return easy.unionByName(hard)


def spend_rows(rows: DataFrame) -> DataFrame:
    """(advertiser_id, spent, prob): the distribution of the spend capped at the budget, by one native
    aggregation step per ad; the number of steps is the longest list of ads."""
    state = rows.select("advertiser_id", "budget", "ads", F.lit(0).cast("long").alias("spent"), F.lit(1.0).alias("prob"))
    most = rows.agg(F.coalesce(F.max(F.size("ads")), F.lit(0))).first()[0]
    for i in range(most):
        ad = F.try_element_at("ads", F.lit(i + 1))
        outcomes = F.when(ad.isNull(), F.array(F.struct(F.col("spent").alias("s"), F.col("prob").alias("p")))).otherwise(
            F.array(F.struct(F.col("spent").alias("s"), (F.col("prob") * (1 - ad["ctr"])).alias("p")), F.struct(F.least(F.col("spent") + ad["price"], F.greatest("budget", F.lit(0))).alias("s"), (F.col("prob") * ad["ctr"]).alias("p")))
        )
        state = state.select("advertiser_id", "budget", "ads", F.explode(outcomes).alias("o")).groupBy("advertiser_id", "budget", "ads", F.col("o.s").alias("spent")).agg(F.sum("o.p").alias("prob"))
    return state.select("advertiser_id", "spent", "prob")


def bound_columns(rows: DataFrame) -> DataFrame:
    """Ledger rows with ``lo`` and ``hi`` at depth 0, all in column expressions (the joint form)."""
    rows = debt_moments(rows.where("m > 0"))
    edge, budget, bid = F.col("budget") - F.col("m") * F.col("bid"), F.col("budget"), F.col("bid").cast("double")

    def tail(t: Column) -> Column:
        return F.when(F.col("squares") > 0, F.exp(-2 * t * t / F.col("squares"))).otherwise(0.0)

    low = F.when(edge <= 0, 0.0).when(F.col("omega") < edge, 1.0).when(edge <= F.col("mu"), 0.0).otherwise(1 - tail(edge - F.col("mu")))
    high = F.when(budget <= 0, 0.0).when(budget >= F.col("mu"), 1.0).otherwise(tail(F.col("mu") - budget))
    lo = F.when(budget <= 0, 0.0).when(surely_affordable(), bid).when(F.size("ads") == 0, throttle_simple()).otherwise(bid * low)
    hi = F.when(budget <= 0, 0.0).when(surely_affordable(), bid).when(F.size("ads") == 0, throttle_simple()).otherwise(F.least(bid, budget / F.col("m")) * high)
    return rows.withColumn("lo", lo).withColumn("hi", hi)


def refined_bounds(rows: DataFrame, depth: int, form: str = "joint", order: str = "price_desc", variant: str = "sound", tail: str = "hoeffding") -> DataFrame:
    """Ledger rows with the struct ``bounds`` (lo, hi, depth) after ``depth`` expansions."""

    @F.pandas_udf(T.StructType([T.StructField("lo", T.DoubleType()), T.StructField("hi", T.DoubleType()), T.StructField("depth", T.IntegerType())]))
    def refine(bid: pd.Series, budget: pd.Series, m: pd.Series, ads: pd.Series) -> pd.DataFrame:
        out = [(*bounds.throttle_bounds(int(b), int(x), int(k), _ads(a), depth, form, order, variant, tail), min(depth, len(a))) for b, x, k, a in zip(bid, budget, m, ads, strict=True)]
        return pd.DataFrame(out, columns=["lo", "hi", "depth"])

    return rows.where("m > 0").withColumn("bounds", refine("bid", "budget", "m", "ads"))


def throttled_topk(rows: DataFrame, interest: DataFrame, k: int, step: int = 2, resolve: str = "order") -> tuple[DataFrame, DataFrame]:
    """Top k per phrase by factor times throttled bid, refining only what is undecided.

    Every trip ranks intervals: an advertiser whose upper end is below the k-th best lower end of the
    phrase is out for it; advertisers still undecided in some phrase are expanded by ``step`` ads, and
    their interval serves all their phrases.  Equal values end at full depth and go to the lower id.
    Returns (phrase_id, rank, advertiser_id, throttled, key) and (advertiser_id, depth).
    """
    state, _ = written(bound_columns(rows).withColumn("depth", F.lit(0)).withColumn("need", F.size("ads")))
    edges = interest.select("phrase_id", "advertiser_id", F.col("factor_q").alias("factor"))
    kth = Window.partitionBy("phrase_id").orderBy(F.desc("klo"), "advertiser_id")
    most = rows.agg(F.coalesce(F.max(F.size("ads")), F.lit(0))).first()[0]
    depth = 0
    while True:
        keyed = edges.join(state.select("advertiser_id", "lo", "hi", "depth", "need"), "advertiser_id").withColumn("klo", F.col("lo") * F.col("factor")).withColumn("khi", F.col("hi") * F.col("factor"))
        cut = keyed.withColumn("r", F.row_number().over(kth)).where(F.col("r") <= k).groupBy("phrase_id").agg(F.when(F.count("*") == k, F.min("klo")).alias("cutoff"))
        alive = keyed.join(cut, "phrase_id").where(F.col("cutoff").isNull() | (F.col("khi") >= F.col("cutoff")))
        if depth >= most:
            break
        if resolve == "set":
            crowded = alive.groupBy("phrase_id").agg(F.count("*").alias("n")).where(F.col("n") > k)
            open_ = alive.join(crowded, "phrase_id", "left_semi")
        else:
            near = Window.partitionBy("phrase_id").orderBy(F.desc("khi"), "advertiser_id")
            below = F.coalesce(F.lead("khi").over(near) >= F.col("klo"), F.lit(False))
            above = F.coalesce(F.min("klo").over(near.rowsBetween(Window.unboundedPreceding, -1)) <= F.col("khi"), F.lit(False))
            open_ = alive.withColumn("touch", below | above).where("touch")
        undecided = open_.where((F.col("depth") < F.col("need")) & (F.col("khi") > F.col("klo"))).select("advertiser_id").distinct()
        todo = state.join(undecided, "advertiser_id", "left_semi")
        if todo.isEmpty():
            break
        depth += step
        finer = refined_bounds(todo.drop("lo", "hi", "depth"), depth).withColumn("lo", F.col("bounds.lo")).withColumn("hi", F.col("bounds.hi")).withColumn("depth", F.col("bounds.depth")).drop("bounds")
        state, _ = written(state.join(undecided, "advertiser_id", "left_anti").unionByName(finer))
    # exact values of those left, for ranking and prices
    final, _ = written(alive.select("phrase_id", "advertiser_id", "factor"))
    few = throttle_exact(rows.join(final.select("advertiser_id").distinct(), "advertiser_id", "left_semi")).select("advertiser_id", "throttled")
    ranked = final.join(few, "advertiser_id").withColumn("key", F.round(F.col("throttled") * F.col("factor"), 6))
    best = ranked.withColumn("rank", F.row_number().over(Window.partitionBy("phrase_id").orderBy(F.desc("key"), "advertiser_id"))).where(F.col("rank") <= k)
    return best.select("phrase_id", "rank", "advertiser_id", "throttled", "key"), state.select("advertiser_id", "depth", "need", "lo", "hi")


def forgiven(rows: DataFrame) -> DataFrame:
    """(advertiser_id, expected_forgiven): the mean of what outstanding clicks exceed the budget by;
    the mean debt less the mean of the debt capped at the budget."""
    capped = spend_rows(rows).groupBy("advertiser_id").agg(F.sum(F.col("spent") * F.col("prob")).alias("capped"))
    return debt_moments(rows).join(capped, "advertiser_id").select("advertiser_id", F.round(F.greatest(F.lit(0.0), F.col("mu") - F.col("capped")), 6).alias("expected_forgiven"))


POLICIES = ("ignore", "hard cut", "worst case", "mean", "expected")
SIMULATED = 2_000_000
POLICY = "policy string, rounds long, shown long, clicks long, revenue long, forgiven long"


def policy_bid(policy: str, bid: int, budget: int, m: int, ads: list) -> float:
    """Bid of an advertiser in m auctions of a round under a policy."""
    if budget <= 0:
        return 0.0
    if policy == "ignore":
        return float(min(bid, budget))
    debt = {"hard cut": 0.0, "worst case": float(sum(p for p, _ in ads)), "mean": sum(p * c for p, c in ads)}
    return bounds.throttle_exact(bid, budget, m, ads) if policy == "expected" else bounds.affordable(debt[policy], bid, budget, m)


def simulate(policy: str, population: list[tuple[int, int, int]], rounds: list[tuple[int, int]], interest: dict[int, list[int]], k: int = 2, ctr: float = 0.5, delay: int = 3) -> tuple:
    """Rounds of (round, phrase) auctions for (advertiser, bid, budget): winners show an ad that is
    clicked ``delay`` rounds later if a coin from its md5 says so; clicks pay what the budget has."""
    budget = {a: x for a, _, x in population}
    bid = {a: b for a, b, _ in population}
    open_: dict[int, list[tuple[int, int, bool]]] = {a: [] for a in budget}
    shown = clicks = revenue = lost = 0
    for number in sorted({r for r, _ in rounds}):
        for a, ads in open_.items():
            for due, price, hit in [x for x in ads if x[0] <= number]:
                if hit:
                    paid = min(price, max(0, budget[a]))
                    budget[a] -= paid
                    clicks, revenue, lost = clicks + 1, revenue + paid, lost + price - paid
            open_[a] = [x for x in ads if x[0] > number]
        asked = [p for r, p in rounds if r == number]
        m: dict[int, int] = {}
        for p in asked:
            for a in interest.get(p, ()):
                m[a] = m.get(a, 0) + 1
        value = {a: policy_bid(policy, bid[a], budget[a], n, [(p, ctr) for _, p, _ in open_[a]]) for a, n in m.items()}
        for p in asked:
            best = heapq.nsmallest(k, ((-value[a], a) for a in interest.get(p, ()) if value[a] >= 1))
            for _, a in best:
                coin = int(hashlib.md5(f"{number}|{p}|{a}".encode()).hexdigest()[:4], 16) / 65536
                open_[a].append((number + delay, int(value[a]), coin < ctr))
                shown += 1
    return policy, len({r for r, _ in rounds}), shown, clicks, revenue, lost


def simulate_best(policy: str, people: dict[int, tuple[int, int, frozenset[int]]], rounds: list[tuple[int, int]], asked: dict[int, list[int]], lists: dict[tuple[int, int], list[int]], most: int, k: int = 2, ctr: float = 0.5, delay: int = 3) -> tuple:
    """``simulate`` from the best of those who have won nothing yet.  These bid as at the start, so for each
    phrase and set of phrases that occur together they keep one order, ``lists``; winners are followed one by
    one.  ``people`` are those in the lists, with their phrases; ``rounds`` are (round, set of phrases).
    If a list ends too soon that was cut at ``most``, the number of ads shown is -1."""
    budget = {a: x for a, (_, x, _) in people.items()}
    open_: dict[int, list[tuple[int, int, bool]]] = {}
    won: dict[int, list[int]] = {}
    shown = clicks = revenue = lost = 0
    for number, together in rounds:
        here = frozenset(asked[together])
        value: dict[int, float] = {}
        for a, ads in open_.items():
            for due, price, hit in ads:
                if hit and due <= number:
                    paid = min(price, max(0, budget[a]))
                    budget[a] -= paid
                    clicks, revenue, lost = clicks + 1, revenue + paid, lost + price - paid
            open_[a] = ads = [x for x in ads if x[0] > number]
            if m := len(people[a][2] & here):
                value[a] = policy_bid(policy, people[a][0], budget[a], m, [(p, ctr) for _, p, _ in ads])
        fresh: dict[int, float] = {}
        placed = []
        for p in asked[together]:
            best = [(-value[a], a) for a in won.get(p, ()) if value[a] >= 1]
            order, found = lists.get((together, p), []), 0
            for a in order:
                if a not in open_:
                    if a not in fresh:
                        fresh[a] = policy_bid(policy, people[a][0], people[a][1], len(people[a][2] & here), [])
                    best.append((-fresh[a], a))
                    found += 1
                    if found == k:
                        break
            if found < k and len(order) >= most:
                return policy, len(rounds), -1, clicks, revenue, lost
            placed.extend((p, a, int(-v)) for v, a in heapq.nsmallest(k, best))
        for p, a, price in placed:
            coin = int(hashlib.md5(f"{number}|{p}|{a}".encode()).hexdigest()[:4], 16) / 65536
            if a not in open_:
                open_[a] = []
                for q in people[a][2]:
                    won.setdefault(q, []).append(a)
            open_[a].append((number + delay, price, coin < ctr))
            shown += 1
    return policy, len(rounds), shown, clicks, revenue, lost


#: Advertisers that a phrase's list holds at first; lists that end too soon are read again four times as long.
LISTED = 512


def policy_revenue(population: DataFrame, occurring: DataFrame, interest: DataFrame, k: int = 2, rounds: int | None = None) -> DataFrame:
    """The policies side by side over all rounds, or the first ``rounds``, one per task.  The rounds depend on one
    another, so a policy is sequential; but only winners change, at most ``k`` an auction.  Of all others the
    cluster ranks, for each phrase and each set of phrases that occur together, the best; the driver
    sees those lists, whatever the number of advertisers and interests.  More than ``SIMULATED`` auctions
    are refused: the phrases' markets can be simulated one by one."""
    spark = population.sparkSession
    if (n := occurring.count()) > SIMULATED:
        raise ValueError(f"{n} auctions are too many for a sequential simulation")
    if rounds is not None:
        occurring = occurring.where(F.col("round_id") < F.lit(occurring.agg(F.min("round_id")).first()[0] + rounds))
    by_round: dict[int, set[int]] = {}
    for r in occurring.collect():
        by_round.setdefault(int(r.round_id), set()).add(int(r.phrase_id))
    sets = {s: i for i, s in enumerate(dict.fromkeys(frozenset(by_round[r]) for r in sorted(by_round)))}
    order = [(r, sets[frozenset(by_round[r])]) for r in sorted(by_round)]
    asked = {i: sorted(s) for s, i in sets.items()}
    together = spark.createDataFrame([(i, p) for i, p in asked.items()], "together int, asked array<int>")

    held = interest.groupBy("advertiser_id").agg(F.collect_set(F.col("phrase_id").cast("int")).alias("ids"))
    people, _ = written(population.where("budget > 0").select("advertiser_id", "bid", "budget").join(held, "advertiser_id"))
    both = F.array_intersect("ids", "asked")
    cells = people.crossJoin(F.broadcast(together)).withColumn("both", both).withColumn("m", F.size("both")).where("m > 0")
    plain = F.least("bid", "budget").cast("double")
    kinds = F.explode(F.array(F.struct(F.lit("ignore").alias("kind"), plain.alias("v")), F.struct(F.lit("by budget").alias("kind"), F.least(F.col("bid").cast("double"), F.col("budget") / F.col("m")).alias("v"))))
    cells = cells.select("advertiser_id", "together", "both", kinds.alias("x")).where("x.v >= 1").select("advertiser_id", "together", "x.kind", "x.v", F.explode("both").alias("phrase_id"))
    most, todo, done = LISTED, list(POLICIES), []
    while todo:
        first = Window.partitionBy("kind", "together", "phrase_id").orderBy(F.desc("v"), "advertiser_id")
        best, _ = written(cells.withColumn("at", F.row_number().over(first)).where(F.col("at") <= most).drop("v"))
        lists: dict[str, dict] = {"ignore": {}, "by budget": {}}
        for r in best.groupBy("kind", "together", "phrase_id").agg(F.array_sort(F.collect_list(F.struct("at", "advertiser_id"))).alias("l")).toLocalIterator():
            lists[r.kind][r.together, r.phrase_id] = [int(x.advertiser_id) for x in r.l]
        known = {int(r.advertiser_id): (int(r.bid), int(r.budget), frozenset(r.ids)) for r in people.join(best.select("advertiser_id").distinct(), "advertiser_id", "left_semi").toLocalIterator()}
        sent = spark.sparkContext.broadcast((known, order, asked, lists))

        def run(batches, sent=sent, most=most):
            known, order, asked, lists = sent.value
            for frame in batches:
                rows = [simulate_best(p, known, order, asked, lists["ignore" if p == "ignore" else "by budget"], most, k) for p in frame["policy"]]
                yield pd.DataFrame(rows, columns=[c.split()[0] for c in POLICY.split(", ")])

        ran = spark.createDataFrame([(p,) for p in todo], "policy string").repartition(len(todo)).mapInPandas(run, POLICY).collect()
        done += [r for r in ran if r.shown >= 0]
        todo, most = [r.policy for r in ran if r.shown < 0], 4 * most
    return spark.createDataFrame(done, POLICY)
