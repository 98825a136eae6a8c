"""The market as views of the given tables.

Money is whole cents, factors are basis points; everything is integer, so results are exact.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

SLOT_FACTORS = (5000, 3000, 2000, 1000, 800, 600, 500, 400, 350, 300, 250, 200, 180, 160, 140, 120, 100, 80, 60, 40)
HOUR = 3_600_000_000
DAY = 24 * HOUR
NOW = "2024-01-31 00:00:00"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def micros(ts) -> F.Column:
    """Microseconds since 1970 of a timestamp without time zone."""
    return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), ts)


def phrases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(phrase_id, phrase): part names in name order.  The catalogue of phrases is small by nature;
    its numbering is the only sort in one partition."""
    names = table(spark, sf_dir, "part").select(F.col("p_name").alias("phrase")).where("phrase is not null").distinct()
    return names.select((F.row_number().over(Window.orderBy("phrase")) - 1).alias("phrase_id"), "phrase")


def advertisers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(advertiser_id, budget): a budget below zero counts as none."""
    budget = F.expr("cast(greatest(0, round(c_acctbal * 100)) as bigint) div 100")
    return table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("advertiser_id"), budget.alias("budget"))


def bids(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(advertiser_id, bid): one bid per advertiser, whatever the phrase."""
    largest = table(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("advertiser_id")).agg(F.max("o_totalprice").alias("m"))
    return largest.select("advertiser_id", F.expr("cast(round(m * 100) as bigint) div 100000").alias("bid"))


def bid_history(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(advertiser_id, ts, bid): each order sets its customer's bid from its date on."""
    return table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("advertiser_id"), F.col("o_orderdate").alias("ts"), F.col("o_orderkey").alias("change_id"), F.expr("cast(round(o_totalprice * 100) as bigint) div 100000").alias("bid"))


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", F.col("l_quantity").cast("bigint").alias("q"), (F.col("l_returnflag") != "R").alias("kept"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("advertiser_id"))
    return lines.join(orders, lines.l_orderkey == orders.o_orderkey)


def _share(name: str) -> list:
    kept = F.sum(F.when(F.col("kept"), F.col("q")).otherwise(0))
    return [kept.alias("k"), F.sum("q").alias("t")], F.expr("(10000 * k) div t").alias(name)


def factors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(advertiser_id, factor): the share of the quantity that was not returned."""
    sums, share = _share("factor")
    return _lines(spark, sf_dir).groupBy("advertiser_id").agg(*sums).select("advertiser_id", share)


def interest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(phrase_id, advertiser_id, factor_q): customers and the parts they ordered.  Quantities are
    summed by part before names come in; the phrase catalogue is broadcast by its size."""
    sums, share = _share("factor_q")
    by_part = _lines(spark, sf_dir).groupBy("advertiser_id", "l_partkey").agg(*sums)
    names = table(spark, sf_dir, "part").select("p_partkey", F.col("p_name").alias("phrase")).join(phrases(spark, sf_dir), "phrase")
    named = by_part.join(names, by_part.l_partkey == names.p_partkey)
    return named.groupBy("phrase_id", "advertiser_id").agg(F.sum("k").alias("k"), F.sum("t").alias("t")).select("phrase_id", "advertiser_id", share)


def slots(spark: SparkSession, k: int = 4) -> DataFrame:
    """(slot, factor), best slot first."""
    return spark.createDataFrame([(j + 1, f) for j, f in enumerate(SLOT_FACTORS[:k])], "slot int, factor long")


def searches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(search_id, ts, user_id, phrase_id) from the event stream."""
    n = phrases(spark, sf_dir).groupBy().agg(F.count("*").alias("n"))
    key = F.get_json_object("props", "$.k").cast("int")
    events = table(spark, sf_dir, "events").select(F.col("event_id").alias("search_id"), "ts", "user_id", key.alias("k")).where("k is not null")
    return events.join(F.broadcast(n)).select("search_id", "ts", "user_id", (F.col("k") % F.col("n")).cast("int").alias("phrase_id"))


def impressions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(ad_id, advertiser_id, price, shown_at, next_type, next_ts): ads shown, with what the same
    user's next event of the two kinds was."""
    own = Window.partitionBy("user_id").orderBy("ts", "event_id")
    events = table(spark, sf_dir, "events").where(F.col("event_type").isin("view", "click")).select("event_id", "user_id", "ts", "event_type", "value")
    follow = events.withColumn("next_type", F.lead("event_type").over(own)).withColumn("next_ts", F.lead("ts").over(own))
    price = F.expr("cast(round(value * 100) as bigint) div 10")
    return follow.where("event_type = 'view'").select(F.col("event_id").alias("ad_id"), F.col("user_id").cast("bigint").alias("advertiser_id"), price.alias("price"), F.col("ts").alias("shown_at"), "next_type", "next_ts")


def clicked(limit_days: int) -> F.Column:
    within = micros(F.col("next_ts")) - micros(F.col("shown_at")) <= limit_days * DAY
    return F.coalesce((F.col("next_type") == "click") & within, F.lit(False))


def outstanding(spark: SparkSession, sf_dir: str, limit_days: int = 10) -> DataFrame:
    """(ad_id, advertiser_id, price, shown_at): ads that may still be clicked at the market's now."""
    age = micros(F.lit(NOW).cast("timestamp_ntz")) - micros(F.col("shown_at"))
    open_ = impressions(spark, sf_dir).where(~clicked(limit_days) & (age >= 0) & (age < limit_days * DAY))
    return open_.select("ad_id", "advertiser_id", "price", "shown_at")


def priority_interest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Few phrases that many customers share: fragments collapse."""
    return table(spark, sf_dir, "orders").select(F.col("o_orderpriority").alias("phrase"), F.col("o_custkey").alias("advertiser_id")).distinct()


def laminar_interest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nested interest sets: customers of each nation and of its region."""
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    nations = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    placed = customers.join(nations, F.col("c_nationkey") == F.col("n_nationkey"))
    return placed.select(F.explode(F.array("n_name", "r_name")).alias("phrase"), F.col("c_custkey").alias("advertiser_id"))


def register_views(spark: SparkSession, sf_dir: str, prefix: str = "market_") -> None:
    """The market's views under names for SQL."""
    for name, frame in {"phrases": phrases(spark, sf_dir), "advertisers": advertisers(spark, sf_dir), "bids": bids(spark, sf_dir), "factors": factors(spark, sf_dir), "interest": interest(spark, sf_dir), "slots": slots(spark), "searches": searches(spark, sf_dir), "outstanding": outstanding(spark, sf_dir)}.items():
        frame.createOrReplaceTempView(prefix + name)


#: The same views for DuckDB, independent of the definitions above; joined by ``oracle``.
ORACLE_VIEWS = {
    "phrases": ((), "SELECT CAST(row_number() OVER (ORDER BY phrase) - 1 AS INTEGER) AS phrase_id, phrase FROM (SELECT DISTINCT p_name AS phrase FROM part WHERE p_name IS NOT NULL)"),
    "advertisers": ((), "SELECT c_custkey AS advertiser_id, CAST(greatest(0, round(c_acctbal * 100)) AS BIGINT) // 100 AS budget FROM customer"),
    "bids": ((), "SELECT o_custkey AS advertiser_id, CAST(round(max(o_totalprice) * 100) AS BIGINT) // 100000 AS bid FROM orders GROUP BY 1"),
    "lines": ((), "SELECT o_custkey AS advertiser_id, p_name, CAST(l_quantity AS BIGINT) AS q, l_returnflag <> 'R' AS kept FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey"),
    "factors": (("lines",), "SELECT advertiser_id, CAST(10000 * coalesce(sum(q) FILTER (kept), 0) // sum(q) AS BIGINT) AS factor FROM lines GROUP BY 1"),
    "interest": (("lines", "phrases"), "SELECT phrase_id, advertiser_id, CAST(10000 * coalesce(sum(q) FILTER (kept), 0) // sum(q) AS BIGINT) AS factor_q FROM lines JOIN phrases ON p_name = phrase GROUP BY 1, 2"),
    "scores": (("bids", "factors", "interest"), "SELECT phrase_id, advertiser_id, bid, factor, factor_q, bid * factor AS score, bid * factor_q AS score_q FROM interest JOIN bids USING (advertiser_id) JOIN factors USING (advertiser_id)"),
    "ranked": (("scores",), "SELECT phrase_id, CAST(row_number() OVER (PARTITION BY phrase_id ORDER BY score DESC, advertiser_id) AS INTEGER) AS rank, advertiser_id, bid, factor, score FROM scores"),
    "slots": ((), "SELECT * FROM (VALUES " + ", ".join(f"({j + 1}, {f}::BIGINT)" for j, f in enumerate(SLOT_FACTORS[:4])) + ") t(slot, slot_factor)"),
    "searches": (("phrases",), "SELECT event_id AS search_id, ts, user_id, CAST(CAST(json_extract_string(props, '$.k') AS INTEGER) % (SELECT count(*) FROM phrases) AS INTEGER) AS phrase_id FROM events"),
    "rounds": (("searches",), f"SELECT DISTINCT epoch_us(ts) // {6 * HOUR} AS round_id, phrase_id FROM searches"),
    "rates": (("rounds",), "SELECT phrase_id, round(count(*) / (SELECT count(DISTINCT round_id) FROM rounds), 6) AS sr FROM rounds GROUP BY 1"),
    "impressions": ((), "SELECT event_id AS ad_id, CAST(user_id AS BIGINT) AS advertiser_id, CAST(round(value * 100) AS BIGINT) // 10 AS price, ts AS shown_at, next_type, next_ts FROM (SELECT *, lead(event_type) OVER w AS next_type, lead(ts) OVER w AS next_ts FROM events WHERE event_type IN ('view', 'click') WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE event_type = 'view'"),
    "outstanding": (("impressions",), f"SELECT ad_id, advertiser_id, price, shown_at FROM impressions WHERE NOT coalesce(next_type = 'click' AND epoch_us(next_ts) - epoch_us(shown_at) <= {10 * DAY}, FALSE) AND epoch_us(TIMESTAMP '{NOW}') - epoch_us(shown_at) >= 0 AND epoch_us(TIMESTAMP '{NOW}') - epoch_us(shown_at) < {10 * DAY}"),
    "ads": (("outstanding",), f"SELECT *, 0.6 * greatest(0, 1 - (epoch_us(TIMESTAMP '{NOW}') - epoch_us(shown_at)) / {10.0 * DAY!r}) AS ctr FROM outstanding"),
    "ledger": (("advertisers", "bids"), "SELECT advertiser_id, budget, bid, CAST(5 AS BIGINT) AS m FROM advertisers JOIN bids USING (advertiser_id) WHERE advertiser_id IN (SELECT user_id FROM events)"),
}


def oracle(body: str, *views: str) -> str:
    """``body`` over the named views, as one DuckDB statement."""
    order: list[str] = []

    def need(name: str) -> None:
        for other in ORACLE_VIEWS[name][0]:
            need(other)
        if name not in order:
            order.append(name)

    for name in views:
        need(name)
    recursive = "RECURSIVE " if body.startswith("RECURSIVE ") else ""
    body = body.removeprefix("RECURSIVE ")
    head = ", ".join(f"{name} AS ({ORACLE_VIEWS[name][1]})" for name in order)
    if body.startswith(", "):
        return f"WITH {recursive}{head}{body}"
    return f"WITH {recursive}{head} {body}" if head else body
