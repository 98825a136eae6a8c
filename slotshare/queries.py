"""Queries of the driver over the derived market, and their counterparts in DuckDB's SQL."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .functions import algebra
from .market import Market
from .operators import auction, budget, pricing, shared_sort, sharing, statistics, threshold
from .plans import fragments as frag
from .plans import planner
from .sources import market
from .sources.market import DAY, HOUR, oracle
from .streaming import rounds as stream

K = 4
WIDTH = 6 * HOUR
WIDTHS = [HOUR // 4, HOUR, 6 * HOUR, 24 * HOUR]
QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def query(sql: str | None = None):
    """Registers a function of (spark, market, folder) under its name."""

    def add(f):
        QUERIES[f.__name__] = lambda spark, sf_dir: f(spark, Market(spark, sf_dir), sf_dir)
        if sql is not None:
            ORACLE[f.__name__] = sql
        return f

    return add


# --- the market ---------------------------------------------------------------------------------


@query(oracle("SELECT phrase_id, advertiser_id, factor_q FROM interest", "interest"))
def interest_edges(spark: SparkSession, m: Market, d: str) -> DataFrame:
    return m.interest


@query(oracle("SELECT * FROM rates", "rates"))
def search_rates(spark, m, d):
    return m.rates


@query(oracle("SELECT ad_id, advertiser_id, price FROM outstanding", "outstanding"))
def outstanding_ads(spark, m, d):
    return market.outstanding(spark, d).select("ad_id", "advertiser_id", "price")


# --- single auctions ------------------------------------------------------------------------------


@query(oracle("SELECT slot, advertiser_id, bid, factor, score, slot_factor FROM (SELECT CAST(row_number() OVER (ORDER BY bid * factor DESC, advertiser_id) AS INTEGER) AS slot, advertiser_id, bid, factor, bid * factor AS score FROM bids JOIN factors USING (advertiser_id)) JOIN slots USING (slot)", "bids", "factors", "slots"))
def winners_single(spark, m, d):
    return auction.winners(m.bids, m.factors, m.slots, K)


@query(oracle(f"SELECT * FROM ranked WHERE rank <= {K}", "ranked"))
def winners_by_phrase(spark, m, d):
    return m.winners(K)


@query(oracle(f"SELECT * FROM ranked WHERE rank <= {K}", "ranked"))
def winners_by_phrase_salted(spark, m, d):
    return auction.winners_by_phrase(m.interest, m.bids, m.factors, K, salt=8)


@query(oracle(f"SELECT phrase_id, CAST(r AS INTEGER) AS rank, advertiser_id, bid, factor_q AS factor, score_q AS score FROM (SELECT *, row_number() OVER (PARTITION BY phrase_id ORDER BY score_q DESC, advertiser_id) AS r FROM scores) WHERE r <= {K}", "scores"))
def winners_phrase_factor(spark, m, d):
    return auction.winners_by_phrase(m.interest, m.bids, None, K)


@query(oracle("SELECT phrase_id, round(sum(score * slot_factor / 1e8), 6) AS expected_value FROM ranked JOIN slots ON slot = rank GROUP BY 1", "ranked", "slots"))
def expected_value_by_phrase(spark, m, d):
    return auction.expected_value(pricing.placed(m.winners(K), m.slots), ["phrase_id"])


@query(oracle("SELECT CAST(NULL AS VARCHAR) AS rule, CAST(NULL AS VARCHAR) AS auction, CAST(NULL AS VARCHAR) AS item FROM bids WHERE FALSE", "bids"))
def assignment_violations(spark, m, d):
    return auction.check_assignment(m.winners(K).withColumnRenamed("rank", "slot"))


_PRICED = f"SELECT *, coalesce(slot_factor, 0) AS d, coalesce(lead(score) OVER w, 0) AS below, coalesce(lead(slot_factor) OVER w, 0) AS d2 FROM ranked LEFT JOIN slots ON slot = rank WHERE rank <= {K + 1} WINDOW w AS (PARTITION BY phrase_id ORDER BY rank)"


def _price_sql(value: str) -> str:
    return oracle(f"SELECT phrase_id, rank, advertiser_id, bid, factor, score, slot_factor, CASE WHEN factor > 0 THEN round({value}, 6) END AS price FROM ({_PRICED}) WHERE slot_factor IS NOT NULL", "ranked", "slots")


@query(_price_sql("CAST(bid AS DOUBLE)"))
def price_first(spark, m, d):
    return m.prices("first")


@query(_price_sql("below / factor"))
def price_next(spark, m, d):
    return m.prices("next")


@query(oracle(f"SELECT phrase_id, rank, advertiser_id, bid, factor, score, slot_factor, CASE WHEN factor > 0 THEN round(lost / (slot_factor * factor), 6) END AS price FROM (SELECT *, sum((d - d2) * below) OVER (PARTITION BY phrase_id ORDER BY rank ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS lost FROM ({_PRICED})) WHERE slot_factor IS NOT NULL", "ranked", "slots"))
def price_externality(spark, m, d):
    return m.prices("externality")


@query(oracle("SELECT CAST(0 AS BIGINT) AS above_bid, CAST(0 AS BIGINT) AS above_next, CAST(0 AS BIGINT) AS envious FROM range(1)"))
def price_checks(spark, m, d):
    """Counts of broken rules: price above bid, externality price above the next-score price, envy at
    externality prices; all 0."""
    after, own = m.prices("next"), m.prices("externality")
    above = pricing.check_prices(after).unionByName(pricing.check_prices(own)).groupBy().agg(F.count("*").alias("above_bid"))
    more = own.join(after.select("phrase_id", "rank", F.col("price").alias("p2")), ["phrase_id", "rank"]).where("price > p2 + 1e-6").groupBy().agg(F.count("*").alias("above_next"))
    envy = pricing.check_envy_free(own).groupBy().agg(F.count("*").alias("envious"))
    return above.crossJoin(more).crossJoin(envy)


@query(oracle("SELECT advertiser_id, slot, round(factor * slot_factor / 1e8, 9) AS ctr, round(residual, 9) AS residual FROM (SELECT *, abs(factor * slot_factor / 1e8 - sum(factor * slot_factor / 1e8) OVER (PARTITION BY advertiser_id) * sum(factor * slot_factor / 1e8) OVER (PARTITION BY slot) / sum(factor * slot_factor / 1e8) OVER ()) AS residual FROM factors, slots)", "factors", "slots"))
def ctr_factorised(spark, m, d):
    fit = auction.factor_ctr(auction.compose_ctr(m.factors, m.slots))
    return fit.select("advertiser_id", "slot", F.round("ctr", 9).alias("ctr"), F.abs(F.round("residual", 9)).alias("residual"))


@query(oracle(f"SELECT slot, advertiser_id FROM (SELECT CAST(row_number() OVER (ORDER BY bid * factor DESC, advertiser_id) AS INTEGER) AS slot, advertiser_id FROM bids JOIN factors USING (advertiser_id)) WHERE slot <= {K}", "bids", "factors"))
def assign_general(spark, m, d):
    """The general assignment on separable rates: it must equal ranking by score."""
    return auction.assign_general(auction.compose_ctr(m.factors, m.slots), m.bids, K).select("slot", "advertiser_id")


@query()
def assign_general_by_phrase(spark, m, d):
    """Rates that depend on phrase and slot: the first slots of phrases that differ in parity suit
    advertisers of even or odd ids better."""
    few = F.broadcast(m.slots.select("slot", F.col("factor").alias("slot_factor")))
    lift = F.when((F.col("advertiser_id") + F.col("slot")) % 2 == F.col("phrase_id") % 2, 1.1).otherwise(1.0)
    rates = m.interest.crossJoin(few).select("phrase_id", "advertiser_id", "slot", (F.col("factor_q") * F.col("slot_factor") / F.lit(1e8) * lift).alias("ctr"))
    return auction.assign_general(rates, m.bids, K, ["phrase_id"])


@query(oracle("SELECT phrase_id, advertiser_id, factor_q FROM interest WHERE phrase_id IN (SELECT phrase_id FROM searches) AND advertiser_id IN (SELECT advertiser_id FROM advertisers WHERE budget > 0)", "interest", "searches", "advertisers"))
def eligible_semi(spark, m, d):
    return auction.eligible(m.searches, m.interest, market.advertisers(spark, d))


@query(oracle("SELECT advertiser_id FROM advertisers WHERE advertiser_id NOT IN (SELECT advertiser_id FROM interest)", "advertisers", "interest"))
def missing_anti(spark, m, d):
    return market.advertisers(spark, d).join(m.interest, "advertiser_id", "left_anti").select("advertiser_id")


@query("""WITH words AS (SELECT DISTINCT conv_id * 1000 + turn AS query_id, unnest(string_split_regex(lower(text), '[^a-z]+')) AS w FROM conversations WHERE role = 'user'),
voc AS (SELECT CAST(row_number() OVER (ORDER BY n DESC, w) - 1 AS INTEGER) AS phrase_id, w FROM (SELECT w, count(*) AS n FROM words WHERE length(w) > 2 GROUP BY 1) QUALIFY row_number() OVER (ORDER BY n DESC, w) <= 64),
hits AS (SELECT query_id, phrase_id FROM words JOIN voc USING (w)), df AS (SELECT phrase_id, count(*) AS df FROM hits GROUP BY 1)
SELECT query_id, arg_min(phrase_id, df * 100000 + phrase_id) AS phrase_id FROM hits JOIN df USING (phrase_id) GROUP BY 1""")
def match_phrases_text(spark, m, d):
    asked = market.table(spark, d, "conversations").where("role = 'user'").select((F.col("conv_id") * 1000 + F.col("turn")).alias("query_id"), "text")
    words = asked.select("query_id", F.explode(F.array_distinct(F.split(F.lower("text"), "[^a-z]+"))).alias("phrase")).distinct().where(F.length("phrase") > 2).groupBy("phrase").count()
    common = words.orderBy(F.desc("count"), "phrase").limit(64)
    voc = common.select((F.row_number().over(Window.orderBy(F.desc("count"), "phrase")) - 1).alias("phrase_id"), "phrase")
    return auction.match_by_token(asked, F.broadcast(voc), "text")


@query("""WITH x AS (SELECT label, p, avg(CAST(v AS DOUBLE)) AS v FROM (SELECT label, unnest(range(64)) AS p, unnest(embedding) AS v FROM embeddings) GROUP BY 1, 2),
c AS (SELECT label, list(v ORDER BY p) AS c, sqrt(sum(v * v)) AS n FROM x GROUP BY 1),
s AS (SELECT vec_id AS query_id, label AS phrase_id, list_sum(list_transform(list_zip(embedding, c.c), lambda z: CAST(z[1] AS DOUBLE) * z[2])) / n AS s FROM (SELECT vec_id, embedding FROM embeddings) CROSS JOIN c)
SELECT query_id, phrase_id FROM s QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY s DESC, phrase_id) = 1""")
def match_phrases_vector(spark, m, d):
    items = market.table(spark, d, "embeddings")
    return auction.match_by_centroid(items.select(F.col("vec_id").alias("query_id"), "embedding"), items.select("label", "embedding"))


@query(oracle(f", shown AS (SELECT *, coalesce(next_type = 'click' AND epoch_us(next_ts) - epoch_us(shown_at) <= {10 * DAY}, FALSE) AS hit FROM impressions), c AS (SELECT i.advertiser_id, ad_id, price, budget, coalesce(sum(price) OVER (PARTITION BY i.advertiser_id ORDER BY next_ts, ad_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before FROM shown i JOIN advertisers a ON a.advertiser_id = i.advertiser_id WHERE hit) SELECT advertiser_id, ad_id, CAST(greatest(0, least(price, budget - before)) AS BIGINT) AS charged, CAST(price - greatest(0, least(price, budget - before)) AS BIGINT) AS forgiven FROM c", "impressions", "advertisers"))
def charges(spark, m, d):
    clicks = market.impressions(spark, d).where(market.clicked(10)).select("advertiser_id", "ad_id", F.col("next_ts").alias("click_ts"), "price")
    return pricing.charge(clicks, market.advertisers(spark, d)).select("advertiser_id", "ad_id", "charged", "forgiven")


# --- shared aggregation ----------------------------------------------------------------------------


@query(oracle("SELECT signature, count(*) AS size FROM (SELECT advertiser_id, list_sort(list(DISTINCT phrase_id)) AS signature FROM interest GROUP BY 1) GROUP BY 1", "interest").replace("SELECT signature, count", "SELECT array_to_string(signature, ',') AS signature, count"))
def fragments(spark, m, d):
    return frag.fragments(m.interest).select(F.array_join(F.transform("signature", lambda x: x.cast("string")), ",").alias("signature"), "size")


@query("SELECT array_to_string(signature, ',') AS signature, count(*) AS size FROM (SELECT o_custkey, list_sort(list(DISTINCT o_orderpriority)) AS signature FROM orders GROUP BY 1) GROUP BY 1")
def fragments_of_priorities(spark, m, d):
    """Few overlapping phrases: thousands of advertisers fold into some thirty fragments."""
    rows = frag.fragments(market.priority_interest(spark, d).withColumnRenamed("phrase", "phrase_id"), "sorted")
    return rows.select(F.array_join("signature", ",").alias("signature"), "size")


_CLUSTERED = (", o AS (SELECT phrase_id, row_number() OVER (ORDER BY count(*) DESC, phrase_id) - 1 AS o FROM interest GROUP BY 1), "
              f"c AS (SELECT phrase_id, CAST(o // {frag.CLUSTER} AS INTEGER) AS cluster, CAST(o % {frag.CLUSTER} AS INTEGER) AS bit FROM o), "
              "mk AS (SELECT cluster, advertiser_id, bit_or(1::BIGINT << bit) AS mask FROM interest JOIN c USING (phrase_id) GROUP BY 1, 2), "
              "fr AS (SELECT cluster, mask, count(*) AS size FROM mk GROUP BY 1, 2) ")  # fmt: skip


@query(oracle(_CLUSTERED + "SELECT cluster, mask, size FROM fr", "interest"))
def cluster_fragments(spark, m, d):
    return frag.cluster_fragments(m.problem[2])


@query(oracle(_CLUSTERED + "SELECT inside, across, inside + across AS total_cost FROM (SELECT CAST(sum(size - 1) AS BIGINT) AS inside FROM fr), (SELECT CAST(sum(n - 1) AS BIGINT) AS across FROM (SELECT phrase_id, count(*) AS n FROM fr JOIN c USING (cluster) WHERE mask & (1::BIGINT << bit) <> 0 GROUP BY 1))", "interest"))
def fragment_only_cost(spark, m, d):
    return sharing.fragment_cost(m.problem[2], m.problem[1])


@query(oracle("SELECT CAST(sum(n) AS BIGINT) AS scanned, CAST(sum(n - 1) AS BIGINT) AS total_cost FROM (SELECT count(*) AS n FROM interest GROUP BY phrase_id)", "interest"))
def unshared_cost(spark, m, d):
    return sharing.unshared_cost(m.interest)


@query(oracle("SELECT round(sum(sr * (n - 1)), 6) AS expected_cost, round(sum(sr * n), 6) AS expected_scans FROM rates JOIN (SELECT phrase_id, count(*) AS n FROM interest GROUP BY 1) USING (phrase_id)", "rates", "interest"))
def expected_cost_unshared(spark, m, d):
    return sharing.unshared_cost(m.interest, m.rates)


@query(oracle("SELECT phrase_id, min(phrase_id) OVER (PARTITION BY members) AS canonical_phrase_id, n AS advertisers FROM (SELECT phrase_id, list(advertiser_id ORDER BY advertiser_id) AS members, count(*) AS n FROM interest GROUP BY 1)", "interest"))
def normalised_queries(spark, m, d):
    return frag.normalise_queries(m.interest)


@query(oracle(f"SELECT phrase_id, rank, advertiser_id, score FROM ranked WHERE rank <= {K}", "ranked"))
def shared_topk_result(spark, m, d):
    """Every phrase in one round, by the shared plan: row for row what each phrase alone gives."""
    everything = m.interest.select(F.lit(0).cast("long").alias("round_id"), "phrase_id").distinct()
    return m.resolve(everything, K).select("phrase_id", "rank", "advertiser_id", "score")


@query(oracle(f"SELECT round_id, phrase_id, rank, advertiser_id, score FROM ranked JOIN rounds USING (phrase_id) WHERE rank <= {K}", "ranked", "rounds"))
def shared_topk_rounds(spark, m, d):
    return m.resolve(None, K)


@query(oracle(f", r AS (SELECT DISTINCT round_id FROM rounds), b AS (SELECT round_id, o_custkey AS advertiser_id, arg_max(CAST(round(o_totalprice * 100) AS BIGINT) // 100000, (o_orderdate, o_orderkey)) AS bid FROM orders JOIN r ON epoch_us(o_orderdate) <= round_id * {24 * HOUR} GROUP BY 1, 2), s AS (SELECT round_id, phrase_id, advertiser_id, bid * factor AS score FROM b JOIN factors USING (advertiser_id) JOIN interest USING (advertiser_id) JOIN rounds USING (round_id, phrase_id)) SELECT round_id, phrase_id, CAST(rank AS INTEGER) AS rank, advertiser_id, score FROM (SELECT *, row_number() OVER (PARTITION BY round_id, phrase_id ORDER BY score DESC, advertiser_id) AS rank FROM s) WHERE rank <= {K}", "factors", "interest", "searches").replace("FROM orders JOIN r ON", "FROM orders JOIN r ON").replace(", r AS (", f", rounds AS (SELECT DISTINCT epoch_us(ts) // {24 * HOUR} AS round_id, phrase_id FROM searches WHERE epoch_us(ts) // {24 * HOUR} % 10 = 0), r AS ("))
def shared_topk_changing_bids(spark, m, d):
    """Bids change between rounds, the plan stays: every tenth day's round, as its SQL has it;
    ``shared_topk_daily_bids`` has all rounds."""
    return _changing_bids(spark, m, d, sharing.batch_rounds(m.searches, 24 * HOUR).where("round_id % 10 = 0"))


@query(ORACLE["shared_topk_changing_bids"].replace(f" WHERE epoch_us(ts) // {24 * HOUR} % 10 = 0", ""))
def shared_topk_daily_bids(spark, m, d):
    """Every day's round with the bids of its start."""
    return _changing_bids(spark, m, d, sharing.batch_rounds(m.searches, 24 * HOUR))


def _changing_bids(spark: SparkSession, m: Market, d: str, rounds: DataFrame) -> DataFrame:
    daily = rounds.select("round_id", "phrase_id").distinct()
    current = sharing.bids_as_of(market.bid_history(spark, d), daily, 24 * HOUR)
    scores = current.join(m.factors, "advertiser_id").select("round_id", "advertiser_id", (F.col("bid") * F.col("factor")).alias("score"))
    return sharing.run_shared(m.plan, m.problem[2], m.problem[1], scores, daily, K)


@query(oracle(f"SELECT round_id, o_custkey AS advertiser_id, arg_max(CAST(round(o_totalprice * 100) AS BIGINT) // 100000, (o_orderdate, o_orderkey)) AS bid FROM orders JOIN (SELECT DISTINCT epoch_us(ts) // {24 * HOUR} AS round_id FROM searches) ON epoch_us(o_orderdate) <= round_id * {24 * HOUR} GROUP BY 1, 2", "searches"))
def bids_as_of(spark, m, d):
    return sharing.bids_as_of(market.bid_history(spark, d), sharing.batch_rounds(m.searches, 24 * HOUR), 24 * HOUR)


@query()
def shared_plan_cost(spark, m, d):
    """Cost of the plans side by side: all apart, fragments only, shared (planned for certain and for
    uncertain searches), with the scans they need."""
    rows = None
    for name, kind, options in (("fragments only", "fragments", {}), ("shared, certain", "shared", {"mode": "certain"}), ("shared, expected", "shared", {}), ("shared, expected unit", "shared", {"unit": "expected"})):
        cost = sharing.expected_cost(sharing.plan_nodes(m.problem[0], kind, **options), m.rates).select(F.lit(name).alias("plan"), "total_cost", "expected_cost")
        rows = cost if rows is None else rows.unionAll(cost)
    apart = sharing.unshared_cost(m.interest).crossJoin(sharing.unshared_cost(m.interest, m.rates)).select(F.lit("apart").alias("plan"), "total_cost", "expected_cost")
    return rows.unionAll(apart)


@query()
def shared_plan_nodes(spark, m, d):
    return m.plan.select("cluster", "node_id", "level", "kind", F.size("members").alias("fragments"), "n_advertisers", F.size("phrases").alias("serves"))


@query()
def shared_plan_trace(spark, m, d):
    return sharing.plan_trace(m.problem[0])


@query(oracle("SELECT CAST(NULL AS VARCHAR) AS rule, CAST(NULL AS INTEGER) AS item FROM bids WHERE FALSE", "bids"))
def plan_violations(spark, m, d):
    return sharing.validate_plan(m.plan, m.interest)


@query()
def realised_cost_rounds(spark, m, d):
    """Merges of each round against the expectation: how far phrases are from independent."""
    per = sharing.realised_cost(m.plan, m.occurring)
    return per.crossJoin(F.broadcast(sharing.expected_cost(m.plan, m.rates).select("expected_cost")))


_COIN = "SELECT a AS advertiser_id, CAST(q AS INTEGER) AS phrase_id FROM (SELECT DISTINCT c_custkey AS a FROM customer ORDER BY 1 LIMIT 20), range(10) t(q) WHERE substr(md5(a || '|' || q || '|42'), 1, 1) < '8'"


def _coin(spark: SparkSession, d: str) -> DataFrame:
    """The twenty lowest customers times ten queries, an edge where a coin from md5 says so."""
    people = market.table(spark, d, "customer").select(F.col("c_custkey").alias("advertiser_id")).distinct().orderBy("advertiser_id").limit(20)
    coin = F.substring(F.md5(F.concat_ws("|", F.col("advertiser_id"), F.col("phrase_id"), F.lit("42"))), 1, 1) < "8"
    return people.crossJoin(spark.range(10).select(F.col("id").cast("int").alias("phrase_id"))).where(coin)


@query(_COIN)
def coin_queries(spark, m, d):
    return _coin(spark, d)


@query()
def cost_by_query_probability(spark, m, d):
    """Expected cost against the probability of the queries, ten random queries over twenty
    advertisers: more certain queries save more.  Equal probabilities scale all gains alike, so one
    plan per search serves the whole curve."""
    edges = [(r.phrase_id, r.advertiser_id) for r in _coin(spark, d).collect()]  # at most 200 edges
    place = {a: i for i, a in enumerate(sorted({a for _, a in edges}))}
    sets: dict[int, int] = {}
    for q, a in edges:
        sets[q] = sets.get(q, 0) | 1 << place[a]
    asked = {q: s for i, (q, s) in enumerate(sorted(sets.items())) if s & (s - 1) and s not in [t for p, t in sets.items() if p < q]}
    plans = {"apart": planner.plan_without_sharing(asked, len(place)), "shared": planner.plan_shared(asked, len(place), dict.fromkeys(asked, 1.0))}
    rows = []
    for step in range(1, 21):
        rates = dict.fromkeys(asked, step / 20)
        costs = {name: planner.expected_cost(p, rates) for name, p in plans.items()}
        rows.append((step / 20, round(costs["apart"], 6), round(costs["shared"], 6), round(1 - costs["shared"] / costs["apart"], 6)))
    return spark.createDataFrame(rows, "probability double, apart double, shared double, saved double")


@query()
def cover_sizes(spark, m, d):
    """Greedy covers against smallest ones on hard instances made from nations of regions."""
    groups = market.table(spark, d, "nation").groupBy("n_regionkey").agg(F.collect_list("n_nationkey").alias("n")).collect()
    base = [set(r.n) for r in groups]
    family = base + [a | set(sorted(b)[:2]) for a, b in combinations(base, 2)]
    queries, n = planner.hard_instance(family, closed=True)
    target = (1 << n) - 1
    sets = [s for s in queries.values() if s != target] + [1 << i for i in range(n)]
    greedy, best = planner.greedy_cover(target, sets), planner.minimum_cover(target, sets)
    return spark.createDataFrame([(n, len(sets), len(greedy), len(best))], "elements int, sets int, greedy int, smallest int")


_AGG = "SELECT phrase_id, {} AS result FROM scores GROUP BY 1"


def _aggregate(kind: str):
    def run(spark, m, d):
        return sharing.shared_aggregate(m.problem[2], m.problem[1], m.bids, "bid", kind)

    run.__name__ = f"shared_{kind}_result"
    return run


for _kind, _sql in (("sum", "CAST(sum(bid) AS BIGINT)"), ("count", "count(bid)"), ("max", "max(bid)"), ("min", "min(bid)"), ("mean", "round(avg(bid), 6)")):
    query(oracle(_AGG.format(_sql), "scores"))(_aggregate(_kind))


def _sets(m: Market) -> DataFrame:
    phrases = market.phrases(m.spark, m.folder)
    return phrases.select(F.explode(F.array_distinct(F.split("phrase", " "))).alias("set_name"), "phrase_id")


_SETS = ", sets AS (SELECT DISTINCT unnest(string_split(phrase, ' ')) AS set_name, phrase_id FROM phrases) "


@query(oracle(_SETS + "SELECT set_name, phrases, advertisers, max_bid, mean_bid, searches, searchers FROM (SELECT set_name, count(*) AS phrases FROM sets GROUP BY 1) LEFT JOIN (SELECT set_name, count(*) AS advertisers, max(bid) AS max_bid, round(avg(bid), 6) AS mean_bid FROM (SELECT DISTINCT set_name, advertiser_id, bid FROM sets JOIN scores USING (phrase_id)) GROUP BY 1) USING (set_name) LEFT JOIN (SELECT set_name, count(*) AS searches, count(DISTINCT user_id) AS searchers FROM sets JOIN searches USING (phrase_id) GROUP BY 1) USING (set_name)", "phrases", "scores", "searches"))
def phrase_set_stats(spark, m, d):
    return statistics.phrase_set_stats(_sets(m), m.interest, m.bids, m.searches)


@query()
def approximate_searchers(spark, m, d):
    return statistics.approximate_searchers(_sets(m), m.searches)


@query(oracle("SELECT n_regionkey, n_name, count(*) AS advertisers, CAST(sum(bid) AS BIGINT) AS sum_bid, max(bid) AS max_bid FROM customer JOIN bids ON c_custkey = advertiser_id JOIN nation ON c_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, n_name)", "bids"))
def rollup_region_nation(spark, m, d):
    return statistics.rollup_bids(market.table(spark, d, "customer"), market.table(spark, d, "nation"), m.bids)


@query(oracle("SELECT x.phrase_id AS a, y.phrase_id AS b, count(*) AS common, round(count(*) / (any_value(nx.n) + any_value(ny.n) - count(*)), 6) AS jaccard FROM interest x JOIN interest y ON x.advertiser_id = y.advertiser_id AND x.phrase_id < y.phrase_id JOIN (SELECT phrase_id, count(*) AS n FROM interest GROUP BY 1) nx ON nx.phrase_id = x.phrase_id JOIN (SELECT phrase_id, count(*) AS n FROM interest GROUP BY 1) ny ON ny.phrase_id = y.phrase_id GROUP BY 1, 2", "interest"))
def overlap_pairs(spark, m, d):
    return statistics.overlap_pairs(m.interest)


# --- algebra ---------------------------------------------------------------------------------------

_FLAGS = "(SELECT x & 16 <> 0 AS a1, x & 8 <> 0 AS a2, x & 4 <> 0 AS a3, x & 2 <> 0 AS a4, x & 1 <> 0 AS a5, count(*) AS asked FROM (SELECT o_orderkey % 32 AS x FROM orders) GROUP BY ALL)"


@query(f"""SELECT *, CASE WHEN a3 AND a5 AND (a1 OR a2) THEN 'trivial' WHEN a1 AND a2 AND a5 AND a4 THEN 'Abelian group' WHEN a1 AND a2 AND a5 THEN 'group'
 WHEN a1 AND a3 AND a4 AND a2 THEN 'semilattice with identity' WHEN a1 AND a3 AND a4 THEN 'semilattice' WHEN a1 AND a3 THEN 'band' WHEN a1 AND a2 AND a4 THEN 'commutative monoid'
 WHEN a1 AND a2 THEN 'monoid' WHEN a1 AND a5 THEN 'group' WHEN a1 THEN 'semigroup' WHEN a5 AND a2 THEN 'loop' WHEN a5 THEN 'quasigroup' ELSE 'magma' END AS structure,
 CASE WHEN NOT a1 AND NOT a3 THEN 'PTime' WHEN NOT a1 AND a3 AND NOT a5 THEN 'PTime' WHEN NOT a1 AND a2 AND a3 AND a5 THEN 'O(1)' WHEN a1 AND a3 AND a5 THEN 'O(1)'
 WHEN a1 AND NOT a3 AND NOT a5 AND a4 THEN 'NP-complete' WHEN a1 AND a2 AND NOT a3 AND a5 AND a4 THEN 'NP-complete' WHEN a1 AND a3 AND NOT a5 AND a4 THEN 'NP-complete' ELSE 'open' END AS complexity FROM {_FLAGS}""")
def complexity_table(spark, m, d):
    """The aggregates that orders ask for: the last five bits of a key are the axioms.  Each combination with
    its structure, the complexity of sharing, and the orders."""
    bits = F.col("o_orderkey") % 32
    asked = market.table(spark, d, "orders").select(*(bits.bitwiseAND(F.lit(16 >> i)).cast("boolean").alias(a.lower()) for i, a in enumerate(algebra.AXIOMS)))
    return algebra.classified(asked.groupBy(*asked.columns).agg(F.count("*").alias("asked")))


@query("SELECT * FROM (VALUES ('A1', true), ('A2', true), ('A3', true), ('A4', true), ('A5', false)) t(axiom, holds)")
def axioms_of_max(spark, m, d):
    """The axioms of max over a few values, tested by joins on its operation table."""
    values = market.table(spark, d, "nation").select(F.col("n_regionkey").cast("int").alias("v")).distinct()
    pairs = values.select(F.col("v").alias("a")).crossJoin(values.select(F.col("v").alias("b"))).select("a", "b", F.greatest("a", "b").alias("r"))
    return algebra.check_axioms_relational(pairs)


# --- shared sorting and the threshold algorithm -----------------------------------------------------


@query(oracle("SELECT phrase_id, CAST(row_number() OVER (PARTITION BY phrase_id ORDER BY factor_q DESC, advertiser_id) AS INTEGER) AS pos, advertiser_id, factor_q FROM interest", "interest"))
def ctr_order(spark, m, d):
    return threshold.ctr_order(m.interest)


@query(oracle("SELECT phrase_id, CAST(row_number() OVER (PARTITION BY phrase_id ORDER BY bid DESC, advertiser_id) AS INTEGER) AS pos, advertiser_id, bid FROM scores", "scores"))
def bid_order(spark, m, d):
    return threshold.bid_order(m.interest, m.bids)


_TA = f""", r AS (SELECT *, row_number() OVER (PARTITION BY phrase_id ORDER BY bid DESC, advertiser_id) AS rb, row_number() OVER (PARTITION BY phrase_id ORDER BY factor_q DESC, advertiser_id) AS rc FROM scores),
t AS (SELECT x.phrase_id, x.rb AS stage, x.bid * y.factor_q AS lim FROM r x JOIN r y ON x.phrase_id = y.phrase_id AND x.rb = y.rc),
ok AS (SELECT t.phrase_id, stage FROM t JOIN r ON r.phrase_id = t.phrase_id AND least(rb, rc) <= stage AND score_q > lim GROUP BY 1, 2 HAVING count(*) >= {K}),
stop AS (SELECT t.phrase_id, coalesce(min(ok.stage), max(t.stage)) AS stop FROM t LEFT JOIN ok USING (phrase_id, stage) GROUP BY 1),
seen AS (SELECT r.*, stop FROM r JOIN stop USING (phrase_id) WHERE least(rb, rc) <= stop),
top AS (SELECT phrase_id, CAST(row_number() OVER (PARTITION BY phrase_id ORDER BY score_q DESC, advertiser_id) AS INTEGER) AS rank, advertiser_id, score_q AS score, stop AS stop_stage, 2 * stop AS sorted_accesses, count(*) OVER (PARTITION BY phrase_id) AS random_accesses FROM seen)
SELECT * FROM top WHERE rank <= {K}"""


@query(oracle(_TA, "scores"))
def threshold_topk(spark, m, d):
    return threshold.threshold_topk(m.interest, m.bids, K)


@query(oracle(_TA, "scores"))
def threshold_pulled(spark, m, d):
    return threshold.threshold_pulled(m.interest, m.bids, K)


@query(oracle(_TA.replace("SELECT * FROM top", "SELECT phrase_id, rank, advertiser_id, score FROM top"), "scores"))
def threshold_blocks(spark, m, d):
    return threshold.threshold_blocks(threshold.write_orders(m.interest, m.bids), K).drop("prefix")


@query(oracle(_TA.replace("score_q > lim", "score_q >= lim").replace(f"SELECT * FROM top WHERE rank <= {K}", "SELECT DISTINCT phrase_id, stop_stage FROM top"), "scores"))
def threshold_stages(spark, m, d):
    return threshold.stages(m.interest, m.bids, K, "plain")[1].select("phrase_id", "stop_stage")


def _sort_rows(m: Market) -> DataFrame:
    return shared_sort.sort_input(m.interest, m.bids, m.rates)


@query(oracle(f"SELECT phrase_id, CAST(rank AS INTEGER) AS rank, advertiser_id, score FROM (SELECT phrase_id, row_number() OVER (PARTITION BY phrase_id ORDER BY score_q DESC, advertiser_id) AS rank, advertiser_id, score_q AS score FROM scores JOIN rates USING (phrase_id)) WHERE rank <= {K}", "scores", "rates"))
def shared_sort_result(spark, m, d):
    rows = shared_sort.sort_input(m.interest, m.bids, m.rates)
    return shared_sort.run_shared_sort(rows, K).select("phrase_id", "rank", "advertiser_id", "score")


@query()
def shared_sort_cost(spark, m, d):
    """Values sent by merge operators: shared or apart, on demand or upfront (all phrases)."""
    return shared_sort.sort_costs(_sort_rows(m), K)


@query(oracle("SELECT x.phrase_id AS a, y.phrase_id AS b, round(x.sr + y.sr - 1 + (1 - x.sr) * (1 - y.sr), 6) AS saving FROM rates x JOIN rates y ON x.phrase_id < y.phrase_id", "rates"))
def sort_saving_pairs(spark, m, d):
    return shared_sort.saving_pairs(m.rates)


# --- budgets ---------------------------------------------------------------------------------------


def _ads(spark: SparkSession, d: str) -> DataFrame:
    return budget.with_ctr(market.outstanding(spark, d))


def _ledger(spark: SparkSession, m: Market, d: str) -> DataFrame:
    """Advertisers that are users of the event stream, each in five auctions."""
    users = market.table(spark, d, "events").select(F.col("user_id").cast("bigint").alias("advertiser_id")).distinct()
    return budget.ledger(market.advertisers(spark, d).join(users, "advertiser_id", "left_semi"), m.bids, _ads(spark, d), 5)


@query(oracle(f"SELECT advertiser_id, CAST(greatest(0, budget - coalesce(spent, 0)) AS BIGINT) AS budget FROM advertisers LEFT JOIN (SELECT advertiser_id, sum(least(price, greatest(0, budget - before))) AS spent FROM (SELECT i.advertiser_id, price, budget, coalesce(sum(price) OVER (PARTITION BY i.advertiser_id ORDER BY next_ts, ad_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before FROM (SELECT * FROM impressions WHERE coalesce(next_type = 'click' AND epoch_us(next_ts) - epoch_us(shown_at) <= {10 * DAY}, FALSE)) i JOIN advertisers a ON a.advertiser_id = i.advertiser_id) GROUP BY 1) USING (advertiser_id)", "impressions", "advertisers"))
def remaining_budget(spark, m, d):
    return budget.remaining_budget(market.advertisers(spark, d), charges(spark, m, d))


@query(oracle("SELECT round_id, advertiser_id, count(*) AS m FROM interest JOIN rounds USING (phrase_id) GROUP BY 1, 2", "interest", "rounds"))
def auction_counts(spark, m, d):
    return budget.auction_counts(m.occurring, m.interest)


@query(oracle("SELECT advertiser_id, round(least(bid, greatest(0, budget) / m), 6) AS throttled FROM ledger", "ledger"))
def throttle_simple(spark, m, d):
    return _ledger(spark, m, d).select("advertiser_id", F.round(budget.throttle_simple(), 6).alias("throttled"))


_MOMENTS = ", mo AS (SELECT l.*, coalesce(sum(price), 0) AS omega, coalesce(sum(price * ctr), 0) AS mu, coalesce(sum(price * price * ctr * (1 - ctr)), 0) AS var, coalesce(sum(CAST(price * price AS DOUBLE)), 0) AS sq, count(price) AS n FROM ledger l LEFT JOIN ads USING (advertiser_id) GROUP BY ALL) "


@query(oracle(_MOMENTS + "SELECT advertiser_id, round(least(bid, greatest(0, budget - omega) / m), 6) AS throttled FROM mo", "ledger", "ads"))
def throttle_worst_case(spark, m, d):
    rows = budget.debt_moments(_ledger(spark, m, d))
    return rows.select("advertiser_id", F.round(budget.throttle_known(F.col("omega").cast("double")), 6).alias("throttled"))


@query(oracle(_MOMENTS + "SELECT advertiser_id, round(least(bid, greatest(0, budget - mu) / m), 4) AS throttled FROM mo", "ledger", "ads"))
def throttle_mean_debt(spark, m, d):
    rows = budget.debt_moments(_ledger(spark, m, d))
    return rows.select("advertiser_id", F.round(budget.throttle_known(F.col("mu")), 4).alias("throttled"))


@query(oracle(_MOMENTS + "SELECT advertiser_id, CAST(omega AS BIGINT) AS omega, round(mu, 4) AS mu, round(var, 2) AS variance, sq AS squares FROM mo", "ledger", "ads"))
def debt_moments(spark, m, d):
    return budget.debt_moments(_ledger(spark, m, d)).select("advertiser_id", "omega", F.round("mu", 4).alias("mu"), F.round("variance", 2).alias("variance"), "squares")


_DIST = "RECURSIVE , num AS (SELECT a.*, row_number() OVER (PARTITION BY advertiser_id ORDER BY price, ctr, ad_id) AS i FROM ads a), dist AS (SELECT advertiser_id, CAST(0 AS BIGINT) AS i, CAST(0 AS BIGINT) AS spent, CAST(1 AS DOUBLE) AS p FROM ledger UNION ALL SELECT d.advertiser_id, d.i + 1, d.spent + hit * price, d.p * CASE hit WHEN 1 THEN ctr ELSE 1 - ctr END FROM dist d JOIN num n ON n.advertiser_id = d.advertiser_id AND n.i = d.i + 1, (VALUES (0), (1)) h(hit)), fin AS (SELECT * FROM dist QUALIFY i = max(i) OVER (PARTITION BY advertiser_id)) "


@query(oracle(_DIST + "SELECT advertiser_id, round(sum(p * least(bid, greatest(0, budget - spent) / m)), 4) AS throttled FROM fin JOIN ledger USING (advertiser_id) GROUP BY 1", "ledger", "ads"))
def throttle_exact(spark, m, d):
    return budget.throttle_exact(_ledger(spark, m, d)).select("advertiser_id", F.round("throttled", 4).alias("throttled"))


@query(oracle(_DIST + "SELECT advertiser_id, least(spent, greatest(0, budget)) AS spent, round(sum(p), 6) AS prob FROM fin JOIN ledger USING (advertiser_id) GROUP BY 1, 2", "ledger", "ads"))
def spend_distribution(spark, m, d):
    return budget.spend_rows(_ledger(spark, m, d)).select("advertiser_id", "spent", F.round("prob", 6).alias("prob"))


@query(oracle(_DIST + "SELECT advertiser_id, round(sum(p * greatest(0, spent - budget)), 4) AS expected_forgiven FROM fin JOIN ledger USING (advertiser_id) GROUP BY 1", "ledger", "ads"))
def forgiven_exposure(spark, m, d):
    return budget.forgiven(_ledger(spark, m, d)).select("advertiser_id", F.round("expected_forgiven", 4).alias("expected_forgiven"))


@query(oracle(_MOMENTS + """, e AS (SELECT *, budget - m * bid AS edge FROM mo)
SELECT advertiser_id, round(CASE WHEN budget <= 0 THEN 0 WHEN omega <= edge THEN bid WHEN n = 0 THEN least(bid, budget / m) ELSE bid * CASE WHEN edge <= 0 THEN 0 WHEN omega < edge THEN 1 WHEN edge <= mu THEN 0 ELSE 1 - exp(-2 * (edge - mu) ** 2 / sq) END END, 4) AS lo,
round(CASE WHEN budget <= 0 THEN 0 WHEN omega <= edge THEN bid WHEN n = 0 THEN least(bid, budget / m) ELSE least(bid, budget / m) * CASE WHEN budget >= mu THEN 1 ELSE exp(-2 * (mu - budget) ** 2 / sq) END END, 4) AS hi FROM e""", "ledger", "ads"))
def throttle_bounds_depth0(spark, m, d):
    return budget.bound_columns(_ledger(spark, m, d)).select("advertiser_id", F.round("lo", 4).alias("lo"), F.round("hi", 4).alias("hi"))


@query()
def throttle_bounds_refined(spark, m, d):
    """Mean interval width by depth, form, tail and order, and how many intervals miss the exact
    value: none for the sound forms."""
    rows = budget.throttle_exact(_ledger(spark, m, d)).where(F.size("ads") > 0).select("advertiser_id", "budget", "bid", "m", "ads", "throttled")
    out = None
    for depth in (0, 1, 2, 4):
        for form, order, variant, tail in (("joint", "price_desc", "sound", "hoeffding"), ("joint", "price_asc", "sound", "hoeffding"), ("separate", "price_desc", "sound", "hoeffding"), ("joint", "price_desc", "sound", "best"), ("separate", "price_desc", "printed", "hoeffding")):
            b = budget.refined_bounds(rows, depth, form, order, variant, tail)
            missed = (F.col("throttled") < F.col("bounds.lo") - 1e-6) | (F.col("throttled") > F.col("bounds.hi") + 1e-6)
            row = b.agg(F.round(F.avg(F.col("bounds.hi") - F.col("bounds.lo")), 4).alias("mean_width"), F.sum(missed.cast("long")).alias("missed")).select(F.lit(depth).alias("depth"), F.lit(form).alias("form"), F.lit(order).alias("expansion"), F.lit(variant).alias("variant"), F.lit(tail).alias("tail"), "mean_width", "missed")
            out = row if out is None else out.unionAll(row)
    return out


@query(oracle(_DIST + f", b AS (SELECT advertiser_id, sum(p * least(bid, greatest(0, budget - spent) / m)) AS throttled FROM fin JOIN ledger USING (advertiser_id) GROUP BY 1) SELECT phrase_id, CAST(rank AS INTEGER) AS rank, advertiser_id, round(throttled, 4) AS throttled FROM (SELECT phrase_id, advertiser_id, throttled, row_number() OVER (PARTITION BY phrase_id ORDER BY round(throttled * factor_q, 6) DESC, advertiser_id) AS rank FROM b JOIN interest USING (advertiser_id)) WHERE rank <= {K}", "ledger", "ads", "interest"))
def throttled_topk(spark, m, d):
    best, _ = budget.throttled_topk(_ledger(spark, m, d), m.interest, K)
    return best.select("phrase_id", "rank", "advertiser_id", F.round("throttled", 4).alias("throttled"))


@query()
def throttled_topk_effort(spark, m, d):
    """How deep the search had to refine: most advertisers are decided by their first interval."""
    _, state = budget.throttled_topk(_ledger(spark, m, d), m.interest, K)
    return state.groupBy("depth").agg(F.count("*").alias("advertisers"), F.sum("need").alias("outstanding_ads"))


@query()
def shared_topk_throttled(spark, m, d):
    """The shared plan with throttled bids, scaled to integers, in place of the bids."""
    exact = budget.throttle_exact(_ledger(spark, m, d)).select("advertiser_id", F.floor(F.round(F.col("throttled") * 1000, 3)).cast("long").alias("b"))
    scores = exact.join(m.factors, "advertiser_id").select("advertiser_id", (F.col("b") * F.col("factor")).alias("score"))
    everything = m.interest.select(F.lit(0).cast("long").alias("round_id"), "phrase_id").distinct()
    return sharing.run_shared(m.plan, m.problem[2], m.problem[1], scores, everything, K).select("phrase_id", "rank", "advertiser_id", "score")


@query()
def policy_revenue(spark, m, d):
    """Ignoring, cutting, worst-case, mean and expected throttling over the same rounds."""
    people = _ledger(spark, m, d).where("budget > 0").select("advertiser_id", "bid", F.col("budget"))
    return budget.policy_revenue(people, m.occurring, m.interest)


# --- rounds ---------------------------------------------------------------------------------------


@query(oracle("SELECT * FROM (" + " UNION ALL ".join(f"SELECT CAST({w} AS BIGINT) AS width, count(*) AS rounds, CAST(sum(n) AS BIGINT) AS searches, CAST(sum(q) AS BIGINT) AS auctions, round(sum(wait) / sum(n) / 1e6, 6) AS mean_wait_seconds FROM (SELECT epoch_us(ts) // {w} AS r, count(*) AS n, count(DISTINCT phrase_id) AS q, sum((epoch_us(ts) // {w} + 1) * {w} - epoch_us(ts)) AS wait FROM searches GROUP BY 1)" for w in WIDTHS) + ")", "searches"))
def rounds_tradeoff(spark, m, d):
    return sharing.round_tradeoff(m.searches, WIDTHS)


@query(oracle("SELECT time_bucket(INTERVAL '6 hours', ts) AS round_start, phrase_id, count(*) AS searches FROM searches GROUP BY 1, 2", "searches"))
def round_tumbling(spark, m, d):
    return stream.rounds_of(m.searches, "6 hours", "1 hour")


@query(oracle("SELECT s AS start, phrase_id, count(*) AS searches FROM (SELECT phrase_id, unnest([time_bucket(INTERVAL '3 hours', ts), time_bucket(INTERVAL '3 hours', ts) - INTERVAL '3 hours']) AS s FROM searches) GROUP BY 1, 2", "searches"))
def round_sliding(spark, m, d):
    return stream.sliding_demand(m.searches, "6 hours", "3 hours", "1 hour")


@query(oracle(", f AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL '2 hours' THEN 0 ELSE 1 END AS new FROM searches), g AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM f) SELECT min(ts) AS start, max(ts) + INTERVAL '2 hours' AS \"end\", user_id, count(*) AS searches FROM g GROUP BY user_id, s", "searches"))
def user_sessions(spark, m, d):
    return stream.user_sessions(m.searches, "2 hours", "1 hour")


@query("SELECT v.event_id AS ad_id, c.event_id AS click_id FROM events v JOIN events c ON v.user_id = c.user_id AND c.ts > v.ts AND c.ts <= v.ts + INTERVAL '6 hours' WHERE v.event_type = 'view' AND c.event_type = 'click'")
def click_interval_join(spark, m, d):
    """Views and clicks within six hours: an equi join on the user and the time bucket, then the range."""
    events = market.table(spark, d, "events").select("event_id", "user_id", "ts", "event_type", F.expr("cast(0 as bigint)").alias("z"))
    bucket = F.floor(market.micros(F.col("ts")) / F.lit(6 * HOUR))
    views = events.where("event_type = 'view'").select(F.col("event_id").alias("ad_id"), "user_id", F.col("ts").alias("shown"), F.explode(F.array(bucket, bucket + 1)).alias("bucket"))
    clicks = events.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), "user_id", F.col("ts").alias("at"), bucket.alias("bucket"))
    return views.join(clicks, ["user_id", "bucket"]).where("at > shown and at <= shown + interval 6 hours").select("ad_id", "click_id")


@query("SELECT v.event_id AS ad_id, max(c.ts) AS last_click FROM events v JOIN events c ON v.user_id = c.user_id AND c.ts < v.ts WHERE v.event_type = 'view' AND c.event_type = 'click' GROUP BY 1")
def asof_bid(spark, m, d):
    """The last click of the user before each view, as an as-of join by one window."""
    events = market.table(spark, d, "events").where(F.col("event_type").isin("view", "click")).select("event_id", "user_id", "ts", "event_type")
    ordered = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.max(F.when(F.col("event_type") == "click", F.col("ts"))).over(ordered)
    return events.withColumn("last_click", last).where("event_type = 'view' and last_click is not null").select(F.col("event_id").alias("ad_id"), "last_click")


# --- other markets -----------------------------------------------------------------------------------


@query("""WITH w AS (SELECT source, unnest(list_distinct(string_split_regex(lower(text), '[^a-z]+'))) AS word, doc_id FROM documents),
v AS (SELECT word FROM w WHERE length(word) > 3 GROUP BY 1 ORDER BY count(*) DESC, word LIMIT 40),
b AS (SELECT word, source, count(*) AS bid FROM w JOIN v USING (word) GROUP BY 1, 2), f AS (SELECT source, CAST(sum(quality) AS BIGINT) * 10000 // count(quality) AS factor FROM documents JOIN labels USING (doc_id) GROUP BY 1)
SELECT word, source, bid * factor AS score FROM b JOIN f USING (source) QUALIFY row_number() OVER (PARTITION BY word ORDER BY bid * factor DESC, source) <= 4""")
def text_market(spark, m, d):
    """Sources advertise on frequent words of their texts, bidding by document frequency; the factor is
    the share of good documents."""
    docs = market.table(spark, d, "documents").select("doc_id", "source", "text")
    words = docs.select("source", F.explode(F.array_distinct(F.split(F.lower("text"), "[^a-z]+"))).alias("word"))
    by_source = words.where(F.length("word") > 3).groupBy("word", "source").agg(F.count("*").alias("bid"))
    common = by_source.groupBy("word").agg(F.sum("bid").alias("n")).orderBy(F.desc("n"), "word").limit(40)
    good = docs.select("doc_id", "source").join(market.table(spark, d, "labels"), "doc_id").groupBy("source").agg(F.expr("sum(quality) * 10000 div count(quality)").alias("factor"))
    rows = by_source.join(F.broadcast(common.select("word")), "word").join(good, "source").select("word", "source", (F.col("bid") * F.col("factor")).alias("score"))
    best = Window.partitionBy("word").orderBy(F.desc("score"), "source")
    return rows.withColumn("r", F.row_number().over(best)).where("r <= 4").drop("r")


@query("""WITH p AS (SELECT regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, regexp_extract(url, '^https?://[^/?#]+/([^/?#]*)', 1) AS phrase FROM pages)
SELECT phrase, host, n AS bid FROM (SELECT phrase, host, count(*) AS n FROM p GROUP BY 1, 2) QUALIFY row_number() OVER (PARTITION BY phrase ORDER BY n DESC, host) <= 4""")
def host_market(spark, m, d):
    """Hosts advertise on the first segment of their paths, bidding by page count."""
    pages = market.table(spark, d, "pages").select("url")
    rows = pages.select(F.expr("parse_url(url, 'HOST')").alias("host"), F.regexp_extract("url", "^https?://[^/?#]+/([^/?#]*)", 1).alias("phrase")).groupBy("phrase", "host").agg(F.count("*").alias("bid"))
    best = Window.partitionBy("phrase").orderBy(F.desc("bid"), "host")
    return rows.withColumn("r", F.row_number().over(best)).where("r <= 4").drop("r")


from . import experiments  # noqa: E402, F401  registers its queries
