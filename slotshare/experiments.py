"""Worked examples, baselines and comparisons as queries, beside those of ``queries``."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import algebra, klist
from .operators import auction, budget, pricing, sharing, statistics, threshold
from .plans import fragments as frag
from .plans import planner
from .queries import _AGG, _CLUSTERED, _DIST, _SETS, _TA, ORACLE, QUERIES, K, WIDTH, _ads, _ledger, _sets, query
from .sources import market, store
from .sources.market import DAY, HOUR, oracle
from .streaming import rounds as stream

# --- worked examples ---------------------------------------------------------------------------------

@query(oracle("""
, s AS (SELECT slot, slot_factor AS d FROM slots WHERE slot <= 2), r AS (SELECT phrase_id, advertiser_id, factor, score, rank AS p FROM ranked WHERE rank <= 3),
t AS (SELECT r.*, coalesce(d, 0) AS d, coalesce(lead(score) OVER w, 0) AS below, coalesce(lead(d) OVER w, 0) AS d2 FROM r LEFT JOIN s ON slot = p WINDOW w AS (PARTITION BY phrase_id ORDER BY p))
SELECT phrase_id, p AS slot, advertiser_id, round(score / 1e4, 4) AS score, round(score * d / 1e8, 4) AS value, round(CAST(below AS DOUBLE) / factor, 6) AS next_price,
round((SELECT sum((u.d - u.d2) * u.below) FROM t u WHERE u.phrase_id = t.phrase_id AND u.p >= t.p) / (d * factor), 6) AS externality_price FROM t WHERE d > 0 AND factor > 0""".strip(), "ranked", "slots"))
def three_bidders(spark: SparkSession, m, d: str) -> DataFrame:
    """The three best advertisers of each phrase and two slots: the placement, its value, and the prices of
    two rules."""
    placed = pricing.placed(m.winners(3), m.slots.where("slot <= 2")).where("factor > 0")
    after, own = (pricing.price(placed, rule).select("phrase_id", "rank", "advertiser_id", "score", "slot_factor", F.col("price").alias(f"{rule}_price")) for rule in ("next", "externality"))
    both = after.join(own.select("phrase_id", "rank", "externality_price"), ["phrase_id", "rank"])
    cells = (F.round(F.col("score") / 1e4, 4).alias("score"), F.round(F.col("score") * F.col("slot_factor") / 1e8, 4).alias("value"), F.round("next_price", 6).alias("next_price"), F.round("externality_price", 6).alias("externality_price"))
    return both.select("phrase_id", F.col("rank").alias("slot"), "advertiser_id", *cells)


@query(oracle("""
, i AS (SELECT advertiser_id AS a, phrase_id AS q FROM interest WHERE phrase_id < 2),
f AS (SELECT s, count(*) AS n FROM (SELECT a, list_sort(list(q)) AS s FROM i GROUP BY 1) GROUP BY 1)
SELECT count(*) AS scanned_apart, (SELECT CAST(sum(n) AS BIGINT) FROM f) AS scanned_shared, round(100 * (1 - (SELECT sum(n) FROM f) / count(*)), 1) AS saved_percent, CAST(count(*) - count(DISTINCT q) AS BIGINT) AS merges_apart,
(SELECT CAST(sum(n - 1) AS BIGINT) FROM f) + (SELECT CAST(sum(k - 1) AS BIGINT) FROM (SELECT q, count(*) AS k FROM (SELECT DISTINCT s, unnest(s) AS q FROM f) GROUP BY 1)) AS merges_shared FROM i""".strip(), "interest"))
def shoe_stores(spark, m, d):
    """The first two phrases, whose advertisers are general in part: scans and merges, apart and shared."""
    edges = m.interest.where("phrase_id < 2").select("phrase_id", "advertiser_id")
    edges, _ = store.written(edges)
    rates = edges.select("phrase_id", F.lit(1.0).alias("sr")).distinct()
    problem, _, members = sharing.problems(edges, rates)
    cost = sharing.expected_cost(sharing.plan_nodes(problem), rates).select(F.col("total_cost").alias("merges_shared"))
    apart = sharing.unshared_cost(edges).select(F.col("total_cost").alias("merges_apart"))
    scanned = sharing.scans(edges, members).select(F.col("apart").alias("scanned_apart"), F.col("shared").alias("scanned_shared"), F.round("saved_percent", 1).alias("saved_percent"))
    return scanned.crossJoin(apart).crossJoin(cost)


@query(oracle(_CLUSTERED + "SELECT (SELECT count(*) FROM interest) AS apart, CAST(sum(size) AS BIGINT) AS shared, round(100 * (1 - sum(size) / (SELECT count(*) FROM interest)), 2) AS saved_percent FROM fr", "interest"))
def scans_saved(spark, m, d):
    return sharing.scans(m.interest, m.problem[2])


@query(oracle(", s AS (SELECT phrase_id, list(advertiser_id ORDER BY advertiser_id) AS l FROM interest GROUP BY 1) SELECT count(*) AS phrases, count(DISTINCT l) AS base_cost FROM s", "interest"))
def base_cost(spark, m, d):
    """The least that any plan costs above the fragments: a node for each distinct query."""
    return frag.normalise_queries(m.interest).groupBy().agg(F.count("*").alias("phrases"), F.countDistinct("canonical_phrase_id").alias("base_cost"))


@query(oracle(", f AS (SELECT signature, count(*) AS n FROM (SELECT advertiser_id, list_sort(list(phrase_id)) AS signature FROM interest GROUP BY 1) GROUP BY 1) SELECT (SELECT CAST(sum(n - 1) AS BIGINT) FROM f) AS inside, (SELECT CAST(sum(k - 1) AS BIGINT) FROM (SELECT q, count(*) AS k FROM (SELECT unnest(signature) AS q FROM f) GROUP BY 1)) AS across", "interest"))
def joint_fragment_cost(spark, m, d):
    """Fragments of all phrases at once, shared and nothing else: merges inside them and across.  With
    many phrases, nearly every advertiser is a fragment; clusters of phrases have fewer and share more."""
    pieces, _ = store.written(frag.fragments(m.interest))
    inside = pieces.groupBy().agg(F.sum(F.col("size") - 1).alias("inside"))
    across = pieces.select(F.explode("signature").alias("q")).groupBy("q").agg((F.count("*") - 1).alias("k")).groupBy().agg(F.sum("k").alias("across"))
    return inside.crossJoin(across)


# --- general rates --------------------------------------------------------------------------------------

_BEST_OF_FOUR = """, c AS (SELECT * FROM v QUALIFY row_number() OVER (PARTITION BY phrase_id, slot ORDER BY v DESC, advertiser_id) <= 4)
SELECT phrase_id, {} AS value FROM c w JOIN c x USING (phrase_id) JOIN c y USING (phrase_id) JOIN c z USING (phrase_id)
WHERE w.slot = 1 AND x.slot = 2 AND y.slot = 3 AND z.slot = 4 AND w.advertiser_id NOT IN (x.advertiser_id, y.advertiser_id, z.advertiser_id) AND x.advertiser_id NOT IN (y.advertiser_id, z.advertiser_id) AND y.advertiser_id <> z.advertiser_id GROUP BY 1"""
_GENERAL = oracle(", v AS (SELECT phrase_id, advertiser_id, slot, bid * factor * slot_factor * CASE WHEN (advertiser_id + slot) % 2 = 0 THEN 11 ELSE 10 END AS v FROM scores, slots) " + _BEST_OF_FOUR.format("CAST(max(w.v + x.v + y.v + z.v) AS BIGINT)"), "scores", "slots")


def _general_values(m) -> DataFrame:
    """(advertiser_id, slot, value) of rates that are not separable: even sums of advertiser and slot
    click more."""
    few = F.broadcast(m.slots.select("slot", F.col("factor").alias("slot_factor")))
    lift = F.when((F.col("advertiser_id") + F.col("slot")) % 2 == 0, 11).otherwise(10)
    return m.scores.crossJoin(few).select("advertiser_id", "slot", (F.col("score") * F.col("slot_factor") * lift).alias("value"))


def _totals(assigned: DataFrame) -> DataFrame:
    return assigned.groupBy("phrase_id").agg(F.round(F.sum("value")).cast("long").alias("value"))


@query(_GENERAL)
def winners_general_shared(spark, m, d):
    """The shared plan run once per slot, then each phrase solved on the union of its lists."""
    values, _ = store.written(_general_values(m))
    scores = values.select(F.col("slot").cast("long").alias("round_id"), "advertiser_id", F.col("value").alias("score"))
    asked = m.interest.select("phrase_id").distinct().crossJoin(F.broadcast(m.slots.select(F.col("slot").cast("long").alias("round_id"))))
    lists = sharing.run_shared(m.plan, m.problem[2], m.problem[1], scores, asked, K)
    return _totals(auction.winners_general_shared(lists, values))


@query(_GENERAL)
def assign_general_all(spark, m, d):
    """Baseline: each phrase solved on all its advertisers, without lists of candidates."""
    rows = m.interest.select("phrase_id", "advertiser_id").join(_general_values(m), "advertiser_id")
    return _totals(auction.solved(rows.withColumn("value", F.col("value").cast("double")), ["phrase_id"]))


@query(oracle(", v AS (SELECT phrase_id, advertiser_id, slot, factor_q * slot_factor / 1e8 * CASE WHEN (advertiser_id + slot) % 2 = phrase_id % 2 THEN 1.1 ELSE 1.0 END * bid AS v FROM scores, slots) " + _BEST_OF_FOUR.format("round(max(w.v + x.v + y.v + z.v), 4)"), "scores", "slots"))
def general_value_by_phrase(spark, m, d):
    """The objective that the general assignment of each phrase reaches."""
    return QUERIES["assign_general_by_phrase"](spark, d).groupBy("phrase_id").agg(F.round(F.sum("value"), 4).alias("value"))


# --- plans ------------------------------------------------------------------------------------------------

SEEDS = 20


def _coin_edges(spark: SparkSession, d: str) -> DataFrame:
    """(source, seed, phrase_id, advertiser_id): coins of several seeds, and the interest of the same
    twenty customers in the first ten phrases (seed 0)."""
    people = market.table(spark, d, "customer").select(F.col("c_custkey").alias("advertiser_id")).distinct().orderBy("advertiser_id").limit(20)
    cells = people.crossJoin(spark.range(10).select(F.col("id").cast("int").alias("phrase_id"))).crossJoin(spark.range(1, SEEDS + 1).select(F.col("id").cast("int").alias("seed")))
    coin = F.substring(F.md5(F.concat_ws("|", "advertiser_id", "phrase_id", "seed")), 1, 1) < "8"
    held = market.interest(spark, d).where("phrase_id < 10").join(people, "advertiser_id").select(F.lit("data").alias("source"), F.lit(0).alias("seed"), "phrase_id", "advertiser_id")
    return cells.where(coin).select(F.lit("coin").alias("source"), "seed", "phrase_id", "advertiser_id").unionAll(held)


_COIN_SETS = f"""WITH RECURSIVE people AS (SELECT DISTINCT c_custkey AS a FROM customer ORDER BY 1 LIMIT 20),
e AS (SELECT seed, q, a FROM people, range(10) t(q), range(1, {SEEDS + 1}) u(seed) WHERE substr(md5(a || '|' || q || '|' || seed), 1, 1) < '8'),
x AS (SELECT DISTINCT seed, list(a ORDER BY a) AS members FROM e GROUP BY seed, q) """


@query(_COIN_SETS + "SELECT CAST(seed AS INTEGER) AS seed, p / 20 AS probability, round(sum(len(members) - 1) * p / 20, 6) AS apart FROM x, range(1, 21) r(p) GROUP BY seed, p")
def coin_sweep_apart(spark, m, d):
    """Expected merges apart for each seed and probability of the queries."""
    sets = _coin_sets(spark, d)
    rows = sets.select("seed", F.size("members").alias("n"), F.explode(F.sequence(F.lit(1), F.lit(20))).alias("p"))
    return rows.groupBy("seed", "p").agg(F.sum(F.col("n") - 1).alias("n")).select("seed", (F.col("p") / 20).alias("probability"), F.round(F.col("n") * F.col("p") / 20, 6).alias("apart"))


SWEEP = "source string, seed int, probability double, apart double, full double, pruned double"


def _sweep(frame: pd.DataFrame) -> pd.DataFrame:
    place = {a: i for i, a in enumerate(sorted(set(frame["advertiser_id"])))}
    sets = {int(q): sum(1 << place[a] for a in set(part["advertiser_id"])) for q, part in frame.groupby("phrase_id")}
    few = {q: s for q, s in sets.items() if s & (s - 1) and s not in [t for p, t in sets.items() if p < q]}
    ones = dict.fromkeys(few, 1.0)  # equal probabilities scale all gains alike: one plan serves the curve
    plans = [planner.plan_without_sharing(few, len(place)), planner.plan_shared(few, len(place), ones, search="full"), planner.plan_shared(few, len(place), ones)]
    rows = []
    for step in range(1, 21):
        rates = dict.fromkeys(few, step / 20)
        rows.append((frame["source"].iloc[0], int(frame["seed"].iloc[0]), step / 20, *(planner.expected_cost(p, rates) for p in plans)))
    return pd.DataFrame(rows, columns=[c.split()[0] for c in SWEEP.split(", ")])


@query()
def cost_by_query_probability_seeds(spark, m, d):
    """The curve of expected cost over many coins and over data: mean, least and largest share saved by
    the greedy that tries all pairs, and by the one that tries pairs of current covers."""
    rows = _coin_edges(spark, d).groupBy("source", "seed").applyInPandas(_sweep, SWEEP)
    saved = {name: 1 - F.col(name) / F.col("apart") for name in ("full", "pruned")}
    cells = [f(x) for x in saved.values() for f in (F.avg, F.min, F.max)]
    names = [f"{n}_{k}" for n in saved for k in ("mean", "least", "largest")]
    return rows.groupBy("source", "probability").agg(F.count("*").alias("seeds"), F.round(F.avg("apart"), 6).alias("apart"), *(F.round(c, 6).alias(f"saved_{n}") for c, n in zip(cells, names, strict=True)))


@query()
def plan_search_compare(spark, m, d):
    """All pairs against pairs of current covers, certain against expected, on clusters of four phrases:
    merges above the fragments in all, base and extra cost, and expected merges in a round."""
    problem, clusters, _ = sharing.problems(m.interest, m.rates, 4)
    base = clusters.join(frag.normalise_queries(m.interest), "phrase_id").groupBy().agg(F.countDistinct("cluster", "canonical_phrase_id").alias("base"))
    out = None
    for name, kind, options in (("fragments only", "fragments", {}), ("all pairs", "shared", {"search": "full"}), ("pairs of covers", "shared", {}), ("all pairs, certain", "shared", {"search": "full", "mode": "certain"}), ("pairs of covers, certain", "shared", {"mode": "certain"})):
        nodes, _ = store.written(sharing.plan_nodes(problem, kind, **options))
        above = nodes.where("kind = 'inner'").groupBy().agg(F.count("*").alias("above"), F.max("level").alias("depth"))
        row = above.crossJoin(base).crossJoin(sharing.expected_cost(nodes, m.rates)).select(F.lit(name).alias("plan"), "above", "base", (F.col("above") - F.col("base")).alias("extra"), "depth", "total_cost", "expected_cost")
        out = row if out is None else out.unionAll(row)
    return out


@query()
def cluster_compare(spark, m, d):
    """What planning phrases in clusters gives away: cost by the size of the clusters, and by how phrases
    are put together."""
    out = None
    for by in ("size", "overlap"):
        for size in (2, 4, 8):
            problem, _, _ = sharing.problems(m.interest, m.rates, size, by)
            nodes, _ = store.written(sharing.plan_nodes(problem))
            row = sharing.expected_cost(nodes, m.rates).select(F.lit(by).alias("by"), F.lit(size).alias("size"), "total_cost", "expected_cost")
            out = row if out is None else out.unionAll(row)
    return out


@query(oracle("SELECT round_id, CAST(sum(n - 1) AS BIGINT) AS merges FROM rounds JOIN (SELECT phrase_id, count(*) AS n FROM interest GROUP BY 1) USING (phrase_id) GROUP BY 1", "rounds", "interest"))
def round_cost_apart(spark, m, d):
    """Merges of each round when its phrases are resolved apart."""
    sizes = m.interest.groupBy("phrase_id").agg((F.count("*") - 1).alias("n"))
    return m.occurring.join(sizes, "phrase_id").groupBy("round_id").agg(F.sum("n").alias("merges"))


@query()
def replanned_cost_rounds(spark, m, d):
    """Merges of each round by the offline plan and by a plan made for exactly its phrases, which takes
    too long to wait for."""
    offline = sharing.realised_cost(m.plan, m.occurring).withColumnRenamed("merges", "offline")
    return offline.join(sharing.replanned_cost(m.problem[2], m.problem[1], m.occurring).withColumnRenamed("merges", "replanned"), "round_id")


@query(_COIN_SETS + """, p AS (SELECT seed, len(members) % 2 AS kind, unnest([members[1:i] for i in range(2, len(members) + 1)]) AS prefix FROM x)
SELECT CAST(seed AS INTEGER) AS seed, axioms, n AS merges FROM (SELECT seed, 'none' AS axioms, count(DISTINCT (kind, prefix)) AS n FROM p GROUP BY 1 UNION ALL SELECT seed, 'commutative', count(DISTINCT prefix) FROM p GROUP BY 1)""")
def syntactic_sharing(spark, m, d):
    """Merges left when only common sub-expressions are shared: queries with an even number of
    advertisers add them from the left, others from the right.  Without axioms the two kinds share
    nothing; commuting operands makes them share prefixes."""
    sets = _coin_sets(spark, d)
    flags = {"none": (False,) * 5, "commutative": (False, False, False, True, False)}

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        expressions = [_expressions(members)[len(members) % 2] for members in frame["members"]]
        rows = [(int(frame["seed"].iloc[0]), name, len(algebra.plan_syntactic(expressions, of))) for name, of in flags.items()]
        return pd.DataFrame(rows, columns=["seed", "axioms", "merges"])

    return sets.groupBy("seed").applyInPandas(run, "seed int, axioms string, merges long")


def _coin_sets(spark: SparkSession, d: str) -> DataFrame:
    """(seed, members): the distinct queries of each seed."""
    edges = _coin_edges(spark, d).where("source = 'coin'")
    return edges.groupBy("seed", "phrase_id").agg(F.array_sort(F.collect_set("advertiser_id")).alias("members")).select("seed", "members").distinct()


def _expressions(members) -> list:
    """Two ways to write a query: adding from the left, and from the right in the other order."""
    names = [f"{int(a):06d}" for a in members]
    left = names[0]
    for name in names[1:]:
        left = (left, name)
    return [left, algebra.right_deep(names[::-1])]


@query(_COIN_SETS + "SELECT CAST(seed AS INTEGER) AS seed, axioms, CAST(n AS BIGINT) AS forms FROM (SELECT seed, 'none' AS axioms, sum(CASE WHEN len(members) > 1 THEN 2 ELSE 1 END) AS n FROM x GROUP BY 1 UNION ALL SELECT seed, 'semilattice', count(*) FROM x GROUP BY 1)")
def canonical_forms(spark, m, d):
    """Forms of all expressions of the queries, each written in two ways: in a semilattice, equal sets of
    variables are one form."""
    flags = {"none": (False,) * 5, "semilattice": (True, True, True, True, False)}

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        written = [e for members in frame["members"] for e in _expressions(members)]
        assert all(algebra.same_query(a, b) for a, b in zip(written[::2], written[1::2], strict=True))
        rows = [(int(frame["seed"].iloc[0]), name, len({algebra.canonical(e, of) for e in written})) for name, of in flags.items()]
        return pd.DataFrame(rows, columns=["seed", "axioms", "forms"])

    return _coin_sets(spark, d).groupBy("seed").applyInPandas(run, "seed int, axioms string, forms long")


@query(_COIN_SETS + "SELECT CAST(seed AS INTEGER) AS seed, CAST(len(members) AS INTEGER) AS size, count(*) AS queries, CAST(len(members) - 1 AS INTEGER) AS merges, CAST(len(members) - 1 AS INTEGER) AS chain_depth, CAST(ceil(log2(len(members))) AS INTEGER) AS balanced_depth FROM x WHERE len(members) > 1 GROUP BY 1, 2, 4, 5, 6")
def completion_shapes(spark, m, d):
    """Completing queries without sharing: as many merges in a chain as in a balanced tree, but less deep."""

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        n = int(frame["size"].iloc[0])
        target = {0: (1 << n) - 1}
        chain, balanced = (planner.plan_without_sharing(target, n, shape) for shape in ("chain", "balanced"))
        assert planner.total_cost(chain) == planner.total_cost(balanced)
        return pd.DataFrame([(int(frame["seed"].iloc[0]), n, len(frame), planner.total_cost(chain), max(chain.levels()), max(balanced.levels()))], columns=["seed", "size", "queries", "merges", "chain_depth", "balanced_depth"])

    sets = _coin_sets(spark, d).select("seed", F.size("members").alias("size")).where("size > 1")
    return sets.groupBy("seed", "size").applyInPandas(run, "seed int, size int, queries long, merges int, chain_depth int, balanced_depth int")


@query(f"SELECT CAST(range AS INTEGER) AS seed, TRUE AS least_first, TRUE AS within FROM range(1, {SEEDS + 1})")
def plan_optimum_ratio(spark, m, d):
    """Extra cost of the greedy against a best plan on tiny queries (four advertisers, three phrases of
    each seed): no less, and within one and the logarithm of the advertisers."""
    rows = _coin_edges(spark, d).where("source = 'coin' and phrase_id < 3")
    few = rows.select("advertiser_id").distinct().orderBy("advertiser_id").limit(4)
    everyone = spark.range(1, SEEDS + 1).select(F.col("id").cast("int").alias("seed"), F.lit(None).cast("int").alias("phrase_id"), F.lit(None).cast("long").alias("advertiser_id"))
    held = rows.join(few, "advertiser_id", "left_semi").select("seed", "phrase_id", "advertiser_id").unionAll(everyone)

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        known = frame.dropna()
        place = {a: i for i, a in enumerate(sorted(set(known["advertiser_id"])))}
        sets = {sum(1 << place[a] for a in set(part["advertiser_id"])) for _, part in known.groupby("phrase_id")}
        few = {i: t for i, t in enumerate(sorted(sets)) if t & (t - 1)}
        greedy = planner.plan_shared(few, len(place), dict.fromkeys(few, 1.0), search="full")
        extra = planner.total_cost(greedy) - len(few)
        least = planner.total_cost(planner.plan_optimal(few, len(place))) - len(few)
        return pd.DataFrame([(int(frame["seed"].iloc[0]), least <= extra, extra <= least * (1 + math.log(max(1, len(place)))) + 1e-9)], columns=["seed", "least_first", "within"])

    return held.groupBy("seed").applyInPandas(run, "seed int, least_first boolean, within boolean")


# --- aggregates ---------------------------------------------------------------------------------------------


@query(oracle(_AGG.format("round(var_pop(bid), 4)"), "scores"))
def shared_variance_result(spark, m, d):
    return sharing.shared_aggregate(m.problem[2], m.problem[1], m.bids, "bid", "variance")


@query(oracle("SELECT phrase_id, round(log10(product(1 - factor / 1e6)), 8) AS result FROM scores GROUP BY 1", "scores"))
def shared_product_result(spark, m, d):
    """The logarithm of a product over each phrase's advertisers, from those of fragments."""
    shares = m.factors.select("advertiser_id", (1 - F.col("factor") / 1e6).alias("miss"))
    return sharing.shared_aggregate(m.problem[2], m.problem[1], shares, "miss", "log_product").select("phrase_id", F.round("result", 8).alias("result"))


@query(oracle(_SETS + f"SELECT set_name, CAST(r AS INTEGER) AS rank, advertiser_id, score FROM (SELECT *, row_number() OVER (PARTITION BY set_name ORDER BY score DESC, advertiser_id) AS r FROM (SELECT DISTINCT set_name, advertiser_id, score FROM sets JOIN scores USING (phrase_id))) WHERE r <= {K}", "phrases", "scores"))
def klists_of_sets(spark, m, d):
    """The best of each set of phrases, from the lists of its phrases by the merge of k-lists."""
    lists = m.winners(K).groupBy("phrase_id").agg(F.collect_list(F.struct("score", "advertiser_id")).alias("l"))
    merged = F.aggregate(F.collect_list("l"), klist.empty_klist(), lambda s, x: klist.merge_klists(s, x, K))
    rows = _sets(m).join(lists, "phrase_id").groupBy("set_name").agg(merged.alias("l"))
    return rows.select("set_name", F.posexplode("l").alias("at", "e")).select("set_name", (F.col("at") + 1).alias("rank"), "e.advertiser_id", "e.score")


_BLOOM = f", f AS (SELECT phrase_id, CAST(h // 32 AS INTEGER) AS word, bit_or(1::BIGINT << CAST(h % 32 AS INTEGER)) AS bits FROM (SELECT phrase_id, (advertiser_id * 2654435761) % {sharing.BLOOM_BITS} AS h FROM interest) GROUP BY 1, 2) "


@query(oracle(_BLOOM + "SELECT phrase_id, word, bits FROM f", "interest"))
def shared_bloom_union(spark, m, d):
    return sharing.bloom_union(m.problem[2], m.problem[1])


@query(oracle(_BLOOM + "SELECT x.phrase_id AS a, y.phrase_id AS b, CAST(sum(bit_count(x.bits & y.bits)) AS BIGINT) AS common FROM f x JOIN f y ON x.word = y.word AND x.phrase_id < y.phrase_id GROUP BY 1, 2", "interest"))
def bloom_intersections(spark, m, d):
    """Overlap of phrases by the intersection of their filters."""
    return sharing.bloom_intersection(store.written(sharing.bloom_union(m.problem[2], m.problem[1]))[0])


def _laminar(spark: SparkSession, d: str) -> DataFrame:
    """Phrases of regions, and of each region without each of its nations: near subsets."""
    nations = market.table(spark, d, "nation").select(F.col("n_regionkey").alias("r"), F.col("n_nationkey").alias("n"), F.col("n_name").alias("phrase"))
    own = market.laminar_interest(spark, d).join(nations, "phrase").select("advertiser_id", "r", "n")
    whole = own.select((100 * F.col("r")).cast("int").alias("phrase_id"), "advertiser_id")
    without = own.join(nations.select("r", F.col("n").alias("other")), "r").where("n <> other")
    return whole.unionAll(without.select((100 * F.col("r") + 1 + F.col("other")).cast("int").alias("phrase_id"), "advertiser_id"))


def _laminar_problem(spark: SparkSession, d: str):
    rows, _ = store.written(_laminar(spark, d))
    rates = rows.select("phrase_id", F.lit(1.0).alias("sr")).distinct()
    return (rows, rates, *sharing.problems(rows, rates, 40))


_LAMINAR = """WITH c AS (SELECT c_custkey AS a, n_nationkey AS n, n_regionkey AS r FROM customer JOIN nation ON c_nationkey = n_nationkey),
i AS (SELECT 100 * r AS phrase_id, a FROM c UNION ALL SELECT 100 * r + 1 + n_nationkey, a FROM c JOIN nation ON r = n_regionkey AND n <> n_nationkey) """


@query(_LAMINAR + ", b AS (SELECT o_custkey AS a, CAST(round(max(o_totalprice) * 100) AS BIGINT) // 100000 AS bid FROM orders GROUP BY 1) SELECT CAST(phrase_id AS INTEGER) AS phrase_id, CAST(coalesce(sum(bid), 0) AS BIGINT) AS result FROM i LEFT JOIN b USING (a) GROUP BY 1")
def sum_by_subtracting_plan(spark, m, d):
    """Sums over nested customer groups along a plan that takes away what a larger group has more."""
    _, _, problem, _, members = _laminar_problem(spark, d)
    nodes, _ = store.written(sharing.plan_nodes(problem, disjoint=True, invertible=True))
    return sharing.run_sum_plan(nodes, members, m.bids, "bid")


@query()
def subtracting_plan_cost(spark, m, d):
    """Merges above the fragments with and without subtraction, and how many subtract."""
    _, _, problem, _, _ = _laminar_problem(spark, d)
    out = None
    for name, invertible in (("disjoint", False), ("subtracting", True)):
        nodes = sharing.plan_nodes(problem, disjoint=True, invertible=invertible)
        row = nodes.where("kind = 'inner'").groupBy().agg(F.count("*").alias("merges"), F.count_if(F.col("sign") < 0).alias("subtractions")).select(F.lit(name).alias("plan"), "merges", "subtractions")
        out = row if out is None else out.unionAll(row)
    return out


# --- prices and checks, also on input that breaks the rules -----------------------------------------------

_DEVIATE = f"""r AS (SELECT * FROM ranked WHERE rank <= {K + 2}),
o AS (SELECT x.phrase_id, x.advertiser_id AS x, x.score AS mine, y.advertiser_id AS y, y.score, row_number() OVER (PARTITION BY x.phrase_id, x.advertiser_id ORDER BY y.score DESC, y.advertiser_id) AS p FROM r x JOIN r y ON x.phrase_id = y.phrase_id AND x.advertiser_id <> y.advertiser_id),
pct(percent) AS (VALUES (50), (90), (95), (98), (99), (100), (101), (110), (200)),
places AS (SELECT phrase_id, x, mine, percent, 1 + count(*) FILTER (score * 100 > mine * percent OR score * 100 = mine * percent AND y < x) AS pos FROM o, pct GROUP BY 1, 2, 3, 4),
ds AS (SELECT slot, slot_factor AS d, slot_factor - coalesce(lead(slot_factor) OVER (ORDER BY slot), 0) AS step FROM slots),
u AS (SELECT a.phrase_id, a.x, percent, d * mine - coalesce((SELECT sum(step * score) FROM o JOIN ds ON slot = p WHERE o.phrase_id = a.phrase_id AND o.x = a.x AND p >= pos), 0) AS ext, d * (mine - coalesce((SELECT score FROM o WHERE o.phrase_id = a.phrase_id AND o.x = a.x AND p = pos), 0)) AS nxt FROM places a JOIN ds ON slot = pos),
g AS (SELECT a.phrase_id, a.x, a.percent, coalesce(ext, 0) AS ext, coalesce(nxt, 0) AS nxt FROM places a LEFT JOIN u USING (phrase_id, x, percent)),
h AS (SELECT b.percent, b.ext > t.ext AS e, b.nxt > t.nxt AS n FROM g b JOIN g t ON b.phrase_id = t.phrase_id AND b.x = t.x AND t.percent = 100 WHERE b.percent <> 100)"""


@query(oracle(f", {_DEVIATE} SELECT 'externality' AS rule, count(*) FILTER (e) AS better_lies FROM h UNION ALL SELECT 'next', count(*) FILTER (n) FROM h", "ranked", "slots"))
def truthfulness_checks(spark, m, d):
    """Bids other than the value that would pay: none under externality prices, some under the
    next-score rule."""
    ranked, _ = store.written(m.winners(K + 2))
    out = None
    for rule in ("externality", "next"):
        row = pricing.check_truthful(ranked, m.slots, K, rule).groupBy().agg(F.count("*").alias("better_lies")).select(F.lit(rule).alias("rule"), "better_lies")
        out = row if out is None else out.unionAll(row)
    return out


@query(oracle(f""", w AS (SELECT phrase_id, CASE WHEN rank = 2 AND phrase_id % 2 = 0 THEN 1 ELSE rank END AS slot, CASE WHEN rank = 3 AND phrase_id % 3 = 0 THEN first_value(advertiser_id) OVER (PARTITION BY phrase_id ORDER BY rank) ELSE advertiser_id END AS advertiser_id FROM ranked WHERE rank <= {K})
SELECT 'slot given twice' AS rule, CAST(phrase_id AS VARCHAR) AS auction, CAST(slot AS VARCHAR) AS item FROM w GROUP BY phrase_id, slot HAVING count(*) > 1 UNION ALL SELECT 'advertiser placed twice', CAST(phrase_id AS VARCHAR), CAST(advertiser_id AS VARCHAR) FROM w GROUP BY phrase_id, advertiser_id HAVING count(*) > 1""", "ranked"))  # fmt: skip
def assignment_violations_found(spark, m, d):
    """The check on placements that give a slot or an advertiser twice."""
    from pyspark.sql.window import Window

    top = F.first("advertiser_id").over(Window.partitionBy("phrase_id").orderBy("rank"))
    slot = F.when((F.col("rank") == 2) & (F.col("phrase_id") % 2 == 0), 1).otherwise(F.col("rank"))
    who = F.when((F.col("rank") == 3) & (F.col("phrase_id") % 3 == 0), top).otherwise(F.col("advertiser_id"))
    return auction.check_assignment(m.winners(K).select("phrase_id", slot.alias("slot"), who.alias("advertiser_id")))


@query(oracle(f"SELECT phrase_id, rank, advertiser_id FROM ranked JOIN slots ON slot = rank WHERE rank <= {K} AND factor > 0 AND (phrase_id + rank) % 5 = 0", "ranked", "slots"))
def price_violations_found(spark, m, d):
    """The check on prices that are a cent above every fifth bid."""
    odd = (F.col("phrase_id") + F.col("rank")) % 5 == 0
    priced = m.prices("first").withColumn("price", F.when(odd, F.col("price") + 1).otherwise(F.col("price")))
    return pricing.check_prices(priced).select("phrase_id", "rank", "advertiser_id")


@query(oracle("SELECT 'phrase not answered' AS rule, phrase_id AS item FROM interest WHERE phrase_id % 7 = 0 GROUP BY 2", "interest"))
def plan_violations_found(spark, m, d):
    """The check on a plan that has lost the answers of every seventh phrase."""
    return sharing.validate_plan(m.plan.withColumn("answers", F.filter("answers", lambda p: p % 7 != 0)), m.interest)


def axioms_sql(table: str) -> str:
    """The axioms of an operation table t(a, b, r), each as a search for a counterexample."""
    return f"""WITH t AS ({table}), v AS (SELECT DISTINCT a FROM t)
SELECT 'A1' AS axiom, NOT EXISTS (SELECT 1 FROM t x JOIN t y ON y.a = x.r JOIN t z ON z.a = x.b AND z.b = y.b JOIN t w ON w.a = x.a AND w.b = z.r WHERE w.r <> y.r) AS holds
UNION ALL SELECT 'A2', EXISTS (SELECT 1 FROM v e WHERE NOT EXISTS (SELECT 1 FROM t WHERE b = e.a AND r <> t.a OR t.a = e.a AND r <> b))
UNION ALL SELECT 'A3', NOT EXISTS (SELECT 1 FROM t WHERE a = b AND r <> a)
UNION ALL SELECT 'A4', NOT EXISTS (SELECT 1 FROM t x JOIN t y ON x.a = y.b AND x.b = y.a WHERE x.r <> y.r)
UNION ALL SELECT 'A5', NOT EXISTS (SELECT 1 FROM t GROUP BY a, r HAVING count(*) > 1) AND NOT EXISTS (SELECT 1 FROM t GROUP BY b, r HAVING count(*) > 1)"""


_TABLE = "SELECT a, b, {} AS r FROM (SELECT DISTINCT CAST(n_regionkey AS INTEGER) AS a FROM nation), (SELECT DISTINCT CAST(n_regionkey AS INTEGER) AS b FROM nation)"
ORACLE["axioms_of_max"] = axioms_sql(_TABLE.format("greatest(a, b)"))


@query(axioms_sql(_TABLE.format("(a - b + 5) % 5")))
def axioms_of_difference(spark, m, d):
    """The axioms of the difference modulo five: it can be undone, and nothing else."""
    values = market.table(spark, d, "nation").select(F.col("n_regionkey").cast("int").alias("v")).distinct()
    return algebra.check_axioms_relational(values.select(F.col("v").alias("a")).crossJoin(values.select(F.col("v").alias("b"))).select("a", "b", F.pmod(F.col("a") - F.col("b"), F.lit(5)).alias("r")))


# --- sorting and statistics ---------------------------------------------------------------------------------

ORACLE_BIDS = ORACLE["bid_order"]


@query(ORACLE_BIDS)
def shared_bid_positions(spark, m, d):
    """The bid order of all phrases from one order of all bids."""
    return threshold.shared_positions(m.interest, m.bids)


@query(oracle("SELECT o_custkey AS advertiser_id, count(DISTINCT CAST(round(o_totalprice * 100) AS BIGINT) // 100000) AS bids FROM orders GROUP BY 1 HAVING count(DISTINCT CAST(round(o_totalprice * 100) AS BIGINT) // 100000) > 1"))
def bids_not_global(spark, m, d):
    """The guard of shared sorting on the history of bids: advertisers with several."""
    return threshold.assert_bid_global(market.bid_history(spark, d))


@query(oracle(_SETS + "SELECT DISTINCT set_name, TRUE AS close FROM sets JOIN searches USING (phrase_id)", "phrases", "searches"))
def approximate_searchers_error(spark, m, d):
    """Sketched counts of searchers within a tenth of the exact ones."""
    sketched = statistics.approximate_searchers(_sets(m), m.searches)
    exact = _sets(m).join(m.searches, "phrase_id").groupBy("set_name").agg(F.countDistinct("user_id").alias("n"))
    about = [c for c in sketched.columns if c != "set_name"][0]
    return sketched.join(exact, "set_name").select("set_name", (F.abs(F.col(about) - F.col("n")) <= 0.1 * F.col("n")).alias("close"))


_STAGES = _TA[: _TA.index("seen AS (")].rstrip().rstrip(",")


@query(oracle(_STAGES + " SELECT t.phrase_id, CAST(stage AS INTEGER) AS stage, lim AS threshold FROM t JOIN stop USING (phrase_id) WHERE stage <= stop", "scores"))
def threshold_trace(spark, m, d):
    """The stages of the threshold algorithm as a table function, one call a phrase."""
    threshold.register_functions(spark)
    m.interest.join(m.bids, "advertiser_id").select("phrase_id", "advertiser_id", "bid", "factor_q").createOrReplaceTempView("slotshare_edges")
    return spark.sql(f"SELECT phrase_id, stage, threshold FROM threshold_trace(TABLE(slotshare_edges) PARTITION BY (phrase_id), {K})")


@query(oracle(f"SELECT phrase_id, rank, advertiser_id, score FROM ranked WHERE rank <= {K}", "ranked"))
def winners_lateral(spark, m, d):
    """Winners of every phrase by a lateral subquery with a limit."""
    auction.scored(m.interest, m.bids, m.factors).createOrReplaceTempView("slotshare_scored")
    m.interest.select("phrase_id").distinct().createOrReplaceTempView("slotshare_phrases")
    return spark.sql(f"""SELECT p.phrase_id, CAST(row_number() OVER (PARTITION BY p.phrase_id ORDER BY score DESC, advertiser_id) AS INT) AS rank, advertiser_id, score
        FROM slotshare_phrases p, LATERAL (SELECT advertiser_id, score FROM slotshare_scored s WHERE s.phrase_id = p.phrase_id ORDER BY score DESC, advertiser_id LIMIT {K})""")


@query(oracle("SELECT c_mktsegment AS segment, n_regionkey, count(*) AS advertisers, CAST(sum(bid) AS BIGINT) AS sum_bid FROM customer JOIN bids ON c_custkey = advertiser_id JOIN nation ON c_nationkey = n_nationkey GROUP BY CUBE (c_mktsegment, n_regionkey)", "bids"))
def bids_cube(spark, m, d):
    """Bids by segment and region, with all totals."""
    placed = market.table(spark, d, "customer").join(m.bids, F.col("c_custkey") == F.col("advertiser_id")).join(market.table(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    return placed.cube(F.col("c_mktsegment").alias("segment"), "n_regionkey").agg(F.count("*").alias("advertisers"), F.sum("bid").alias("sum_bid"))


@query(oracle("SELECT phrase_id, quantile_cont(bid, 0.5) AS median, round(quantile_cont(bid, 0.9), 6) AS p90, CAST(sum(bid) FILTER (bid >= 300) AS BIGINT) AS large FROM scores GROUP BY 1", "scores"))
def bid_quantiles(spark, m, d):
    """Median and ninth decile of the bids of each phrase, and the sum of the large ones."""
    rows = m.interest.join(m.bids, "advertiser_id")
    return rows.groupBy("phrase_id").agg(F.expr("percentile(bid, 0.5)").alias("median"), F.round(F.expr("percentile(bid, 0.9)"), 6).alias("p90"), F.expr("sum(bid) FILTER (WHERE bid >= 300)").alias("large"))


@query(oracle("SELECT kind, advertiser_id FROM (SELECT 'both' AS kind, advertiser_id FROM (SELECT advertiser_id FROM interest WHERE phrase_id = 0 INTERSECT SELECT advertiser_id FROM interest WHERE phrase_id = 1) UNION ALL SELECT 'first only', advertiser_id FROM (SELECT advertiser_id FROM interest WHERE phrase_id = 0 EXCEPT SELECT advertiser_id FROM interest WHERE phrase_id = 1))", "interest"))
def interest_algebra(spark, m, d):
    """Intersection and difference of two interest sets, the pieces that two phrases share and do not."""
    first, second = (m.interest.where(F.col("phrase_id") == q).select("advertiser_id") for q in (0, 1))
    return first.intersect(second).select(F.lit("both").alias("kind"), "advertiser_id").unionAll(first.exceptAll(second).select(F.lit("first only"), "advertiser_id"))


# --- budgets --------------------------------------------------------------------------------------------------


@query(oracle(_DIST + f", b AS (SELECT advertiser_id, CAST(floor(round(sum(p * least(bid, greatest(0, budget - spent) / m)) * 1000, 3)) AS BIGINT) AS b FROM fin JOIN ledger USING (advertiser_id) GROUP BY 1), s AS (SELECT phrase_id, advertiser_id, b * factor AS score FROM b JOIN factors USING (advertiser_id) JOIN interest USING (advertiser_id)) SELECT phrase_id, CAST(rank AS INTEGER) AS rank, advertiser_id, score FROM (SELECT *, row_number() OVER (PARTITION BY phrase_id ORDER BY score DESC, advertiser_id) AS rank FROM s) WHERE rank <= {K}", "ledger", "ads", "factors", "interest"))
def shared_topk_throttled_check(spark, m, d):
    return QUERIES["shared_topk_throttled"](spark, d)


ORACLE["shared_topk_throttled"] = ORACLE.pop("shared_topk_throttled_check")
QUERIES.pop("shared_topk_throttled_check")


@query(oracle(", r AS (SELECT phrase_id FROM rounds WHERE round_id = (SELECT max(round_id) FROM rounds)), c AS (SELECT advertiser_id, count(*) AS k FROM interest JOIN r USING (phrase_id) GROUP BY 1) SELECT advertiser_id, k AS m, round(least(bid, greatest(0, budget) / k), 6) AS throttled FROM ledger JOIN c USING (advertiser_id)", "ledger", "rounds", "interest"))
def throttle_last_round(spark, m, d):
    """Bids by the remaining budget in the last round, over the auctions that each advertiser is in."""
    last = m.occurring.agg(F.max("round_id").alias("round_id"))
    counts = budget.auction_counts(m.occurring.join(last, "round_id", "left_semi"), m.interest)
    users = market.table(spark, d, "events").select(F.col("user_id").cast("bigint").alias("advertiser_id")).distinct()
    rows = budget.ledger(market.advertisers(spark, d).join(users, "advertiser_id", "left_semi"), m.bids, _ads(spark, d), counts)
    return rows.select("advertiser_id", "m", F.round(budget.throttle_simple(), 6).alias("throttled"))


@query(ORACLE["throttle_exact"])
def throttle_exact_sql(spark, m, d):
    """The exact throttled bid as a function of SQL."""
    budget.register_functions(spark)
    _ledger(spark, m, d).createOrReplaceTempView("slotshare_ledger")
    return spark.sql("SELECT advertiser_id, round(throttled_bid(bid, budget, m, ads), 4) AS throttled FROM slotshare_ledger WHERE m > 0")


@query(oracle(_DIST + ", n AS (SELECT advertiser_id, count(*) AS l FROM ads GROUP BY 1) SELECT advertiser_id, count(DISTINCT least(spent, greatest(0, budget))) AS support, CAST(least(2 ** least(coalesce(any_value(l), 0), 40), any_value(greatest(0, budget)) + 1) AS BIGINT) AS most FROM fin JOIN ledger USING (advertiser_id) LEFT JOIN n USING (advertiser_id) GROUP BY 1", "ledger", "ads"))
def spend_support(spark, m, d):
    """How many amounts the spend can have, and the bound: two to the number of ads, or the budget's
    cents and one."""
    rows = _ledger(spark, m, d)
    ads = rows.select("advertiser_id", F.least(F.pow(F.lit(2.0), F.least(F.size("ads"), F.lit(40))), F.greatest(F.lit(0), F.col("budget")) + 1).cast("long").alias("most"))
    return budget.spend_rows(rows).groupBy("advertiser_id").agg(F.countDistinct("spent").alias("support")).join(ads, "advertiser_id")


@query(oracle(f", o AS (SELECT ad_id, (epoch_us(TIMESTAMP '{market.NOW}') - epoch_us(shown_at)) AS age FROM outstanding) SELECT ad_id, round(0.6 * greatest(0, 1 - age / {10.0 * DAY!r}), 9) AS linear, CAST(0.6 AS DOUBLE) AS step, round(0.6 * exp(-age / {3.0 * DAY!r}), 9) AS exp_cut FROM o", "outstanding"))
def ctr_shapes(spark, m, d):
    """Click probabilities of the outstanding ads under the three forms of decay."""
    age = market.micros(F.lit(market.NOW).cast("timestamp_ntz")) - market.micros(F.col("shown_at"))
    return market.outstanding(spark, d).select("ad_id", *(F.round(budget.decay_ctr(age, 10, shape=shape), 9).alias(shape) for shape in ("linear", "step", "exp_cut")))


@query(oracle(", s AS (SELECT phrase_id FROM searches GROUP BY 1 ORDER BY count(*) DESC, phrase_id LIMIT 1), w AS (SELECT advertiser_id, phrase_id, bid, budget FROM interest JOIN s USING (phrase_id) JOIN bids USING (advertiser_id) JOIN advertisers USING (advertiser_id) WHERE budget > 0 ORDER BY budget, advertiser_id LIMIT 1) SELECT 'ignore' AS policy, advertiser_id, (SELECT count(DISTINCT round_id) FROM rounds WHERE rounds.phrase_id = w.phrase_id) AS rounds, budget // least(bid, budget) AS payable FROM w", "searches", "interest", "bids", "advertisers", "rounds"))
def gaming_bidder(spark, m, d):
    """The nearly broke bidder of the most popular phrase: rounds that could be won, and clicks that the
    budget pays."""
    return _gaming(spark, m, d).select(F.lit("ignore").alias("policy"), "advertiser_id", "rounds", F.expr("budget div least(bid, budget)").alias("payable"))


def _gaming(spark, m, d) -> DataFrame:
    popular = m.searches.groupBy("phrase_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "phrase_id").limit(1).select("phrase_id")
    rounds = m.occurring.join(popular, "phrase_id", "left_semi").groupBy("phrase_id").agg(F.countDistinct("round_id").alias("rounds"))
    people = m.interest.join(popular, "phrase_id", "left_semi").join(m.bids, "advertiser_id").join(market.advertisers(spark, d).where("budget > 0"), "advertiser_id")
    return people.orderBy("budget", "advertiser_id").limit(1).join(rounds, "phrase_id").select("advertiser_id", "phrase_id", "bid", "budget", "rounds")


@query()
def gaming_policies(spark, m, d):
    """The same bidder alone in each round of the phrase, under every policy: auctions won against clicks
    that could be paid, and what is forgiven."""
    who, _ = store.written(_gaming(spark, m, d))
    asked = m.occurring.join(who, "phrase_id", "left_semi")
    edges = m.interest.join(who.select("phrase_id", "advertiser_id"), ["phrase_id", "advertiser_id"], "left_semi")
    simulated = budget.policy_revenue(who.select("advertiser_id", "bid", "budget"), asked, edges, 1)
    return simulated.crossJoin(who.select(F.expr("budget div least(bid, budget)").alias("payable"))).select("policy", "rounds", F.col("shown").alias("won"), "clicks", "payable", "revenue", "forgiven")


# --- streams --------------------------------------------------------------------------------------------------


@query(oracle(f", s AS (SELECT *, max(epoch_us(ts)) OVER (ORDER BY search_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM searches) SELECT search_id, phrase_id FROM s WHERE seen - {HOUR} > (epoch_us(ts) // {WIDTH} + 1) * {WIDTH}", "searches"))
def late_searches(spark, m, d):
    """Searches that come, in id order, after a watermark of an hour has closed their round."""
    return stream.late_rows(m.searches, WIDTH, HOUR).select("search_id", "phrase_id")


@query(oracle("SELECT search_id, any_value(phrase_id) AS phrase_id FROM searches GROUP BY 1", "searches"))
def searches_deduplicated(spark, m, d):
    """Searches that were delivered twice, once each."""
    return stream.deduplicated(m.searches.unionAll(m.searches), "1 hour").select("search_id", "phrase_id")


@query("SELECT v.user_id, v.event_id AS ad_id, c.event_id AS click_id FROM events v LEFT JOIN events c ON c.event_type = 'click' AND v.user_id = c.user_id AND c.ts > v.ts AND c.ts <= v.ts + INTERVAL '6 hours' WHERE v.event_type = 'view'")
def views_with_clicks(spark, m, d):
    """Views with the clicks of the same user within six hours, or none: the stream's outer join."""
    events = market.table(spark, d, "events")
    views = events.where("event_type = 'view'").select("user_id", F.col("event_id").alias("ad_id"), F.col("value").alias("price"), "ts")
    clicks = events.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), "ts")
    return stream.paid_views(views, clicks, "6 hours", "1 hour").select("user_id", "ad_id", "click_id")

