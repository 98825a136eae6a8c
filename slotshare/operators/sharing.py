"""Rounds of auctions resolved by a shared plan, and what the plans cost."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.klist import top_k
from ..plans import planner
from ..plans.fragments import CLUSTER, cluster_fragments, masks, phrase_clusters
from ..sources import store
from ..sources.market import micros

RESULT = "round_id long, phrase_id int, rank int, advertiser_id long, score long"


def problems(interest: DataFrame, rates: DataFrame, size: int = CLUSTER, by: str = "size") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(planner input by cluster, phrase clusters, masks), the latter two written once: they are made
    offline, like the plan.  What a planner task reads is at most
    2 ** ``size`` fragments and ``size`` phrases, whatever the number of advertisers."""
    clusters, _ = store.written(phrase_clusters(interest, size, by))
    member_masks, _ = store.written(masks(interest, clusters))
    pieces = cluster_fragments(member_masks)
    asked = clusters.join(rates, "phrase_id", "left").select("cluster", F.lit(None).cast("long").alias("mask"), F.lit(None).cast("long").alias("size"), "phrase_id", "bit", F.coalesce("sr", F.lit(0.0)).alias("sr"))
    rows = pieces.select("cluster", "mask", "size", F.lit(None).cast("int").alias("phrase_id"), F.lit(None).cast("int").alias("bit"), F.lit(None).cast("double").alias("sr"))
    return rows.unionAll(asked), clusters, member_masks


def plan_nodes(problem: DataFrame, kind: str = "shared", **options) -> DataFrame:
    """The plan as a table, one cluster a task: made offline, stored, and used round after round."""
    return problem.groupBy("cluster").applyInPandas(planner.node_rows(kind, **options), planner.NODES)


def plan_trace(problem: DataFrame) -> DataFrame:
    return problem.groupBy("cluster").applyInPandas(planner.trace_rows, planner.TRACE)


def plan_edges(nodes: DataFrame) -> DataFrame:
    """(cluster, parent, child, side)."""
    sides = F.array(F.struct(F.col("left_child").alias("child"), F.lit(0).alias("side")), F.struct(F.col("right_child").alias("child"), F.lit(1).alias("side")))
    return nodes.where("left_child is not null").select("cluster", F.col("node_id").alias("parent"), F.explode(sides).alias("e")).select("cluster", "parent", "e.child", "e.side")


def plan_reach(nodes: DataFrame) -> DataFrame:
    """(cluster, node_id, phrase_id): queries in whose computation a node is used."""
    return nodes.select("cluster", "node_id", F.explode("phrases").alias("phrase_id"))


def active_nodes(nodes: DataFrame, occurring: DataFrame) -> DataFrame:
    """Nodes that a round with the given phrases materialises: (round_id, cluster, node_id)."""
    return plan_reach(nodes).join(occurring, "phrase_id").select("round_id", "cluster", "node_id").distinct()


def validate_plan(nodes: DataFrame, interest: DataFrame) -> DataFrame:
    """Violations: inputs missing or not below their node, sizes that do not add up, phrases that no
    node answers with the right number of advertisers."""
    edges = plan_edges(nodes)
    at = nodes.select("cluster", F.col("node_id").alias("child"), F.col("level").alias("child_level"))
    above = nodes.select("cluster", F.col("node_id").alias("parent"), "level")
    lost = edges.join(at, ["cluster", "child"], "left_anti").select(F.lit("input missing").alias("rule"), F.col("parent").alias("item"))
    order = edges.join(at, ["cluster", "child"]).join(above, ["cluster", "parent"]).where("child_level >= level").select(F.lit("input not below").alias("rule"), F.col("parent").alias("item"))
    sizes = interest.groupBy("phrase_id").agg(F.count("*").alias("n"))
    answered = nodes.select(F.explode("answers").alias("phrase_id"), "n_advertisers")
    wrong = sizes.join(answered, "phrase_id", "left").where("n_advertisers is null or n_advertisers <> n").select(F.lit("phrase not answered").alias("rule"), F.col("phrase_id").alias("item"))
    return lost.unionAll(order).unionAll(wrong)


def node_probability(nodes: DataFrame, rates: DataFrame) -> DataFrame:
    """(cluster, node_id, merges, used): the chance that a node is used in a round; a fragment counts
    the merges inside it."""
    chance = plan_reach(nodes).join(rates, "phrase_id").groupBy("cluster", "node_id").agg((1 - F.product(1 - F.col("sr"))).alias("used"))
    merges = F.when(F.col("kind") == "inner", F.lit(1)).otherwise(F.col("n_advertisers") - 1)
    return nodes.select("cluster", "node_id", merges.cast("long").alias("merges")).join(chance, ["cluster", "node_id"])


def expected_cost(nodes: DataFrame, rates: DataFrame) -> DataFrame:
    return node_probability(nodes, rates).agg(F.round(F.sum(F.col("merges") * F.col("used")), 6).alias("expected_cost"), F.sum("merges").alias("total_cost"))


def realised_cost(nodes: DataFrame, occurring: DataFrame) -> DataFrame:
    """(round_id, merges) of each round."""
    merges = F.when(F.col("kind") == "inner", F.lit(1)).otherwise(F.col("n_advertisers") - 1)
    return active_nodes(nodes, occurring).join(nodes.select("cluster", "node_id", merges.cast("long").alias("merges")), ["cluster", "node_id"]).groupBy("round_id").agg(F.sum("merges").alias("merges"))


def batch_rounds(searches: DataFrame, width_micros: int) -> DataFrame:
    """(search_id, round_id, phrase_id, wait): searches in rounds of a width; the wait for the end of
    the round is the latency that batching adds."""
    at = micros(F.col("ts"))
    round_id = F.floor(at / F.lit(width_micros))
    return searches.select("search_id", round_id.alias("round_id"), "phrase_id", ((round_id + 1) * width_micros - at).alias("wait"))


def round_tradeoff(searches: DataFrame, widths: list[int]) -> DataFrame:
    """Sharing against waiting for several widths, in one pass."""
    few = F.explode(F.array(*[F.lit(w) for w in widths])).alias("width")
    at = micros(F.col("ts"))
    rows = searches.select(few, at.alias("at"), "phrase_id").withColumn("round_id", F.expr("at div width"))
    per = rows.groupBy("width", "round_id").agg(F.count("*").alias("searches"), F.countDistinct("phrase_id").alias("phrases"), F.sum((F.col("round_id") + 1) * F.col("width") - F.col("at")).alias("wait"))
    return per.groupBy("width").agg(F.count("*").alias("rounds"), F.sum("searches").alias("searches"), F.sum("phrases").alias("auctions"), F.round(F.sum("wait") / F.sum("searches") / 1e6, 6).alias("mean_wait_seconds"))


def bids_as_of(history: DataFrame, rounds: DataFrame, width_micros: int) -> DataFrame:
    """(round_id, advertiser_id, bid): the last bid before each round begins.

    Each change is spread over the rounds until the advertiser's next one, so no change is paired with a
    round that it does not hold for, and nothing is sent to all tasks."""
    at, width = micros(F.col("ts")), F.lit(width_micros)
    span = rounds.agg(F.min("round_id").alias("first"), F.max("round_id").alias("last")).first()
    after = Window.partitionBy("advertiser_id").orderBy("at", "change_id")
    held = history.select("advertiser_id", at.alias("at"), "change_id", "bid").withColumn("next", F.lead("at").over(after))
    # a bid holds for the rounds that begin from its change on and before the next one
    begin = F.greatest(F.ceil(F.col("at") / width), F.lit(span["first"]))
    end = F.least(F.coalesce(F.ceil(F.col("next") / width) - 1, F.lit(span["last"])), F.lit(span["last"]))
    spread = held.select("advertiser_id", "bid", begin.alias("begin"), end.alias("end")).where("begin <= end")
    spread = spread.select(F.explode(F.sequence("begin", "end")).alias("round_id"), "advertiser_id", "bid")
    return spread.join(rounds.select("round_id").distinct(), "round_id", "left_semi")


def leaf_klists(member_masks: DataFrame, scores: DataFrame, k: int, salt: int = 0) -> DataFrame:
    """(round_id, cluster, mask, rank, advertiser_id, score): the only step that reads all
    advertisers.  ``scores``: [round_id,] advertiser_id, score."""
    if "round_id" not in scores.columns:
        scores = scores.withColumn("round_id", F.lit(0).cast("long"))
    rows = member_masks.join(scores.select("round_id", "advertiser_id", "score"), "advertiser_id")
    return top_k(rows, ["round_id", "cluster", "mask"], "score", k, salt=salt)


def _merge(a: list, b: list, k: int) -> list:
    out, seen = [], set()
    i = j = 0
    while len(out) < k and (i < len(a) or j < len(b)):
        if j >= len(b) or i < len(a) and a[i] <= b[j]:
            entry, i = a[i], i + 1
        else:
            entry, j = b[j], j + 1
        if entry[1] not in seen:
            seen.add(entry[1])
            out.append(entry)
    return out


class _Network:
    """A cluster's plan, and the lists of its nodes as far as asked for."""

    def __init__(self, nodes: list, masks: list, k: int):
        self.k = k
        self.children = {n["node_id"]: (n["left_child"], n["right_child"]) for n in nodes if n["left_child"] is not None}
        self.answers = {p: n["node_id"] for n in nodes for p in n["answers"]}
        self.fragment = {m: i for i, m in enumerate(sorted(masks))}
        self.lists: dict[int, list] = {}

    def fill(self, leaves: list) -> None:
        self.lists = {}
        for e in leaves:
            self.lists.setdefault(self.fragment[e["mask"]], []).append((-e["score"], e["advertiser_id"]))
        for entries in self.lists.values():
            entries.sort()

    def best(self, phrase: int) -> list:
        """Top k of a phrase; a node is merged when first asked for."""
        root = self.answers.get(phrase)
        stack = [] if root is None else [root]
        while stack:
            at = stack[-1]
            if at in self.lists or at not in self.children:
                stack.pop()
                continue
            left, right = self.children[at]
            missing = [c for c in (left, right) if c not in self.lists and c in self.children]
            if missing:
                stack.extend(missing)
                continue
            self.lists[at] = _merge(self.lists.get(left, []), self.lists.get(right, []), self.k)
            stack.pop()
        return self.lists.get(root, [])


def _run(k: int, fixed: bool):
    """Rows of (round_id, cluster, occurring, leaves, plan, masks): a cluster's plan is read once a task,
    and with the same bids in all rounds, so are its lists."""

    def run(batches):
        networks: dict[int, _Network] = {}
        for batch in batches:
            rounds, clusters, rows = batch.column(0).to_pylist(), batch.column(1).to_pylist(), []
            for i, cluster in enumerate(clusters):
                fresh = cluster not in networks
                if fresh:
                    networks[cluster] = _Network(batch.column(4)[i].as_py(), batch.column(5)[i].as_py(), k)
                network = networks[cluster]
                if fresh or not fixed:
                    network.fill(batch.column(3)[i].as_py())
                for phrase in batch.column(2)[i].as_py():
                    rows.extend((rounds[i], phrase, r + 1, a, -score) for r, (score, a) in enumerate(network.best(phrase)))
            columns = list(zip(*rows, strict=True)) if rows else [[]] * 5
            kinds = (pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(columns, kinds, strict=True)], names=["round_id", "phrase_id", "rank", "advertiser_id", "score"])

    return run


#: Entries of plans and leaf lists up to which they are broadcast: some 50 MB.  Larger ones are joined.
SENT_ENTRIES = 500_000


def run_shared(nodes: DataFrame, member_masks: DataFrame, clusters: DataFrame, scores: DataFrame, occurring: DataFrame, k: int, salt: int = 0) -> DataFrame:
    """(round_id, phrase_id, rank, advertiser_id, score) of the phrases that occur in each round.

    Top-k lists of the fragments come from one pre-aggregated shuffle.  A cluster's lists and its plan are
    one row each, bounded by the planner; every (round, cluster) is a row of its own, so rounds run side
    by side.  Only nodes that an occurring phrase reaches are merged.
    """
    fixed = "round_id" not in scores.columns
    placed = clusters.select("phrase_id", "cluster")
    asked = occurring.join(placed, "phrase_id").groupBy("round_id", "cluster").agg(F.collect_set("phrase_id").alias("occurring"))
    entry = F.struct("mask", "score", "advertiser_id")
    keys = ["cluster"] if fixed else ["round_id", "cluster"]
    leaves = leaf_klists(member_masks, scores, k, salt).groupBy(*keys).agg(F.collect_list(entry).alias("leaves"))
    plan = nodes.groupBy("cluster").agg(F.collect_list(F.struct("node_id", "left_child", "right_child", "answers")).alias("plan"))
    plan = plan.join(member_masks.groupBy("cluster").agg(F.collect_set("mask").alias("masks")), "cluster")
    size, pieces = nodes.agg(F.count("*"), F.count_if(F.col("kind") == "fragment")).first()
    small = size + pieces * k <= SENT_ENTRIES
    rows = asked.join(F.broadcast(leaves) if small and fixed else leaves, keys).join(F.broadcast(plan) if small else plan, "cluster")
    return rows.select("round_id", "cluster", "occurring", "leaves", "plan", "masks").mapInArrow(_run(k, fixed), RESULT)


def fragment_cost(member_masks: DataFrame, clusters: DataFrame) -> DataFrame:
    """Merges of the plan that shares fragments only: inside fragments, and across them per phrase."""
    pieces = cluster_fragments(member_masks)
    inside = pieces.agg(F.sum(F.col("size") - 1).alias("inside"))
    uses = pieces.join(clusters, "cluster").where(F.col("mask").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("bit"))) != 0)
    across = uses.groupBy("phrase_id").agg((F.count("*") - 1).alias("c")).agg(F.sum("c").alias("across"))
    return inside.crossJoin(across).select("inside", "across", (F.col("inside") + F.col("across")).alias("total_cost"))


def unshared_cost(interest: DataFrame, rates: DataFrame | None = None) -> DataFrame:
    """Scans and merges when every auction is resolved by itself."""
    sizes = interest.groupBy("phrase_id").agg(F.count("*").alias("n"))
    if rates is None:
        return sizes.agg(F.sum("n").alias("scanned"), F.sum(F.col("n") - 1).alias("total_cost"))
    return sizes.join(rates, "phrase_id").agg(F.round(F.sum(F.col("sr") * (F.col("n") - 1)), 6).alias("expected_cost"), F.round(F.sum(F.col("sr") * F.col("n")), 6).alias("expected_scans"))


# --- any aggregate over shared fragments -----------------------------------------------------------


def shared_aggregate(member_masks: DataFrame, clusters: DataFrame, values: DataFrame, value: str, kind: str) -> DataFrame:
    """(phrase_id, result) of sum, count, max, min, mean, variance or product over each phrase's advertisers, from the
    partial aggregate of each fragment: fragments partition every phrase, so nothing counts twice.
    ``log_product`` is the decimal logarithm of a product of values above zero, as a sum of logarithms:
    the product itself leaves the range of a double (10 ** -308) with some ten thousand advertisers."""
    rows = member_masks.join(values.select("advertiser_id", F.col(value).alias("v")), "advertiser_id")
    x = F.col("v").cast("double")
    parts = rows.groupBy("cluster", "mask").agg(F.sum("v").alias("s"), F.count("v").alias("c"), F.max("v").alias("hi"), F.min("v").alias("lo"), F.sum(x * x).alias("q"), F.product(x).alias("p"), F.sum(F.log10(x)).alias("g"))
    uses = parts.join(clusters, "cluster").where(F.col("mask").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("bit"))) != 0)
    mean = F.sum("s") / F.sum("c")
    final = {
        "sum": F.sum("s"), "count": F.sum("c"), "max": F.max("hi"), "min": F.min("lo"), "mean": F.round(mean, 6), "product": F.product("p"), "log_product": F.sum("g"),
        "variance": F.round(F.sum("q") / F.sum("c") - mean * mean, 4),
    }[kind]
    return uses.groupBy("phrase_id").agg(final.alias("result"))


BLOOM_BITS = 4096


def bloom_union(member_masks: DataFrame, clusters: DataFrame, bits: int = BLOOM_BITS) -> DataFrame:
    """(phrase_id, word, bits): a Bloom filter of one hash of each phrase's advertisers, 32 bits a word,
    as the union of its fragments' filters."""
    place = F.pmod(F.col("advertiser_id") * F.lit(2_654_435_761), F.lit(bits))
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), (place % 32).cast("int"))
    parts = member_masks.groupBy("cluster", "mask", F.floor(place / 32).cast("int").alias("word")).agg(F.bit_or(bit).alias("bits"))
    uses = parts.join(clusters, "cluster").where(F.col("mask").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("bit"))) != 0)
    return uses.groupBy("phrase_id", "word").agg(F.bit_or("bits").alias("bits"))


def bloom_intersection(filters: DataFrame) -> DataFrame:
    """(a, b, common): set bits that the filters of two phrases share, word by word."""
    other = filters.select(F.col("phrase_id").alias("b"), "word", F.col("bits").alias("other"))
    pairs = filters.withColumnRenamed("phrase_id", "a").join(other, "word").where("a < b")
    return pairs.groupBy("a", "b").agg(F.sum(F.bit_count(F.col("bits").bitwiseAND(F.col("other")))).alias("common"))


def _along(frame_nodes: pd.DataFrame, frame_parts: pd.DataFrame) -> pd.DataFrame:
    nodes = frame_nodes.sort_values("node_id")
    parts = dict(zip(frame_parts["mask"].astype("int64"), frame_parts["v"].astype("int64"), strict=True))
    values = [parts[m] for m in sorted(parts)]
    rows = []
    for n in nodes.itertuples():
        if n.kind == "inner":
            values.append(values[int(n.left_child)] + int(n.sign) * values[int(n.right_child)])
        rows.extend((int(p), int(values[n.node_id])) for p in n.answers)
    return pd.DataFrame(rows, columns=["phrase_id", "result"])


def run_sum_plan(nodes: DataFrame, member_masks: DataFrame, values: DataFrame, value: str) -> DataFrame:
    """(phrase_id, result): sums along a plan whose covers are disjoint and that may subtract.  Fragment
    sums are one aggregation; what a task gets is one cluster's plan and fragments."""
    parts = member_masks.join(values.select("advertiser_id", F.col(value).alias("v")), "advertiser_id", "left").groupBy("cluster", "mask").agg(F.coalesce(F.sum("v"), F.lit(0)).alias("v"))
    return nodes.groupBy("cluster").cogroup(parts.groupBy("cluster")).applyInPandas(_along, "phrase_id int, result long")


def _replan(frame: pd.DataFrame) -> pd.DataFrame:
    first = frame.iloc[0]
    bits = {int(b): int(p) for b, p in zip(first["bits"], first["asked"], strict=True)}
    held = sum(1 << b for b in bits)
    sizes: dict[int, int] = {}
    for mask, size in zip(frame["mask"], frame["size"], strict=True):
        if int(mask) & held:
            sizes[int(mask) & held] = sizes.get(int(mask) & held, 0) + int(size)
    order = sorted(sizes)
    queries = {p: sum(1 << i for i, m in enumerate(order) if m >> b & 1) for b, p in bits.items()}
    few, _, _ = planner.canonical({q: t for q, t in queries.items() if t}, dict.fromkeys(queries, 1.0))
    plan = planner.plan_shared(few, len(order), dict.fromkeys(few, 1.0), mode="certain")
    return pd.DataFrame([(int(first["cluster"]), int(first["set_bits"]), planner.total_cost(plan, [sizes[m] for m in order]))], columns=["cluster", "set_bits", "merges"])


def replanned_cost(member_masks: DataFrame, clusters: DataFrame, occurring: DataFrame) -> DataFrame:
    """(round_id, merges) if each round were planned for exactly the phrases that occur in it: what a plan
    made offline gives away.  Rounds with the same phrases of a cluster are planned once."""
    entry = F.array_sort(F.collect_set(F.struct("bit", "phrase_id")))
    own = F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("bit"))).alias("set_bits")
    rounds = occurring.join(clusters, "phrase_id").groupBy("round_id", "cluster").agg(own, entry.alias("e"))
    sets = rounds.groupBy("cluster", "set_bits").agg(F.first("e").alias("e")).select("cluster", "set_bits", F.col("e.bit").alias("bits"), F.col("e.phrase_id").alias("asked"))
    planned = sets.join(cluster_fragments(member_masks), "cluster").groupBy("cluster", "set_bits").applyInPandas(_replan, "cluster int, set_bits long, merges long")
    return rounds.join(planned, ["cluster", "set_bits"]).groupBy("round_id").agg(F.sum("merges").alias("merges"))


def scans(interest: DataFrame, member_masks: DataFrame) -> DataFrame:
    """Advertisers scanned by all phrases apart, and by a plan that scans each once a cluster."""
    apart = interest.groupBy().agg(F.count("*").alias("apart"))
    return apart.crossJoin(member_masks.groupBy().agg(F.count("*").alias("shared"))).select("apart", "shared", F.round(100 * (1 - F.col("shared") / F.col("apart")), 2).alias("saved_percent"))
