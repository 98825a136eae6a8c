"""N-gram Jaccard self-join by rare-first prefix filtering, and the components of its links.

Two texts link when the Jaccard similarity of their sets of word shingles is at least
``percent`` / 100 (integers decide, no rounding).  Steps:

1. One pass gives per row the set size and a 128-bit fingerprint of the set; rows with equal sets
   share a representative from then on.  The same pass sums shingle frequencies over a fixed
   number of hash buckets, which define one order for all shingles: by bucket frequency, then hash.
2. A second pass emits the prefix of each representative's ordered set.  Sets that link share
   prefix shingles whatever the order; rare first keeps the shared prefix shingles few.  Prefixes
   are a little longer than needed for one shared shingle, so that several must be shared.
3. The sets with a common prefix shingle are a run, kept apart by length band, as a pair's sizes
   are at most one band apart.  A short run's pairs are tried.  In a longer run, every set is
   compared with one of them, the pivot, which tells what each set differs by from the pivot.  As
   x ^ y = (x ^ pivot) ^ (y ^ pivot), the differences of a pivot's group tell which of its pairs link.
   A group that a task can hold is solved there at once, by counting what differences have in common.
   In a larger group a pair links only if its two differences are nearly equal: so they have a prefix
   filter of their own, in which what the whole group shares (its common text, a common passage) no
   longer occurs.  Their prefixes make new runs, and so on level by level.
4. Pairs of one component are passed over, as they change no component.  Other pairs pass the length
   and the positional filter, are deduplicated, pass the suffix filter and are verified once.

Nothing grows on the driver: it sees counts, the fixed-size bucket table and one fixed-size filter.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .components import connected
from .wordblocks import SHINGLE, mix, shingles_of, text_slices, words_of
from .workspace import batches_of, removed, swept, written

BUCKETS = 1 << 22
PAGE = 4096
#: Prefixes are longer by one in EXTRA shingles, so that linked sets share that many and one.
EXTRA = 20
FILTER_BITS = 1 << 24
#: Rows of a shingle's run that one task counts together; the rest of the run is counted apart.
HOT_RUN = 200_000
#: Sets of a run whose pairs are tried without a pivot.  Sets that link share many shingles, and so many
#: runs; differences share few.
SHORT_RUN, SHORT_LATER = 16, 256
#: Sets of a pivot's group, and shingles of all their differences, up to which one task solves the group.
GROUP_SETS, GROUP_ITEMS = 4096, 1 << 21
#: After so many levels of pivots, the pairs of all runs that are left are tried.
LEVELS = 3
#: Texts that one batch of a task holds.
ROWS_AT_ONCE = 1024
#: Sets of pairs that one batch of a task holds.
PAIRS_AT_ONCE = 256


def distinct_sets(column: pa.Array, size: int):
    """(row, sorted distinct shingle hashes) for each row of a string column."""
    for piece in text_slices(column):
        hashes, begin = shingles_of(words_of(piece), size)
        for i in range(piece.rows):
            yield piece.first + i, np.unique(hashes[begin[i] : begin[i + 1]])


def _int64(values: np.ndarray) -> pa.Array:
    return pa.array(values.view(np.int64) if values.dtype == np.uint64 else values.astype(np.int64))


def _list(parts: list[np.ndarray]) -> pa.Array:
    offsets = np.zeros(len(parts) + 1, dtype=np.int32)
    np.cumsum([len(p) for p in parts], out=offsets[1:])
    flat = np.concatenate(parts).view(np.int64) if parts else np.zeros(0, np.int64)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))


def _bucket_of(found: np.ndarray) -> np.ndarray:
    return (found & np.uint64(BUCKETS - 1)).astype(np.int64)


def _survey(size: int):
    """Per row: set size and fingerprint of the set.  At the end of a task: its bucket counts, in
    pages of single bytes that saturate."""
    names = ["node", "n", "k1", "k2", "page", "counts"]

    def run(batches):
        counts = np.zeros(BUCKETS, dtype=np.uint8)
        for batch in batches:
            rows = batch.num_rows
            n, k1, k2 = np.zeros(rows, np.int64), np.zeros(rows, np.uint64), np.zeros(rows, np.uint64)
            for row, found in distinct_sets(batch.column(1), size):
                n[row] = len(found)
                k1[row] = found.sum(dtype=np.uint64)
                k2[row] = mix(found + np.uint64(1)).sum(dtype=np.uint64)
                spot = _bucket_of(found)
                now = counts[spot]
                counts[spot] = now + (now < 255)
            yield pa.RecordBatch.from_arrays([batch.column(0), _int64(n), _int64(k1), _int64(k2), pa.nulls(rows, pa.int64()), pa.nulls(rows, pa.binary())], names=names)
        pages = counts.reshape(-1, PAGE)
        used = np.flatnonzero(pages.any(axis=1))
        for at in range(0, len(used), 256):
            part = used[at : at + 256]
            nothing = pa.nulls(len(part), pa.int64())
            yield pa.RecordBatch.from_arrays([nothing, nothing, nothing, nothing, pa.array(part), pa.array([pages[i].tobytes() for i in part], pa.binary())], names=names)

    return run


def _added(batches):
    """Sums of the pages of a task, added up as they come: a task holds one sum a page."""
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for page, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            if page not in total:
                total[page] = np.zeros(PAGE, dtype=np.int64)
            total[page] += np.frombuffer(blob, dtype=np.uint8)
    for page, counts in total.items():
        yield pa.RecordBatch.from_arrays([pa.array([page], pa.int64()), pa.array([np.minimum(counts, (1 << 31) - 1).astype(np.int32).tobytes()], pa.binary())], names=["page", "counts"])


def _ordered(found: np.ndarray, frequency: np.ndarray) -> np.ndarray:
    return found[np.lexsort((found, frequency[_bucket_of(found)]))]


def _marked(bits: np.ndarray, spots: np.ndarray) -> np.ndarray:
    return ((bits[spots >> 3] >> (spots & 7).astype(np.uint8)) & 1).astype(bool)


def _prefixes(size: int, percent: int, frequency, bits, among=None):
    """Prefixes of the texts without a bit in a filter; or of those with one there and in ``among``."""

    def run(batches):
        freq, table = frequency.value, bits.value
        for batch in batches:
            spots = batch.column(2).to_numpy()
            held = ~_marked(table, spots) if among is None else _marked(table, spots) & _marked(among.value, spots)
            batch = batch.take(pa.array(np.flatnonzero(held)))
            parts, sizes, marks = [], [], []
            for _, found in distinct_sets(batch.column(1), size):
                n = len(found)
                marks.append(found.sum(dtype=np.uint64))
                keep = n - -(-percent * n // 100) + n // EXTRA + 1 if n else 0
                parts.append(_ordered(found, freq)[:keep])
                sizes.append(n)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), _int64(np.array(marks, np.uint64)), _list(parts)], names=["node", "n", "k1", "prefix"])

    return run


def _sets(size: int, bits):
    def run(batches):
        table = bits.value
        for batch in batches:
            held = np.flatnonzero(_marked(table, batch.column(2).to_numpy()))
            if len(held):
                batch = batch.take(pa.array(held))
                parts = [found for _, found in distinct_sets(batch.column(1), size)]
                marks = np.array([p.sum(dtype=np.uint64) for p in parts], np.uint64)
                yield pa.RecordBatch.from_arrays([batch.column(0), _int64(marks), _list(parts)], names=["node", "k1", "items"])

    return run


def suffix_bound(a: np.ndarray, b: np.ndarray, depth: int = 2) -> int:
    """A lower bound of the symmetric difference of two sorted sets, from a few probes.

    The middle item of the longer set splits both sets; what one side has more than the other
    cannot match."""
    if depth == 0 or not len(a) or not len(b):
        return abs(len(a) - len(b))
    if len(a) < len(b):
        a, b = b, a
    mid = len(a) // 2
    at = int(np.searchsorted(b, a[mid]))
    same = at < len(b) and b[at] == a[mid]
    return suffix_bound(a[:mid], b[:at], depth - 1) + suffix_bound(a[mid + 1 :], b[at + same :], depth - 1) + (not same)


def difference_prefix(of: np.ndarray, pivot: np.ndarray, linked: bool, percent: int, frequency: np.ndarray, size: int, top: int) -> tuple[int, int, np.ndarray]:
    """Size of the difference of a set and its pivot; the prefix of it that holds the first common
    shingle with the difference of any other set of the pivot's group that links with this one; and how
    much of the prefix is enough for differences that are as large or larger.

    With r = (100 - percent) / (100 + percent), sets x and y link if their difference has at most
    r (|x| + |y|) shingles.  For differences of d and e shingles, that needs
    (d + e - r (|x| + |y|)) / 2 common ones.  If x links with the pivot, only a y that does not is of
    interest, as the others are in its component already: e > r (|y| + |pivot|).  If it does not, e is at
    least the number of common ones, and |y| at most ``top``, the largest set of the group.

    The pivot's own shingles are in the difference of each set that has not got them, so in the order
    they count as frequent in a group of ``size`` sets; the others by their frequency."""
    apart = np.setxor1d(of, pivot, assume_unique=True)
    d = len(apart)
    wide = (100 - percent) * (len(of) + min(100 * len(of) // percent, top)) // (100 + percent)
    if linked:
        need = core = (d * (100 + percent) + (len(pivot) - len(of)) * (100 - percent)) // (2 * (100 + percent)) + 1
    else:
        need, core = d - wide, d - wide // 2
    at = np.searchsorted(pivot, apart)
    at[at == len(pivot)] = 0
    often = np.where(pivot[at] == apart, size // 8, frequency[_bucket_of(apart)])
    return d, max(0, d - max(1, core) + 1), apart[np.lexsort((apart, often))][: max(0, d - max(1, need) + 1)]


def _compare(percent: int, frequency):
    """For pairs of sets: those that link, as (a, b).  For sets and their pivots, also the difference and
    the prefix of it."""

    def run(batches):
        freq = frequency.value
        for batch in batches:
            a, b, band, group, top = (batch.column(i).to_pylist() for i in range(5))
            left, right = batch.column(5), batch.column(6)
            lo, ro = left.offsets.to_numpy(), right.offsets.to_numpy()
            lv, rv = left.values.to_numpy().view(np.uint64), right.values.to_numpy().view(np.uint64)
            links, apart, parts, whole = [], [], [], []
            for i in range(batch.num_rows):
                x, y = lv[lo[i] : lo[i + 1]], rv[ro[i] : ro[i + 1]]
                need = -(-percent * (len(x) + len(y)) // (100 + percent))
                if group[i] is None and suffix_bound(x, y) > len(x) + len(y) - 2 * need:
                    continue
                both = len(np.intersect1d(x, y, assume_unique=True))
                linked = 100 * both >= percent * (len(x) + len(y) - both)
                if linked:
                    links.append((a[i], b[i]))
                if group[i] is not None:
                    d, core, prefix = difference_prefix(x, y, linked, percent, freq, group[i], top[i])
                    apart.append((a[i], b[i], band[i], len(x), d, core))
                    parts.append(prefix)
                    whole.append(np.setxor1d(x, y, assume_unique=True))
            n, m = len(links), len(apart)
            columns = [pa.array([*(x[0] for x in links), *(x[0] for x in apart)], pa.int64()), pa.array([*(x[1] for x in links), *(x[1] for x in apart)], pa.int64())]
            columns += [pa.array([None] * n + [x[k] for x in apart], pa.int64()) for k in (2, 3, 4, 5)]
            nothing = [np.zeros(0, np.uint64)] * n
            yield pa.RecordBatch.from_arrays([*columns, _list(nothing + parts), _list(nothing + whole)], names=["a", "b", "band", "n", "d", "core", "prefix", "apart"])

    return run


def group_links(n: np.ndarray, comp: np.ndarray, flat: np.ndarray, begin: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """Links (places of two sets) that join all sets of a group that are in one component by their own links.

    ``n`` and ``comp``: size and known component of each set; its difference from the pivot is
    flat[begin[i] : begin[i + 1]].  What more than half of the differences have is turned round (x ^ y is
    the same after it), so that it counts for those that lack it, and what all have for none."""
    rows = len(n)
    row = np.repeat(np.arange(rows), np.diff(begin))
    _, item, count = np.unique(flat, return_inverse=True, return_counts=True)
    common = np.flatnonzero(2 * count > rows)
    place = np.full(len(count), -1)
    place[common] = np.arange(len(common))
    lacks = np.ones((len(common), rows), dtype=bool)
    turned = place[item] >= 0
    lacks[place[item[turned]], row[turned]] = False
    which, who = np.nonzero(lacks)
    item, row = np.concatenate([item[~turned], common[which]]), np.concatenate([row[~turned], who])
    d = np.bincount(row, minlength=rows)
    # the sets of each item, and the items of each set
    order = np.argsort(item, kind="stable")
    sets, start = row[order], np.searchsorted(item[order], np.arange(len(count) + 1))
    order = np.argsort(row, kind="stable")
    items, first = item[order], np.searchsorted(row[order], np.arange(rows + 1))
    known, links = np.unique(comp, return_inverse=True)[1], []
    for i in range(rows):
        own = items[first[i] : first[i + 1]]
        long = start[own + 1] - start[own]
        at = np.repeat(start[own] - np.cumsum(long) + long, long) + np.arange(long.sum())
        both = np.bincount(sets[at], minlength=rows)
        linked = (100 + percent) * (d[i] + d - 2 * both) <= (100 - percent) * (n[i] + n)
        fresh = np.flatnonzero(linked & (known != known[i]))
        if len(fresh):
            joined, where = np.unique(known[fresh], return_index=True)
            links += [(i, int(j)) for j in fresh[where]]
            known[np.isin(known, joined)] = known[i]
    return links


def _solved(percent: int):
    def run(table):
        node, parts = table.column("node").to_numpy(), table.column("apart").combine_chunks()
        flat, begin = parts.flatten().to_numpy().view(np.uint64), parts.offsets.to_numpy()
        found = group_links(table.column("n").to_numpy(), table.column("comp").to_numpy(), flat, begin - begin[0], percent)
        return pa.table({"a": pa.array([node[i] for i, _ in found], pa.int64()), "b": pa.array([node[j] for _, j in found], pa.int64())})

    return run


def _could_link(percent: int, x, y, several):
    """Length filter, then positional filter, for two places of a common shingle.

    Sets of sizes n and n2 must share a = percent (n + n2) / (100 + percent) shingles, and so their
    differences from one pivot (or the sets themselves, which are the differences from nothing) of sizes
    d and d2 must share a - (n + n2 - d - d2) / 2.  The first ``several`` shared ones, in the common order,
    stand where the rest of both has room for what is missing; only such places count."""
    need = F.ceil((F.lit(2 * percent) * (x.n + y.n) / (100 + percent) - (x.n + y.n) + x.d + y.d) / 2 - 1e-6)
    return (100 * F.least(x.n, y.n) >= percent * F.greatest(x.n, y.n)) & (F.least(x.d - x.p, y.d - y.p) + several > need)


def jaccard_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = 75, size: int = SHINGLE) -> DataFrame:
    """One row per row of ``docs``: id, ``n_shingles`` (set size) and ``component_id`` (smallest id
    reachable over links, itself included).

    Null or empty texts, and texts of white space only, have an empty set and link with nothing;
    texts of fewer words than ``size`` have one shingle.  Rows of equal id are one node; if their texts
    differ, the largest set stands for the id (of equal sizes, that of the largest fingerprint).  A null
    id gets a null component and takes no part.  Other columns of ``docs`` are not read.  An empty
    table gives an empty result.
    """
    with batches_of(docs.sparkSession, ROWS_AT_ONCE):
        return _components(docs, id_col, text_col, percent, size)


def _components(docs: DataFrame, id_col: str, text_col: str, percent: int, size: int) -> DataFrame:
    spark = docs.sparkSession
    texts = docs.select(F.col(id_col).cast("long").alias("node"), F.col(text_col).alias("text"))

    survey, survey_at = written(texts.mapInArrow(_survey(size), "node long, n long, k1 long, k2 long, page long, counts binary"), "survey")
    keys, _ = written(survey.where(F.col("page").isNull()).select("node", "n", "k1", "k2"), "keys")
    own = F.max(F.struct("n", "k1", "k2")).alias("k")
    shared = keys.where(F.col("node").isNotNull() & (F.col("n") > 0)).groupBy("node").agg(own, F.count("*").alias("rows")).select("node", "k.n", "k.k1", "k.k2", "rows")
    classes, _ = written(shared.groupBy("k1", "k2", "n").agg(F.min("node").alias("rep"), F.count("*").alias("members")), "classes")

    pages = survey.where(F.col("page").isNotNull()).select("page", "counts").repartition("page").mapInArrow(_added, "page long, counts binary")
    frequency = np.zeros(BUCKETS, dtype=np.int32)
    for page, counts in pages.toLocalIterator():
        frequency[page * PAGE : (page + 1) * PAGE] = np.frombuffer(bytes(counts), dtype="<i4")
    removed(spark, survey_at)
    swept(spark)
    send = spark.sparkContext.broadcast
    sent = send(frequency)

    # texts of classes with several members, and of ids with several rows, go by way of a join, which keeps
    # the representative; a filter of fixed size sorts out most others, which stand for themselves
    several = shared.join(classes.where("members > 1").select("k1", "k2", "n"), ["k1", "k2", "n"], "left_semi")
    bits = send(_filter_of(several.select("node").unionAll(shared.where("rows > 1").select("node"))))
    # a text that surely stands for no class is passed over before it is read; the join decides on the others
    stand = send(_filter_of(classes.select(F.col("rep").alias("node"))))
    spotted = texts.where(F.col("node").isNotNull()).withColumn("spot", _spot())
    schema = "node long, n long, k1 long, prefix array<long>"
    doubtful = spotted.mapInArrow(_prefixes(size, percent, sent, bits, stand), schema)
    alone = spotted.mapInArrow(_prefixes(size, percent, sent, bits), schema)
    doubtful = doubtful.join(classes.select(F.col("rep").alias("node"), "n", "k1"), ["node", "n", "k1"], "left_semi")
    rows = doubtful.unionAll(alone).select("node", "n", F.posexplode("prefix").alias("p", "s"))
    packed = F.shiftleft("n", 32).bitwiseOR(F.col("p").cast("long")).alias("np")
    # a frequent shingle's run is cut by salt, as no run may grow with the corpus
    heavy = [(int(b), int(-(-frequency[b] // HOT_RUN))) for b in np.flatnonzero(frequency > HOT_RUN)]
    if heavy:
        cuts = F.broadcast(spark.createDataFrame(heavy, "bucket long, cuts long"))  # at most one row a bucket
        rows = rows.withColumn("bucket", F.col("s").bitwiseAND(F.lit(BUCKETS - 1))).join(cuts, "bucket", "left")
        rows = rows.select("s", "node", packed, F.pmod(F.xxhash64("node"), F.coalesce("cuts", F.lit(1))).alias("salt"), F.col("cuts").isNotNull().alias("hot"))
        kept = (F.col("run") > 1) | F.col("hot")
    else:
        rows, kept = rows.select("s", "node", packed), F.col("run") > 1
    run = Window.partitionBy("s", *(["salt"] if heavy else []))
    index, index_at = written(
        rows.withColumn("run", F.count("*").over(run)).where(kept).select("s", "node", F.shiftright("np", 32).alias("n"), F.col("np").bitwiseAND(F.lit(0xFFFFFFFF)).alias("p")),
        "index",
    )
    swept(spark)
    # a set with too few shingles that any other has in its prefix links with none: its partner has at
    # least percent of its size, and they share more than a 1 / EXTRA of the smaller one
    # one row a set: labels are joined to sets and not to their shingles
    entries = F.collect_list(F.struct("s", "p")).alias("entries")
    thin, thin_at = written(index.groupBy("node", "n").agg(entries).where(F.size("entries") > F.expr(f"n * {percent} div {100 * EXTRA}")), "index")
    removed(spark, index_at)
    thin = thin.select("node", "n", F.explode("entries").alias("e")).select("node", "n", "e.s", "e.p").withColumn("run", F.count("*").over(Window.partitionBy("s")))
    index, index_at = written(thin.where("run > 1").groupBy("node", "n").agg(entries), "index")
    removed(spark, thin_at)
    swept(spark)

    # the rank decides which set of a run is its pivot: the more shingles it shares with others, the
    # nearer it is to the middle of its family
    rows = index.select("node", "n", F.col("n").alias("d"), (-F.size("entries")).alias("rank"), F.explode("entries").alias("e"))
    rows = rows.select("node", "n", "d", "rank", "e.s", "e.p", F.explode(F.array(_band("n", percent), _band("n", percent) + 1)).alias("band"))
    rows = rows.select(F.xxhash64("s", "band").alias("k"), "band", "node", "n", "d", "p", "rank", F.lit(True).alias("core"))
    # the sets of all nodes of the index, for all levels
    nodes, nodes_at = written(index.select("node").join(classes.select(F.col("rep").alias("node"), "k1"), "node"), "nodes")
    items, items_at = _items_of(texts, nodes, size)
    swept(spark)

    # in one number, which aggregates without a sort: the rank, then a hash of the set
    pivot = F.shiftleft(F.col("rank").cast("long"), 32) + F.pmod(F.xxhash64("node"), F.lit(1 << 32))

    links: list[DataFrame] = []
    done: list[DataFrame] = []
    spent = [index_at, nodes_at, items_at]
    labels = None
    for level in range(LEVELS + 1):
        brief = SHORT_LATER if level else SHORT_RUN
        last, several = level == LEVELS, F.expr(f"least(x.n, y.n) div {EXTRA}") + 1 if not level else F.lit(1)
        guest = _band("n", percent) != F.col("band")
        live = rows.withColumn("comp", F.col("node")) if labels is None else rows.join(labels, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
        live = live.withColumn("guest", guest)
        runs = live.groupBy("k", "band").agg(F.count("*").alias("g"), F.min("comp").alias("low"), F.max("comp").alias("high"), F.bool_and("guest").alias("guests"), F.bool_or("core").alias("core"), F.max("n").alias("top"), F.min_by("node", pivot).alias("pivot"))
        # two guests of a band meet in their own; runs of one component hold nothing new; of two sets, the
        # one with the smaller difference has the shared shingle in the core of its prefix
        runs, runs_at = written(runs.where("low < high and not guests and core").select("k", "band", "g", "top", "pivot"), "runs")
        spent.append(runs_at)
        longest = runs.agg(F.max("g")).first()[0]
        if not longest:
            break
        member = F.struct("node", "n", "d", "p", "comp", "guest", "core")
        short = live.join(runs.select("k", "g"), "k") if last else live.join(runs.where(F.col("g") <= brief).select("k", "g"), "k")
        if last and longest > brief:
            sides = short.select("k", member.alias("x"))
            pairs = sides.join(sides.withColumnRenamed("x", "y"), "k")
        else:
            lists = short.groupBy("k").agg(F.collect_list(member).alias("m"))
            pairs = lists.select(F.explode("m").alias("x"), "m").select("x", F.explode(F.filter("m", lambda y: y.node > F.col("x.node"))).alias("y"))
        x, y = F.col("x"), F.col("y")
        pairs = pairs.where((x.node < y.node) & (x.comp != y.comp) & ~(x.guest & y.guest) & (x.core | y.core) & _could_link(percent, x, y, several))
        # linked sets that share no long run's shingle share as many short runs' shingles as they must
        pairs = pairs.groupBy(x.node.alias("a"), y.node.alias("b")).agg(F.count("*").alias("common"), F.min(F.least(x.n, y.n)).alias("n"))
        pairs = pairs.where(F.col("common") > F.expr(f"n div {EXTRA}")) if not level else pairs
        for tested in done:
            pairs = pairs.join(tested, ["a", "b"], "left_anti")
        pairs, pairs_at = written(pairs.select("a", "b"), "pairs")
        spent.append(pairs_at)
        done.append(pairs)
        swept(spark)
        none = F.lit(None).cast("long")
        asked = pairs.select("a", "b", none.alias("band"), none.alias("size"), none.alias("top"))
        if longest > brief and not last:
            long = runs.where(F.col("g") > brief)
            long, long_at = written(long.join(long.groupBy("pivot", "band").agg(F.max("g").alias("size"), F.max("top").alias("most")), ["pivot", "band"]).select("k", "band", "pivot", "size", "most"), "long-runs")
            spent.append(long_at)
            stars = live.select("k", "node").join(long, "k").where("node <> pivot").select("node", "pivot", "band", "size", "most").distinct()
            asked = asked.unionAll(stars.toDF(*asked.columns))
        sides = asked.join(items.select(F.col("node").alias("a"), F.col("items").alias("left")), "a").join(items.select(F.col("node").alias("b"), F.col("items").alias("right")), "b")
        with batches_of(spark, PAIRS_AT_ONCE):
            found, found_at = written(sides.select(*asked.columns, "left", "right").mapInArrow(_compare(percent, sent), "a long, b long, band long, n long, d long, core long, prefix array<long>, apart array<long>"), "compared")
        spent.append(found_at)
        links.append(found.where("d is null").select("a", "b"))
        if longest > brief and not last:
            done.append(found.where("d is not null").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
        labels = connected(reduce(DataFrame.unionAll, links))
        swept(spark)
        if last or longest <= brief:
            break
        sets = found.where("d is not null")
        known = sets.select("a", "b", "band", "d").join(labels.withColumnRenamed("node", "a"), "a", "left").withColumn("comp", F.coalesce("comp", "a"))
        groups = known.groupBy("b", "band").agg(F.count("*").alias("sets"), F.sum("d").alias("items"), F.min("comp").alias("low"), F.max("comp").alias("high"))
        held = (F.col("sets") <= GROUP_SETS) & (F.col("items") <= GROUP_ITEMS)
        groups, groups_at = written(groups.where("low < high").select("b", "band", held.alias("held")), "groups")
        spent.append(groups_at)
        small = sets.join(groups.where("held"), ["b", "band"]).select("a", "b", "band", "n", "apart").join(labels.withColumnRenamed("node", "a"), "a", "left")
        small = small.select(F.col("a").alias("node"), "b", "band", "n", F.coalesce("comp", "a").alias("comp"), "apart")
        solved, solved_at = written(small.groupBy("b", "band").applyInArrow(_solved(percent), "a long, b long"), "solved")
        spent.append(solved_at)
        links.append(solved)
        labels = connected(reduce(DataFrame.unionAll, links))
        swept(spark)
        large = groups.where("not held").select("b", "band")
        if large.isEmpty():
            break
        rows = sets.join(large, ["b", "band"], "left_semi").select(F.col("a").alias("node"), "b", "band", "n", "d", "core", F.posexplode("prefix").alias("p", "s"))
        rows = rows.select(F.xxhash64("b", "band", "s").alias("k"), "band", "node", "n", "d", "p", F.col("d").alias("rank"), (F.col("p") < F.col("core")).alias("core"))

    removed(spark, *spent)

    members = shared.join(classes, ["k1", "k2", "n"]).select("node", "rep")
    if labels is not None:
        members = members.join(labels.withColumnRenamed("node", "rep"), "rep", "left").select("node", F.coalesce("comp", "rep").alias("rep"))
    return keys.join(members, "node", "left").select(F.col("node").alias(id_col), F.col("n").alias("n_shingles"), F.coalesce("rep", "node").alias("component_id"))


def _spot():
    return F.pmod(F.xxhash64("node"), F.lit(FILTER_BITS))


def _filter_of(nodes: DataFrame) -> np.ndarray:
    """A filter of fixed size with a bit set for each node; others may share a bit."""
    spots = nodes.select(_spot().alias("spot")).groupBy(F.expr("spot div 32768").alias("page")).agg(F.bitmap_construct_agg(F.col("spot") % 32768).alias("bits"))
    table = np.zeros(FILTER_BITS // 8, dtype=np.uint8)
    for page, bits in spots.toLocalIterator():
        table[page * 4096 : page * 4096 + len(bits)] = np.frombuffer(bytes(bits), dtype=np.uint8)
    return table


def _band(n: str, percent: int):
    """Length bands a little wider than the ratio of the sizes of sets that link."""
    return F.floor(F.log(n) / float(np.log(100.0 / percent * 1.001)))


def _items_of(texts: DataFrame, nodes: DataFrame, size: int) -> tuple[DataFrame, str]:
    """Shingle sets of some (node, k1).  A filter skips most other texts before anything is shuffled; the
    join then decides."""
    sent = texts.sparkSession.sparkContext.broadcast(_filter_of(nodes.select("node")))
    sets = texts.where(F.col("node").isNotNull()).withColumn("spot", _spot()).mapInArrow(_sets(size, sent), "node long, k1 long, items array<long>")
    # where equal rows are dropped the sets are also joined, so they move once
    return written(sets.dropDuplicates(["node", "k1"]).join(nodes, ["node", "k1"], "left_semi").select("node", "items"), "items")


def oracle(table: str = "documents", percent: int = 75, size: int = SHINGLE) -> str:
    """The same in DuckDB's SQL: all pairs that share a shingle, and the closure of their links."""
    lowered = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return f"""
WITH RECURSIVE w AS (SELECT doc_id, list_filter(string_split_regex({lowered}, '[ \\t\\n\\x0B\\f\\r]+'), lambda x: x <> '') AS w FROM {table}),
s AS (SELECT doc_id, list_distinct(CASE WHEN len(w) >= {size} THEN [array_to_string(w[i:i + {size - 1}], ' ') for i in range(1, len(w) - {size - 2})] WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM w),
x AS (SELECT doc_id, len(s) AS n, unnest(s) AS g FROM s),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c, any_value(a.n) AS na, any_value(b.n) AS nb FROM x a JOIN x b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p WHERE 100 * c >= {percent} * (na + nb - c)),
r(a, b) AS (SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a)
SELECT doc_id, CAST(len(s) AS BIGINT) AS n_shingles, least(doc_id, coalesce(m, doc_id)) AS component_id FROM s LEFT JOIN (SELECT a, min(b) AS m FROM r GROUP BY 1) ON a = doc_id"""
