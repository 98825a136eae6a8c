"""Language identification by Bayesian fusion of text, declared language, address and host.

The posterior of a language is proportional to P(text | language) * P(declared | language) *
P(language | host).  Text likelihoods are hashed byte-trigram frequencies, learnt from the declared
languages of all rows, interpolated with what the languages have in common so that no single trigram
outweighs many others, and tempered so that evidence saturates.  P(declared | language) counts how
often a declaration agrees with the text.  Host priors are smoothed along a hierarchy: the counts of
a host lean on those of its address suffix, and these on all rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .wordblocks import _LOWER, _SPACE, text_slices
from .workspace import batches_of, removed, set_aside, written

BUCKETS = 1 << 15
#: A key of at least one in so many rows is looked up in a broadcast table, which has at most so many rows.
HEAVY = 1000
#: Languages whose evidence is summed at once.
LANGUAGES_AT_ONCE = 8
#: Languages whose counts a task holds before it hands them on.
LANGUAGES_HELD = 64
#: Texts that one batch of a task holds.
ROWS_AT_ONCE = 1024
#: Trigrams after which more text adds no evidence.
SATURATION = 60.0
#: Weight of the mean of all languages in each trigram's probability: a text of two languages goes to
#: the one with more of it, not to the one whose letters are rarer elsewhere.
COMMON = 0.3
PRIOR_WEIGHT = 8.0
DECLARED_WEIGHT = 5.0
RESULT = "struct<language:string,probability:double,text_language:string,declared:string>"


def trigrams(column: pa.Array):
    """(first row, bucket of each byte trigram, bounds of the rows) for slices of a column.

    Letters A-Z are lowered and white space is one blank value; a text of one or two bytes is padded
    with blanks, an empty one has no trigram."""
    for piece in text_slices(column):
        low = _LOWER[piece.data].astype(np.int64)
        low[_SPACE[piece.data]] = 32
        padded = np.concatenate([low, [32, 32]])
        size = np.diff(piece.offsets)
        n = np.maximum(size - 2, np.minimum(size, 1))
        bounds = np.concatenate([[0], np.cumsum(n)])
        at = np.repeat(piece.offsets[:-1] - bounds[:-1], n) + np.arange(bounds[-1])
        stop = np.repeat(piece.offsets[1:], n)
        second = np.where(at + 1 < stop, padded[at + 1], 32)
        third = np.where(at + 2 < stop, padded[at + 2], 32)
        code = (padded[at] << 16 | second << 8 | third) * 0x9E3779B1
        yield piece.first, (code >> 12) & (BUCKETS - 1), bounds


def _count(languages: list[str]):
    place = {name: i for i, name in enumerate(languages)}

    def cells(counts):
        for at, of in counts.items():
            used = np.flatnonzero(of)
            yield pa.RecordBatch.from_arrays([pa.array(at * BUCKETS + used), pa.array(of[used])], names=["cell", "n"])

    def run(batches):
        counts: dict[int, np.ndarray] = {}
        for batch in batches:
            names = np.array([place.get(x, -1) for x in batch.column(1).to_pylist()], dtype=np.int64)
            for first, codes, bounds in trigrams(batch.column(0)):
                own = names[first : first + len(bounds) - 1]
                for at in np.unique(own[own >= 0]).tolist():
                    held = codes[np.repeat(own == at, np.diff(bounds))]
                    counts[at] = counts.get(at, 0) + np.bincount(held, minlength=BUCKETS)
                if len(counts) > LANGUAGES_HELD:
                    yield from cells(counts)
                    counts.clear()
        yield from cells(counts)

    return run


def _evidence(sent):
    """The text's column becomes the log likelihoods of the languages; others stay."""

    def run(batches):
        table = sent.value
        k = table.shape[1]
        for batch in batches:
            out = np.zeros((batch.num_rows, k))
            for first, codes, bounds in trigrams(batch.column(0)):
                n = np.diff(bounds)
                held = np.flatnonzero(n)
                if len(held):
                    much = np.minimum(1.0, SATURATION / n[held])[:, None]
                    for at in range(0, k, LANGUAGES_AT_ONCE):
                        part = slice(at, at + LANGUAGES_AT_ONCE)
                        out[first + held, part] = np.add.reduceat(table[:, part][codes], bounds[held], axis=0) * much
            lists = pa.ListArray.from_arrays(pa.array(np.arange(batch.num_rows + 1, dtype=np.int32) * k), pa.array(out.ravel()))
            yield pa.RecordBatch.from_arrays([lists, *batch.columns[1:]], names=["evidence", *batch.schema.names[1:]])

    return run


def _best(scores: Column) -> Column:
    """Place of the largest value, the first of equals."""
    return F.array_position(scores, F.array_max(scores)) - 1


def suffix_of(host: Column) -> Column:
    """What follows the last dot of a host name; null without one."""
    return F.when(host.contains("."), F.lower(F.substring_index(host, ".", -1)))


def _looked_up(rows: DataFrame, table: DataFrame, key: str, weight: str) -> DataFrame:
    """``rows`` with the columns of ``table``, null for keys that it has not got.

    ``weight`` counts the rows of a key.  Keys of at least one in ``HEAVY`` of them are at most ``HEAVY``
    and are broadcast; so in the shuffle, no key has more."""
    mass = table.agg(F.sum(weight)).first()[0] or 0
    heavy = F.col(weight) * HEAVY >= mass
    table = table.withColumn("found", F.lit(True))
    near = rows.join(F.broadcast(table.where(heavy)), key, "left")
    missed = F.col("found").isNull() & F.col(key).isNotNull()
    far = near.where(missed).select(*rows.columns).join(table.where(~heavy), key, "left")
    return near.where(~missed).unionByName(far).drop("found", weight)


def identify(rows: DataFrame, text_col: str = "text", declared: Column | None = None, host: Column | None = None, suffix: Column | None = None, keep: list[str] | None = None) -> DataFrame:
    """``rows`` (all columns, or those in ``keep``) with the struct ``_language``: ``language``,
    ``probability``, ``text_language`` (by text alone) and ``declared``.  A column of that name is
    replaced.

    Languages are the declared values of the rows; the table of their trigrams has 256 KB each.  Rows
    with a null or empty text are judged by the other evidence; where declaration, host or suffix is
    null, that evidence is left out.  Without any declared value there is no language and the struct's
    fields are null.  Ties go to the language first by name.  Rows, repeated ones too, stay as they are;
    an empty table gives an empty result.
    """
    spark = rows.sparkSession
    none = F.lit(None).cast("string")
    declared, host, suffix = (none if c is None else c.cast("string") for c in (declared, host, suffix))
    kept, back = set_aside(rows if keep is None else rows.select(*keep), "_language")
    base = rows.select(F.col(text_col).cast("string").alias("text"), declared.alias("declared"), host.alias("host"), suffix.alias("suffix"), kept.alias("kept"))
    languages = sorted(r[0] for r in base.where("declared is not null").select("declared").distinct().collect())
    if not languages:
        return base.select(*back, F.lit(None).cast(RESULT).alias("_language"))
    k = len(languages)

    counts = np.zeros(k * BUCKETS)
    cells = base.select("text", "declared").mapInArrow(_count(languages), "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n"))
    with batches_of(spark, ROWS_AT_ONCE):
        for cell, n in cells.toLocalIterator():  # at most languages x buckets rows
            counts[cell] = n
    counts = counts.reshape(k, BUCKETS) + 0.5
    shares = counts / counts.sum(axis=1, keepdims=True)
    table = np.ascontiguousarray(np.log((1 - COMMON) * shares + COMMON * shares.mean(axis=0)).T)
    sent = spark.sparkContext.broadcast(table)

    def judge(frame: DataFrame) -> DataFrame:
        return frame.mapInArrow(_evidence(sent), T.StructType([T.StructField("evidence", T.ArrayType(T.DoubleType())), *frame.schema.fields[1:]]))

    # a host and its suffix make one key, null ones too.  Rows that are given back without their text are
    # judged once and written; whole rows are judged for the counts and for the result, not written again
    keyed = base.withColumn("key", F.to_json(F.struct("host", "suffix")))
    light = keep is not None and text_col not in keep
    judged = judge(keyed)
    with batches_of(spark, ROWS_AT_ONCE):
        judged = written(judged, "judged")[0] if light else judged

    # by grouped aggregation over all rows: agreement of declarations, and counts of each host
    place = F.when(F.exists("evidence", lambda x: x != 0), _best(F.col("evidence")).cast("int"))
    with batches_of(spark, ROWS_AT_ONCE):
        seen, seen_at = written(judged.groupBy("declared", "key", "host", "suffix", place.alias("l")).count(), "seen")
    by_declared = seen.where("declared is not null and l is not null").groupBy("declared", "l").agg(F.sum("count").alias("n")).collect()
    agree = np.full((k, k), 0.05 * DECLARED_WEIGHT / k) + np.eye(k) * 0.95 * DECLARED_WEIGHT
    for name, l, n in by_declared:
        agree[languages.index(name), l] += n
    agree = np.log(agree / agree.sum(axis=0, keepdims=True))

    cells = [F.sum(F.when(F.col("l") == i, F.col("count")).otherwise(0)).cast("double").alias(f"n{i}") for i in range(k)]
    total = F.array(*[f"n{i}" for i in range(k)])
    everything = seen.groupBy().agg(*cells).select(total.alias("n")).first().n
    mass = sum(x or 0 for x in everything)
    world = [((x or 0) + 1) / (mass + k) for x in everything]

    def lean(own: Column, on: Column) -> Column:
        size = F.aggregate(own, F.lit(0.0), lambda s, x: s + x)
        return F.zip_with(own, on, lambda n, p: (n + PRIOR_WEIGHT * p) / (size + PRIOR_WEIGHT))

    every = F.array(*[F.lit(float(x)) for x in world])
    keys = seen.groupBy("key", "host", "suffix").agg(F.sum("count").alias("rows"))
    suffixes = seen.where("suffix is not null").groupBy("suffix").agg(*cells, F.countDistinct("key").alias("keys")).select("suffix", lean(total, every).alias("by_suffix"), "keys")
    hosts = seen.where("host is not null").groupBy("host").agg(*cells, F.countDistinct("key").alias("keys")).select("host", total.alias("own"), "keys")
    priors = _looked_up(_looked_up(keys, suffixes, "suffix", "keys"), hosts, "host", "keys")
    below = F.coalesce("by_suffix", every)
    priors, _ = written(priors.select("key", "rows", F.when(F.col("own").isNull(), below).otherwise(lean(F.col("own"), below)).alias("prior")), "priors")
    removed(spark, seen_at)

    fused = _looked_up(judged, priors, "key", "rows") if light else judge(_looked_up(keyed, priors, "key", "rows").select(*keyed.columns, "prior"))
    prior = F.transform("prior", lambda x: F.log(x))
    said = F.create_map(*[x for i, name in enumerate(languages) for x in (F.lit(name), F.array(*[F.lit(float(v)) for v in agree[i]]))])
    nothing = F.array(*[F.lit(0.0)] * k)
    told = F.when(F.col("declared").isNotNull(), F.element_at(said, F.col("declared"))).otherwise(nothing)
    joint = F.zip_with(F.zip_with("evidence", prior, lambda a, b: a + b), told, lambda a, b: a + b)
    fused = fused.withColumn("joint", joint)
    top = F.array_max("joint")
    names = F.array(*map(F.lit, languages))
    sure = 1 / F.aggregate("joint", F.lit(0.0), lambda s, x: s + F.exp(x - top))
    chosen = F.struct(
        F.element_at(names, (_best(F.col("joint")) + 1).cast("int")).alias("language"), sure.alias("probability"),
        F.when(F.exists("evidence", lambda x: x != 0), F.element_at(names, (_best(F.col("evidence")) + 1).cast("int"))).alias("text_language"), F.col("declared").alias("declared"),
    )
    return fused.select(*back, chosen.alias("_language"))


def accepted(min_probability: float = 0.5) -> Column:
    """Is the language that all evidence favours the declared one (or none is declared), and its
    probability high enough?  Where no language is known at all, there is nothing to reject by."""
    same = F.col("_language.declared").isNull() | (F.col("_language.declared") == F.col("_language.language"))
    return F.col("_language.language").isNull() | F.coalesce(same & (F.col("_language.probability") >= min_probability), F.lit(False))
