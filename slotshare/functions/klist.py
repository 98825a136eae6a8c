"""k-lists: at most k records (score, advertiser_id), best first, one record per advertiser.

The order is total (score falling, then id rising), so a k-list is a function of a set and merging is
associative, commutative and idempotent with the empty list as identity.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def _sorted(entries: Column) -> Column:
    # arrays of structs sort by field: the negated score first, then the id
    keyed = F.transform(entries, lambda e: F.struct((-e["score"]).alias("n"), e["advertiser_id"].alias("i"), e["score"].alias("s")))
    return F.transform(F.array_sort(keyed), lambda e: F.struct(e["s"].alias("score"), e["i"].alias("advertiser_id")))


def merge_klists(a: Column, b: Column, k: int) -> Column:
    """Top k of the union by advertiser; an advertiser has one score in a round."""
    return F.slice(_sorted(F.array_distinct(F.concat(a, b))), 1, k)


def empty_klist() -> Column:
    return F.array().cast("array<struct<score:bigint,advertiser_id:bigint>>")


def top_k(rows: DataFrame, keys: list[str], score: str, k: int, tie: str = "advertiser_id", salt: int = 0) -> DataFrame:
    """Rows of rank up to k per key, with ``rank``.

    The rank filter becomes a limit per group before the shuffle.  ``salt`` cuts a hot key into so
    many parts first, each with its own top k: merging k-lists is associative."""
    order = (F.desc(score), F.asc(tie))
    if salt > 1:
        part = F.pmod(F.xxhash64(tie), F.lit(salt)).alias("_salt")
        rows = rows.withColumn("_salt", part).withColumn("_r", F.row_number().over(Window.partitionBy(*keys, "_salt").orderBy(*order))).where(F.col("_r") <= k).drop("_r", "_salt")
    return rows.withColumn("rank", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col("rank") <= k)
