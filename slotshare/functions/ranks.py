"""Ranks within keys of any size."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources import store


def spread(rows: DataFrame, keys: list[str], order: list[Column], parts: int | None = None) -> DataFrame:
    """Rows dealt by range of keys and order and written, with ``part``: parts follow one another in that
    order, and a key of many rows spans several.  Without a number of ``parts``, their size decides it."""
    dealt = rows.repartitionByRange(*([parts] if parts else []), *keys, *order).withColumn("part", F.spark_partition_id())
    return store.written(dealt)[0]


def ranked(rows: DataFrame, keys: list[str], order: list[Column], name: str = "pos", parts: int | None = None) -> DataFrame:
    """``rows`` with the row number within ``keys`` by a total ``order``.  No task gets all rows of a key:
    each part is numbered by itself, from where the parts of the key before it end."""
    rows = spread(rows, keys, order, parts)
    sizes = rows.groupBy(*keys, "part").agg(F.count("*").alias("size"))
    earlier = Window.partitionBy(*keys).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    begin = sizes.select(*keys, "part", F.coalesce(F.sum("size").over(earlier), F.lit(0)).alias("begin"))
    within = F.row_number().over(Window.partitionBy(*keys, "part").orderBy(*order))
    return rows.withColumn(name, within).join(begin, [*keys, "part"]).withColumn(name, (F.col("begin") + F.col(name)).cast("int")).drop("part", "begin")
