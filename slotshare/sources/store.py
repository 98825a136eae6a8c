"""Readers, sinks and intermediate tables."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_local: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``; in local mode without one, a temporary folder."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not (spark.sparkContext.master == "local" or spark.sparkContext.master.startswith("local[")):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if "base" not in _local:
        _local["base"] = tempfile.mkdtemp(prefix="slotshare-market-")
        atexit.register(shutil.rmtree, _local["base"], True)
    return f"file://{_local['base']}"


def written(frame: DataFrame, path: str | None = None, by: list[str] | None = None) -> tuple[DataFrame, str]:
    """Writes a table, ``by`` columns that become partitions, and reads it again: cuts lineage, and
    survives lost executors."""
    spark = frame.sparkSession
    path = path or f"{shared_folder(spark)}/market/{uuid.uuid4().hex}"
    (frame.write.partitionBy(*by) if by else frame.write).parquet(path)
    return spark.read.schema(frame.schema).parquet(path), path


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Tables in Parquet, ORC, CSV or JSON.  Text formats need a schema: inferring it reads twice."""
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema else reader).format(kind).load(path)


def write_plan(nodes: DataFrame, path: str) -> None:
    """The plan store: nodes partitioned by cluster, so that rounds read the clusters they need."""
    nodes.write.mode("overwrite").partitionBy("cluster").parquet(path)
