"""Where intermediate tables go: the shared folder that the cluster names."""

from __future__ import annotations

import atexit
import contextlib
import gc
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_local: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session.

    Where it is unset and all executors live in the driver's process (local mode, as in tests), a
    temporary folder takes its place; elsewhere that is an error, as executors share no local disk.
    """
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if "base" not in _local:
        _local["base"] = tempfile.mkdtemp(prefix="slotshare-")
        atexit.register(shutil.rmtree, _local["base"], True)
    return f"file://{_local['base']}"


def work_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder, removed when the JVM ends."""
    path = f"{shared_folder(spark)}/work/{name}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)
    return path


def written(frame: DataFrame, name: str) -> tuple[DataFrame, str]:
    """Writes a table to the shared folder and reads it again: lineage ends here, and the files
    outlive any executor."""
    spark = frame.sparkSession
    path = work_path(spark, name)
    frame.write.parquet(path)
    return spark.read.schema(frame.schema).parquet(path), path


def set_aside(frame: DataFrame, *without: str) -> tuple[Column, list[Column]]:
    """One struct of all columns of a table but some (whatever the case of their names), and what gives
    them back from a column ``kept``: so no name can clash with those an operator uses on its way."""
    gone = {name.lower() for name in without}
    names = [name for name in frame.columns if name.lower() not in gone]
    own = [F.col("`" + name.replace("`", "``") + "`") for name in names]
    return F.struct(F.lit(0).alias("none"), *(c.alias(f"c{i}") for i, c in enumerate(own))), [F.col(f"kept.c{i}").alias(name) for i, name in enumerate(names)]


@contextlib.contextmanager
def batches_of(spark: SparkSession, rows: int):
    """Arrow batches of at most so many rows for what runs inside, for rows that can be long."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, str(min(rows, int(before)) if int(before) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(name, before)


def swept(spark: SparkSession) -> None:
    """Lets go of the shuffle files of steps that are over: Spark deletes them when the driver has collected
    what refers to them, which a driver with little to do may not do for long."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def given_back(spark: SparkSession) -> None:
    """Lets executors' JVMs collect their garbage and give the free heap back: else a heap stays as large as
    the hungriest step before made it, beside the Python workers of the next."""
    swept(spark)
    slots = spark.sparkContext.defaultParallelism
    spark.range(0, slots, 1, slots).select(F.expr("java_method('java.lang.System', 'gc')").alias("gone")).agg(F.count("gone")).collect()


def removed(spark: SparkSession, *paths: str) -> None:
    """Deletes work tables that nothing reads any more."""
    jvm = spark.sparkContext._jvm
    for path in paths:
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
