"""From raw documents to packed training sequences, stage by stage.

Each stage takes the documents that the one before it kept, and all but the last return the columns
of ``documents``; results go to Parquet in between.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from slotshare.llm import decontamination, jaccard_join, language_id, packing, quality, workspace


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that the ranking scores below the threshold.

    Each row is judged by its own text, null as empty, whatever its id; equal rows fare alike.  Without
    labels of both kinds all score 0.5 and stay.  No rows: none."""
    workspace.given_back(spark)
    model = quality.learn(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality.scored(docs, model).where(F.col(quality.SCORE) >= 0.5).select(*_names(docs))


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents whose language, by all evidence, is not the declared one.

    Each row is judged by itself, whatever its id; equal rows fare alike.  A row that declares nothing
    stays if its language is sure; a null or empty text is judged by the rest of the evidence.  If no row
    declares a language there is nothing to judge by, and all stay.  No rows: none."""
    workspace.given_back(spark)
    found = language_id.identify(docs, declared=F.col("lang"), host=F.col("source"), suffix=language_id.suffix_of(F.col("source")))
    return found.where(language_id.accepted()).select(*_names(docs))


def jaccard_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document of smallest id of each group of near duplicates.

    Rows of equal id are one document, of which one row stays (the first by the hash of its columns).  A
    document without words is in no group and stays, and so do all rows without an id."""
    workspace.given_back(spark)
    groups = jaccard_join.jaccard_components(docs)
    held = docs.join(groups.where("doc_id = component_id").select("doc_id"), "doc_id", "left_semi").select(*_names(docs))
    first = Window.partitionBy("doc_id").orderBy(F.xxhash64(*_names(docs)))
    place = "_place" + "_" * max(map(len, docs.columns))  # no column has so long a name
    held = held.withColumn(place, F.row_number().over(first)).where(F.col(place) == 1).drop(place)
    return held.unionAll(docs.where("doc_id is null"))


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that contain a benchmark item.

    Each row is judged by its own text, whatever its id; null and empty texts stay.  Without items all
    rows stay.  No rows: none."""
    workspace.given_back(spark)
    return decontamination.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def _names(docs: DataFrame) -> list[str]:
    return ["`" + name.replace("`", "``") + "`" for name in docs.columns]


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents, laid out in training sequences.

    Null and empty texts are their end token; rows of equal or null id are documents of their own.  No
    rows: no pieces."""
    workspace.given_back(spark)
    pieces = packing.pack_documents(docs)
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


STAGES = [
    ("quality classifier", quality_stage),
    ("language ID", language_stage),
    ("n-gram Jaccard join", jaccard_stage),
    ("benchmark decontamination", decontamination_stage),
    ("packing", packing_stage),
]

#: The classifier and the tokenizer have no SQL form; tests compare with plain versions instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage over ``documents``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs, _ = workspace.written(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
