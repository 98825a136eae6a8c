"""The operators bound to the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import class_model, decontamination, html_text, jaccard_join, language_id, licences, nearest, packing, quality, token_store, workspace


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_simhash_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_line_block_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = html_text.extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return found.select("page_id", "url", F.col(html_text.MAIN).alias("text"), F.col(html_text.LENGTH).alias("n_chars"))


def op3_one_bit_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return nearest.nearest(vectors, vectors.where(F.col("vec_id") % 100 == 0))


def op4_pairwise_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = quality.learn(docs, table(spark, sf_dir, "labels"), learnable=quality.crc_rest("_id", 3) != 1)
    score = F.col(quality.SCORE)
    return quality.scored(docs, model).select("doc_id", F.coalesce(quality.crc_rest("doc_id", 3) == 1, F.lit(False)).alias("held_out"), score.alias("score"), (score >= 0.5).cast("int").alias("predicted"))


def op5_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.jaccard_components(table(spark, sf_dir, "documents"))


def op6_bayesian_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    found = language_id.identify(docs, declared=F.col("lang"), host=F.col("source"), suffix=language_id.suffix_of(F.col("source")), keep=["doc_id"])
    return found.select("doc_id", "_language.*", language_id.accepted().alias("accepted"))


def language_id_of_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same operator on web pages: markup's language, host and suffix of the address."""
    pages = html_text.extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    markup = F.nullif(F.regexp_extract("html", r"(?i)<html[^>]*\slang\s*=\s*[\"']?([a-zA-Z]{2,3})", 1), F.lit(""))
    host = F.lower(F.expr("try_parse_url(url, 'HOST')"))
    rows = pages.select("page_id", F.col(html_text.MAIN).alias("text"), F.lower(markup).alias("markup"), host.alias("host"))
    rows, _ = workspace.written(rows, "main-texts")
    found = language_id.identify(rows, declared=F.col("markup"), host=F.col("host"), suffix=language_id.suffix_of(F.col("host")), keep=["page_id"])
    return found.select("page_id", "_language.*", language_id.accepted().alias("accepted"))


def op7_class_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text").withColumn("held_out", F.coalesce(quality.crc_rest("doc_id", 10) == 0, F.lit(False)))
    model, rest = class_model.learn(docs.where("not held_out"))
    return class_model.scored(docs, model, rest)


def op8_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    target = workspace.work_path(spark, "token-store")
    token_store.write_store(table(spark, sf_dir, "documents"), target)
    return token_store.read_store(spark, target).select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))


def op9_cost_balanced_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = packing.pack_documents(table(spark, sf_dir, "documents"))
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def op10_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.scan(table(spark, sf_dir, "documents").select("doc_id", "text"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return {
        "op1_simhash_decontamination": op1_simhash_decontamination,
        "op2_line_block_html_text": op2_line_block_html_text,
        "op3_one_bit_nearest": op3_one_bit_nearest,
        "op4_pairwise_quality": op4_pairwise_quality,
        "op5_ngram_jaccard_join": op5_ngram_jaccard_join,
        "op6_bayesian_language_id": op6_bayesian_language_id,
        "language_id_of_pages": language_id_of_pages,
        "op7_class_language_model": op7_class_language_model,
        "op8_token_store": op8_token_store,
        "op9_cost_balanced_packing": op9_cost_balanced_packing,
        "op10_licence_scan": op10_licence_scan,
        "pipeline": pipeline,
    }


def oracle_sql() -> dict[str, str]:
    """Of the operators that SQL can express; tests compare the others with plain versions."""
    return {"op5_ngram_jaccard_join": jaccard_join.oracle(), "op10_licence_scan": licences.oracle()}
