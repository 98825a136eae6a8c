"""Each stage of the corpus pipeline against its operator's plain result on its own input."""

import collections

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from slotshare.llm import decontamination, quality, tokens, workspace
from tests.llm.test_operators import brute_components


def test_stages(spark, folder):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    columns = docs.columns
    left = {r.doc_id: r.text for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, folder)
        assert out.columns == columns
        kept = {r.doc_id for r in out.collect()}
        assert kept <= set(left)
        if name == "quality classifier":
            scores = quality.scored(docs, quality.learn(docs, spark.read.parquet(f"{folder}/labels.parquet"))).collect()
            assert kept == {r.doc_id for r in scores if r[quality.SCORE] >= 0.5}
        if name == "language ID":
            assert len(kept) >= 0.97 * len(left)
        if name == "n-gram Jaccard join":
            assert kept == {i for i, (_, c) in brute_components(list(left.items())).items() if c == i}
        if name == "benchmark decontamination":
            leaks = decontamination.contaminated(docs, spark.read.parquet(f"{folder}/benchmark.parquet"))
            assert kept == set(left) - {r.doc_id for r in leaks.collect()} and kept != set(left)
        docs = spark.createDataFrame([r for r in out.collect()], out.schema)
        left = {i: left[i] for i in kept}
    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, folder).toPandas()
    coder = tokens.tokenizer(tokens.default_vocabulary())
    want = {i: len(coder.library.encode(t or "", add_special_tokens=False).ids) + 1 for i, t in left.items()}
    assert pieces.groupby("doc_id").length.sum().to_dict() == want
    assert np.isin(pieces.groupby("sequence_id").length.sum(), [2048, *(1 << b for b in range(11))]).all()


def rows_of(frame):
    return collections.Counter((r.doc_id, r.text) for r in frame.collect())


@pytest.fixture(scope="module")
def given(spark, folder):
    """Plain documents of the tables, to which odd rows are added."""
    docs = spark.read.parquet(f"{folder}/documents.parquet").orderBy("doc_id").limit(60)
    return docs.withColumn("a.b", F.lit(1)).withColumn("kept", F.lit("x")).withColumn("_place", F.lit("y"))


def added(spark, given, rows):
    odd = [(i, t, "en", "src", None, 1, "x", "y") for i, t in rows]
    return given.unionAll(spark.createDataFrame(odd, given.schema))


def test_stages_on_odd_rows(spark, folder, given, tmp_path):
    leak = spark.read.parquet(f"{folder}/benchmark.parquet").where("text is not null").first().text
    long = " ".join(f"word{i} and" for i in range(40_000))
    rows = [(None, leak), (None, leak), (None, "one clean text"), (None, None), (7001, None), (7002, ""), (7003, long), (7004, long), (7004, long), (7005, leak), (7005, leak), (7006, "other words"), (7006, "quite other words")]
    docs = added(spark, given, rows)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, folder)
        assert out.columns == docs.columns and stage(spark, docs.limit(0), folder).count() == 0
        found, before = rows_of(out), rows_of(docs)
        assert not found - before
        if name in ("quality classifier", "language ID"):  # equal rows fare alike
            assert all(before[k] == n for k, n in found.items())
        if name == "n-gram Jaccard join":
            assert {k: n for k, n in found.items() if k[0] is None} == {k: n for k, n in before.items() if k[0] is None}
            assert found[7001, None] == found[7002, ""] == found[7003, long] == found[7005, leak] == 1 and not found[7004, long]
            assert found[7006, "other words"] + found[7006, "quite other words"] == 1
        if name == "benchmark decontamination":
            assert not found[None, leak] and not found[7005, leak] and found[None, "one clean text"] == 1 and found[None, None] == 1 and found[7004, long] == 2 and found[7002, ""] == 1
    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, folder).collect()
    assert collections.Counter(r.doc_id for r in pieces if not r.start) == collections.Counter(r.doc_id for r in docs.collect())


def test_nothing_declared(spark, given):
    docs = given.withColumn("lang", F.lit(None).cast("string"))
    assert corpus_pipeline.language_stage(spark, docs, "").count() == docs.count()


def test_run(spark, folder):
    assert corpus_pipeline.run(spark, folder).agg(F.countDistinct("doc_id")).first()[0] > 100


def test_stages_start_with_small_heaps(spark, folder, monkeypatch):
    """Each stage first lets the executors give back what heap the stage before it took."""
    seen = []
    monkeypatch.setattr(corpus_pipeline.workspace, "given_back", lambda session: seen.append(session))
    docs = spark.read.parquet(f"{folder}/documents.parquet").limit(20)
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, folder)
        assert len(seen) == k + 1


def test_heaps_are_given_back(spark):
    beans = spark.sparkContext._jvm.java.lang.management.ManagementFactory
    count = lambda: sum(b.getCollectionCount() for b in beans.getGarbageCollectorMXBeans())
    before = count()
    workspace.given_back(spark)  # one call by the driver, one by each slot
    assert count() - before > 1
