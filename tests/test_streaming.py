"""Rounds on a stream equal rounds on the table; the ledger restores budgets daily."""

import shutil

from pyspark.sql import functions as F

from slotshare.sources import market
from slotshare.streaming import rounds


def test_rounds_equal_batch(spark, folder, tmp_path):
    source = tmp_path / "in"
    source.mkdir()
    shutil.copy(f"{folder}/events.parquet", source / "a.parquet")
    table = spark.read.parquet(str(source))
    asked = lambda df: df.select(F.col("event_id").alias("search_id"), "ts", "user_id", (F.get_json_object("props", "$.k").cast("int") % 64).alias("phrase_id"))
    seen = []
    run = rounds.run_rounds(asked(rounds.event_stream(spark, str(source), table.schema)), lambda df, _: seen.extend(map(tuple, df.collect())), "6 hours", "1 hour", str(tmp_path / "ck"))
    run.awaitTermination(120)
    batch = {tuple(r) for r in rounds.rounds_of(asked(table), "6 hours", "1 hour").collect()}
    assert len(seen) == len(set(seen)) and set(seen) <= batch
    last = max(r[0] for r in batch)
    assert batch - set(seen) <= {r for r in batch if r[0] == last}  # only the round that is still open


def test_views_join_clicks(spark, folder):
    events = market.table(spark, folder, "events")
    views = events.where("event_type = 'view'").select("user_id", F.col("event_id").alias("ad_id"), F.lit(1).alias("price"), "ts")
    clicks = events.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), "ts")
    joined = rounds.paid_views(views, clicks, "1 day", "1 hour")
    assert joined.select("ad_id").distinct().count() == views.count()


def test_budget_ledger(spark, tmp_path):
    rows = [(1, 1, 60, 0, 100), (1, 2, 60, 0, 100), (1, 3, 60, 1, 100), (2, 4, 10, 0, 5)]
    path = str(tmp_path / "clicks")
    spark.createDataFrame(rows, "advertiser_id long, ad_id long, price long, day long, budget long").coalesce(1).write.parquet(path)
    stream = spark.readStream.schema("advertiser_id long, ad_id long, price long, day long, budget long").parquet(path)
    previous = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    out = []
    try:
        run = rounds.ledger_stream(stream).writeStream.foreachBatch(lambda df, _: out.extend(map(tuple, df.collect()))).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).outputMode("append").start()
        run.awaitTermination(120)
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", previous)
    assert sorted(x[:4] for x in out) == [(1, 1, 60, 0), (1, 2, 40, 20), (1, 3, 60, 0), (2, 4, 5, 5)]
