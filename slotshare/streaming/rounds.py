"""Rounds on a stream of searches, and the ledger of outstanding ads."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.window import Window

from ..functions import ranks
from ..sources.market import micros


def event_stream(spark: SparkSession, folder: str, schema, files_per_trigger: int = 1) -> DataFrame:
    """Events of Parquet files as they arrive in a folder."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def _timed(rows: DataFrame, lateness: str) -> DataFrame:
    """Rows with a watermark.  A stream's event time must be a timestamp, so one without time zone is
    read in the session's zone; results are given back without zone."""
    if rows.isStreaming and dict(rows.dtypes)["ts"] == "timestamp_ntz":
        rows = rows.withColumn("ts", F.col("ts").cast("timestamp"))
    return rows.withWatermark("ts", lateness)


def _naive(name: str, alias: str):
    return F.col(name).cast("timestamp_ntz").alias(alias)


def rounds_of(searches: DataFrame, width: str, lateness: str) -> DataFrame:
    """(round start, phrase_id, searches) per tumbling round; later rows than ``lateness`` are dropped
    by the watermark.  Works alike on tables and streams."""
    return _timed(searches, lateness).groupBy(F.window("ts", width).alias("w"), "phrase_id").agg(F.count("*").alias("searches")).select(_naive("w.start", "round_start"), "phrase_id", "searches")


def sliding_demand(searches: DataFrame, width: str, slide: str, lateness: str) -> DataFrame:
    return _timed(searches, lateness).groupBy(F.window("ts", width, slide).alias("w"), "phrase_id").agg(F.count("*").alias("searches")).select(_naive("w.start", "start"), "phrase_id", "searches")


def user_sessions(searches: DataFrame, gap: str, lateness: str) -> DataFrame:
    return _timed(searches, lateness).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("searches")).select(_naive("w.start", "start"), _naive("w.end", "end"), "user_id", "searches")


def late_rows(searches: DataFrame, width_micros: int, lateness_micros: int) -> DataFrame:
    """Searches that a watermark would drop when rows come in id order: rows older than the latest
    before them by more than the lateness, after their round closed."""
    parts = ranks.spread(searches.withColumn("at", micros(F.col("ts"))), [], [F.asc("search_id")])
    back = lambda w: w.rowsBetween(Window.unboundedPreceding, -1)
    tops = parts.groupBy("part").agg(F.max("at").alias("top"))
    before = tops.select("part", F.max("top").over(back(Window.orderBy("part"))).alias("before"))  # one row a part
    seen = F.greatest("before", F.max("at").over(back(Window.partitionBy("part").orderBy("search_id"))))
    end = (F.floor(F.col("at") / width_micros) + 1) * width_micros
    late = parts.join(before, "part").withColumn("seen", seen).where(F.col("seen") - lateness_micros > end)
    return late.select(*searches.columns)


def deduplicated(searches: DataFrame, lateness: str) -> DataFrame:
    """Searches once each; a stream keeps their ids for the lateness."""
    if not searches.isStreaming:
        return searches.dropDuplicates(["search_id"])
    return _timed(searches, lateness).dropDuplicatesWithinWatermark(["search_id"])


def paid_views(views: DataFrame, clicks: DataFrame, limit: str, lateness: str) -> DataFrame:
    """Views with the click of the same user within the limit, if any; state is kept for the limit.

    ``views``: user_id, ad_id, price, ts.  ``clicks``: user_id, click_id, ts."""
    v = _timed(views, lateness).alias("v")
    c = _timed(clicks, lateness).alias("c")
    near = F.expr(f"v.user_id = c.user_id and c.ts > v.ts and c.ts <= v.ts + interval {limit}")
    return v.join(c, near, "left_outer").select("v.user_id", "v.ad_id", "v.price", F.col("v.ts").alias("shown_at"), "c.click_id", F.col("c.ts").alias("click_ts"))


def run_rounds(searches: DataFrame, resolve: Callable[[DataFrame, int], None], width: str, lateness: str, checkpoint: str, available_now: bool = True):
    """Hands each batch of closed rounds to ``resolve`` (a shared plan's run and its sink).  A batch
    that is run again has the same id, so a sink that keeps ids writes it once."""
    writer = rounds_of(searches, width, lateness).writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(resolve)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


LEDGER = "advertiser_id long, ad_id long, charged long, forgiven long, left_of_day long"


class BudgetLedger(StatefulProcessor):
    """Charges clicks against a daily budget that a new day restores.

    Input rows: advertiser_id, ad_id, price, day (days since 1970), budget.  State per advertiser:
    the day and what is left of it."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("budget", "day long, left long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        day, left = self.state.get() if self.state.exists() else (-1, 0)
        out = []
        for frame in rows:
            for r in frame.sort_values(["day", "ad_id"]).itertuples():
                if r.day > day:
                    day, left = int(r.day), int(r.budget)
                paid = min(int(r.price), max(0, left)) if r.day == day else 0
                left -= paid
                out.append((key[0], int(r.ad_id), paid, int(r.price) - paid, left))
        self.state.update((day, left))
        yield pd.DataFrame(out, columns=[c.split()[0] for c in LEDGER.split(", ")])

    def close(self) -> None:
        pass


def ledger_stream(clicks: DataFrame) -> DataFrame:
    """Charges of a stream of clicks, one state per advertiser."""
    return clicks.groupBy("advertiser_id").transformWithStateInPandas(BudgetLedger(), LEDGER, "Append", "None")
