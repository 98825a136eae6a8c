"""A market and its plan in one object."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import auction, pricing, sharing
from .plans import fragments
from .sources import market, store


@dataclass
class Market:
    """Tables of a folder as a market.  Frames are lazy; ``plan`` is made once and can be stored."""

    spark: SparkSession
    folder: str
    slots_on_page: int = 4
    round_micros: int = 6 * market.HOUR

    @cached_property
    def interest(self) -> DataFrame:
        return market.interest(self.spark, self.folder)

    @cached_property
    def bids(self) -> DataFrame:
        return market.bids(self.spark, self.folder)

    @cached_property
    def factors(self) -> DataFrame:
        return market.factors(self.spark, self.folder)

    @cached_property
    def slots(self) -> DataFrame:
        return market.slots(self.spark, self.slots_on_page)

    @cached_property
    def searches(self) -> DataFrame:
        return market.searches(self.spark, self.folder)

    @cached_property
    def rates(self) -> DataFrame:
        return fragments.search_rates(self.searches, self.round_micros)

    @cached_property
    def occurring(self) -> DataFrame:
        """(round_id, phrase_id)."""
        return sharing.batch_rounds(self.searches, self.round_micros).select("round_id", "phrase_id").distinct()

    @cached_property
    def problem(self) -> tuple[DataFrame, DataFrame, DataFrame]:
        return sharing.problems(self.interest, self.rates)

    @cached_property
    def plan(self) -> DataFrame:
        """The shared plan, written once: the offline part ends here."""
        return store.written(sharing.plan_nodes(self.problem[0]))[0]

    @cached_property
    def scores(self) -> DataFrame:
        return self.bids.join(self.factors, "advertiser_id").select("advertiser_id", (F.col("bid") * F.col("factor")).alias("score"))

    def resolve(self, occurring: DataFrame | None = None, k: int | None = None) -> DataFrame:
        """Winners of the phrases that occur in each round, by the shared plan."""
        return sharing.run_shared(self.plan, self.problem[2], self.problem[1], self.scores, self.occurring if occurring is None else occurring, k or self.slots_on_page)

    def winners(self, k: int | None = None) -> DataFrame:
        """Winners of every phrase, each by itself."""
        return auction.winners_by_phrase(self.interest, self.bids, self.factors, k or self.slots_on_page)

    def prices(self, rule: str = "next") -> DataFrame:
        return pricing.price(pricing.placed(self.winners(self.slots_on_page + 1), self.slots), rule)
