"""From an ad request to a price: profiles, eligible campaigns, bids, the two auctions, budgets."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from audience.functions import scoring


def lookup(requests: DataFrame, users: DataFrame, pages: DataFrame, how: str = "left") -> DataFrame:
    """Requests with the profiles of their user and page; requests of unknown ones keep nulls (how="inner": are left out).

    Pages are found by page_id: several pages may have one address, which would give a request a row for each.
    """
    return requests.join(users, "user_id", how).join(pages, "page_id", how)


def eligible(requests: DataFrame, memberships: DataFrame, campaigns: DataFrame) -> DataFrame:
    """(request, campaign) pairs whose constraint the user meets: an equi-join on segments, not all pairs.

    Campaigns are few beside requests; Catalyst broadcasts them when their size allows.
    """
    return requests.join(memberships, "user_id").join(campaigns, "segment_id")


def price(pairs: DataFrame, rates: dict[str, float] | None = None, score: str | None = None, factor: float = 0.5, most: float = 3.0) -> DataFrame:
    """A bid for each pair: the campaign's base, by what its goal is worth here, raised for users whom a model scores high."""
    bids = pairs.withColumn("bid", F.col("base_bid") * goal_value(rates))
    return scoring.bias(bids, score, factor, most) if score else bids


def goal_value(rates: dict[str, float] | None = None):
    """Expected worth of one impression for each goal: 1, the click rate, the action rate."""
    rates = rates or {"impressions": 1.0, "clicks": 0.5, "actions": 0.25}
    out = F.lit(1.0)
    for goal, rate in rates.items():
        out = F.when(F.col("goal") == goal, F.lit(rate)).otherwise(out)
    return out


def first_price(bids: DataFrame) -> DataFrame:
    """A buyer's own auction: its best bid for each request (ties: smaller campaign), which it pays."""
    best = F.max_by(F.struct("campaign_id", "bid"), F.struct(F.col("bid"), -F.col("campaign_id")))
    return bids.groupBy("request_id", "buyer_id").agg(best.alias("b")).select("request_id", "buyer_id", "b.campaign_id", "b.bid")


def second_price(bids: DataFrame, floor: float = 0.01) -> DataFrame:
    """The exchange's auction: the best buyer wins (ties: smaller buyer) and pays the next bid, or the floor."""
    w = Window.partitionBy("request_id").orderBy(F.desc("bid"), "buyer_id")
    ranked = bids.where(F.col("bid") >= floor).withColumn("rank", F.row_number().over(w)).where("rank <= 2")
    paid = ranked.withColumn("price", F.greatest(F.coalesce(F.lead("bid").over(Window.partitionBy("request_id").orderBy("rank")), F.lit(floor)), F.lit(floor)))
    return paid.where("rank = 1").select("request_id", "buyer_id", "campaign_id", "bid", "price")


def pace(wins: DataFrame, campaigns: DataFrame) -> DataFrame:
    """Wins while the campaign's day has budget left: a running sum within (campaign, day), cut at the day's share.

    Costs are added up by minute first, so the sum over a day is over 1,440 rows at most, and wins are put in order
    within a minute only: a campaign with very many wins is not one task's.
    """
    share = campaigns.select("campaign_id", (F.col("budget") / F.col("days")).cast("decimal(18,4)").alias("allowance"))
    dated = wins.withColumns({"day": F.to_date("ts"), "minute": F.hour("ts") * 60 + F.minute("ts"), "cost": F.col("price").cast("decimal(18,4)")})
    whole = dated.groupBy("campaign_id", "day", "minute").agg(F.sum("cost").alias("sum"))
    before = F.sum("sum").over(Window.partitionBy("campaign_id", "day").orderBy("minute").rowsBetween(Window.unboundedPreceding, -1))
    open_ = whole.withColumn("before", F.coalesce(before, F.lit(0))).drop("sum").join(share, "campaign_id").where("before <= allowance")
    w = Window.partitionBy("campaign_id", "day", "minute").orderBy("ts", "request_id").rowsBetween(Window.unboundedPreceding, 0)
    spent = F.col("before") + F.sum("cost").over(w)
    return dated.join(open_, ["campaign_id", "day", "minute"]).withColumn("spent", spent).where("spent <= allowance").drop("allowance", "before", "minute")


def respond(requests: DataFrame, memberships: DataFrame, campaigns: DataFrame, floor: float = 0.01, scores: DataFrame | None = None) -> DataFrame:
    """Winner and price of each request (request_id, user_id) that is sold; scores: (user_id, score) that raise bids."""
    pairs = eligible(requests.select("request_id", "user_id"), memberships, campaigns)
    bids = price(pairs.join(scores, "user_id", "left"), score="score") if scores is not None else price(pairs)
    return second_price(first_price(bids), floor)


@dataclass
class Desk:
    """What a buyer answers requests with: profiles of users and pages, memberships, campaigns, scores, providers' credit.

    credits: (segment_id, credits) of the segments that campaigns ask for; users, pages: as lookup() takes them.
    """

    users: DataFrame
    pages: DataFrame
    memberships: DataFrame
    campaigns: DataFrame
    scores: DataFrame
    credits: DataFrame
    floor: float = 0.01

    def answer(self, requests: DataFrame) -> DataFrame:
        """The whole path for requests (request_id, user_id, page_id, url, ts), in a batch or a micro-batch.

        User and page are looked up, campaigns whose segment the user is in bid by goal and score, the buyers' own
        auctions and the exchange's settle winner and price, and the data providers behind the segment get their
        shares of it. Requests that nobody buys are left out.
        """
        known = lookup(requests, self.users, self.pages)
        sold = respond(requests, self.memberships, self.campaigns, self.floor, self.scores)
        paid = sold.join(self.campaigns.select("campaign_id", "segment_id"), "campaign_id").join(self.credits, "segment_id", "left")
        shares = F.transform("credits", lambda c: F.struct(c["provider_id"].alias("provider_id"), (c["credit"] * F.col("price")).alias("revenue")))
        return known.join(paid.withColumn("shares", shares).drop("credits", "bid"), "request_id")
