"""What the nested, profile-scoped design is compared with: flat tables, cross-profile work, row files, wide schemas."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def relational_reach(events: DataFrame, geography: DataFrame, countries: list[str]) -> DataFrame:
    """Reach by frequency on flat tables: a join by user and two groupings, each with an exchange of its own."""
    views = events.where("event_type = 'view'").join(geography.where(F.col("country").isin(*countries)).select("user_id"), "user_id")
    per_user = views.groupBy("user_id", "advertiser_id").agg(F.count("*").alias("frequency"))
    return per_user.groupBy("advertiser_id", "frequency").agg(F.count("*").alias("users"))


def cross_profile_count(rows: DataFrame, on: str) -> DataFrame:
    """For each row, how many rows of all users share its value: what list functions, scoped to a profile, rule out."""
    return rows.join(rows.groupBy(on).agg(F.count("*").alias("everyone")), on)


def write_rows(profiles: DataFrame, path: str) -> None:
    """Row files: a JSON line per profile."""
    profiles.write.json(path)


def global_schema(feeds: list[DataFrame]) -> DataFrame:
    """One wide table for all feeds, a column for each of theirs."""
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), feeds)


def per_channel_report(events: DataFrame, channels: list[str]) -> DataFrame:
    """A scan for each channel, joined afterwards by hand."""
    one = lambda c: events.where(F.col("channel") == c).agg(F.lit(c).alias("channel"), F.count_if(F.col("event_type") == "view").alias("impressions"), F.count_if(F.col("event_type") == "click").alias("clicks"))
    return reduce(DataFrame.unionAll, map(one, channels))


def client_update(current: DataFrame, events: DataFrame, cap: int) -> DataFrame:
    """Read whole profiles, change them outside, write them back: the same state, by a longer way."""
    old = current.select("user_id", F.explode("events").alias("e"))
    every = old.select("user_id", "e.ts", "e.event_id", "e.event_type").unionByName(events.select("user_id", "ts", "event_id", "event_type")).distinct()
    kept = every.withColumn("rn", F.row_number().over(Window.partitionBy("user_id").orderBy(F.desc("ts"), F.desc("event_id")))).where(F.col("rn") <= cap)
    return kept.groupBy("user_id").agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", "event_type")), asc=False).alias("events"))
