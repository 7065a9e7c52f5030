"""Cleaning of incoming events: sanity checks, duplicate clicks, suspicious click rates."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

KNOWN_TYPES = ("view", "click", "purchase", "signup")


def event_rules() -> dict[str, Column]:
    """Reason -> condition that a bad event meets; the first that applies names it."""
    return {
        "missing user": F.col("user_id").isNull(),
        "missing time": F.col("ts").isNull(),
        "unknown type": ~F.coalesce(F.col("event_type").isin(*KNOWN_TYPES), F.lit(False)),
        "value out of range": ~F.coalesce(F.col("value").between(0, 1e6), F.lit(False)),
    }


def reasons(df: DataFrame, rules: dict[str, Column]) -> DataFrame:
    """df with a column reason, null for good rows; a projection, no shuffle."""
    chain = F.lit(None).cast("string")
    for name, bad in reversed(rules.items()):
        chain = F.when(bad, name).otherwise(chain)
    return df.withColumn("reason", chain)


def sanity(df: DataFrame, rules: dict[str, Column]) -> tuple[DataFrame, DataFrame]:
    """(good rows, quarantined rows with their reason)."""
    marked = reasons(df, rules)
    return marked.where("reason IS NULL").drop("reason"), marked.where("reason IS NOT NULL")


def dedup_exact(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.dropDuplicates(keys)


def dedup_burst(clicks: DataFrame, keys: list[str], ts: str = "ts", gap: float = 2.0, order: str = "event_id") -> DataFrame:
    """Clicks that don't follow the one before, of the same keys, within `gap` seconds (whether that was kept or not)."""
    micros = F.unix_micros(F.col(ts).cast("timestamp"))
    before = F.lag(micros).over(Window.partitionBy(*keys).orderBy(ts, order))
    return clicks.withColumn("_gap", micros - before).where(F.col("_gap").isNull() | (F.col("_gap") > int(gap * 1e6))).drop("_gap")


def dedup_stream(stream: DataFrame, keys: list[str], ts: str = "ts", delay: str = "10 minutes") -> DataFrame:
    """Streaming form: an id seen again within the watermark goes; state is bounded by the delay."""
    return stream.withWatermark(ts, delay).dropDuplicatesWithinWatermark(keys)


def fraud_flags(events: DataFrame, rate_limit: int = 5, ctr_limit: float = 3.0, window: str = "1 hour") -> DataFrame:
    """Users whose clicks in any window, or clicks per view, are out of range; one row a user with both measures."""
    counts = events.groupBy("user_id", F.window(F.col("ts").cast("timestamp"), window).alias("w")).agg(F.count_if(F.col("event_type") == "click").alias("clicks"), F.count_if(F.col("event_type") == "view").alias("views"))
    per_user = counts.groupBy("user_id").agg(F.max("clicks").alias("most_clicks"), F.sum("clicks").alias("clicks"), F.sum("views").alias("views"))
    ratio = F.try_divide(F.col("clicks").cast("double"), F.col("views"))
    return per_user.select("user_id", "most_clicks", ratio.alias("clicks_per_view"), ((F.col("most_clicks") > rate_limit) | F.coalesce(ratio > ctr_limit, F.col("clicks") > 0)).alias("suspicious"))


def dedup_report(before: DataFrame, after: DataFrame, planted: str = "planted") -> DataFrame:
    """Clicks removed, planted ones among them, and recall on those; one row."""
    count = lambda df, name: df.agg(F.count("*").alias(f"{name}_rows"), F.count_if(F.col(planted)).alias(f"{name}_planted"))
    both = count(before, "before").crossJoin(count(after, "after"))  # one row each
    removed = F.col("before_planted") - F.col("after_planted")
    return both.select((F.col("before_rows") - F.col("after_rows")).alias("removed"), removed.alias("removed_planted"), F.try_divide(removed.cast("double"), F.col("before_planted")).alias("recall"))
