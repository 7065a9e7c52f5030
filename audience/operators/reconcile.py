"""Which impression a click belongs to, and which click an action: by carried ids, or by time."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def by_id(actions: DataFrame, clicks: DataFrame, impressions: DataFrame) -> DataFrame:
    """Actions with click_id and impression_id, through the ids that the events carry; missing links stay null."""
    c = clicks.select(F.col("event_id").alias("click_id"), F.col("impression_id").alias("click_impression"))
    i = impressions.select(F.col("event_id").alias("impression_id"))
    linked = actions.join(c, "click_id", "left")
    return linked.join(i, F.col("click_impression") == i.impression_id, "left").select(*actions.columns, "impression_id")


def as_of(left: DataFrame, right: DataFrame, keys: list[str], out: str, lookback: str | None = None, ts: str = "ts", id_col: str = "event_id") -> DataFrame:
    """left with `out`: the id of the latest right row of the same keys that is strictly earlier, within the lookback.

    One shuffle by the keys: both sides in one table, the last right row carried along in time order. At equal
    times right rows come after left ones, so they don't match.
    """
    rest = [c for c in left.columns if c not in keys and c not in (ts, id_col)]
    a = left.select(*keys, ts, F.lit(0).alias("_side"), id_col, F.struct(*rest).alias("_rest") if rest else F.lit(None).alias("_rest"))
    b = right.select(*keys, ts, F.lit(1).alias("_side"), id_col).withColumn("_rest", F.lit(None).cast(a.schema["_rest"].dataType))
    w = Window.partitionBy(*keys).orderBy(ts, "_side", id_col).rowsBetween(Window.unboundedPreceding, -1)
    seen = F.last(F.when(F.col("_side") == 1, F.struct(F.col(ts).alias("t"), F.col(id_col).alias("id"))), ignorenulls=True).over(w)
    found = a.unionByName(b).withColumn("_seen", seen).where("_side = 0")
    near = F.lit(True) if lookback is None else F.col("_seen.t") >= F.col(ts) - F.expr(f"INTERVAL {lookback}")
    return found.select(*keys, ts, id_col, *(F.col(f"_rest.{c}").alias(c) for c in rest), F.when(near, F.col("_seen.id")).alias(out))


def touch_paths(actions: DataFrame, touches: DataFrame, keys: list[str], days: int = 7) -> DataFrame:
    """(action_id, touches): the touches of the same keys in the days before each action, in time order.

    A window over both kinds in one table; the frame holds what the lookback allows, so there is no join of all
    actions with all touches.
    """
    kind = "struct<t:timestamp_ntz,event_id:bigint,channel:string,event_type:string>"
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    a = actions.select(*keys, micros.alias("us"), "event_id", F.lit(None).cast(kind).alias("touch"))
    t = touches.select(*keys, micros.alias("us"), "event_id", F.struct(F.col("ts").alias("t"), "event_id", "channel", "event_type").cast(kind).alias("touch"))
    w = Window.partitionBy(*keys).orderBy("us").rangeBetween(-days * 86_400_000_000, -1)
    both = a.unionAll(t).withColumn("touches", F.array_sort(F.collect_list("touch").over(w)))
    return both.where("touch IS NULL").select(F.col("event_id").alias("action_id"), *keys, (F.timestamp_micros("us")).cast("timestamp_ntz").alias("action_ts"), "touches")


def profile_paths(profiles: DataFrame, days: int = 7) -> DataFrame:
    """The same from nested profiles, without a shuffle: each action with its profile's earlier touches of the advertiser."""
    touch = lambda x, kind: F.named_struct(F.lit("t"), x["ts"], F.lit("event_id"), x["event_id"], F.lit("channel"), x["channel"], F.lit("event_type"), F.lit(kind), F.lit("advertiser_id"), x["advertiser_id"])
    every = F.concat(F.transform("impressions", lambda x: touch(x, "view")), F.transform("clicks", lambda x: touch(x, "click")))
    rows = profiles.select("user_id", every.alias("every"), F.explode("actions").alias("a")).where("a.kind = 'purchase'")
    near = F.filter("every", lambda x: (x["advertiser_id"] == F.col("a.advertiser_id")) & (x["t"] < F.col("a.ts")) & (x["t"] >= F.col("a.ts") - F.expr(f"INTERVAL {days} DAY")))
    return rows.select(F.col("a.event_id").alias("action_id"), "user_id", F.col("a.advertiser_id").alias("advertiser_id"), F.col("a.ts").alias("action_ts"), F.array_sort(near).alias("touches"))


def stream_join(clicks: DataFrame, views: DataFrame, lookback: str = "1 day", delay: str = "1 hour") -> DataFrame:
    """Streaming form: every click with the views of its user and advertiser in the lookback; unmatched ones come out
    once the watermark has passed. State is bounded by lookback and delay."""
    c = clicks.withWatermark("ts", delay).alias("c")
    v = views.withWatermark("ts", delay).alias("v")
    on = F.expr(f"c.user_id = v.user_id AND c.advertiser_id = v.advertiser_id AND v.ts < c.ts AND v.ts >= c.ts - INTERVAL {lookback}")
    return c.join(v, on, "leftOuter").select(F.col("c.event_id").alias("click_id"), F.col("c.user_id").alias("user_id"), F.col("c.ts").alias("ts"), F.col("v.event_id").alias("impression_id"))
