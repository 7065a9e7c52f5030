"""The two nested stores of the workloads; each is built and written once a session and data set."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from audience.operators import linkage, reconcile, taxonomy
from audience.operators.store import Store, build_profiles, nest
from audience.sources import tables

_built: dict[tuple, Store] = {}


def once(spark: SparkSession, name: str, sf_dir: str, make) -> Store:
    """A written store, kept for the session; shards follow the shuffle setting."""
    key = (spark.sparkContext.applicationId, name, sf_dir)
    if key not in _built:
        _built[key] = Store.of(make())
    return _built[key]


def behaviour_entities(spark: SparkSession, sf_dir: str, good: DataFrame | None = None) -> dict:
    """Impressions, clicks and actions of good events, linked by time."""
    good = tables.good_events(spark, sf_dir) if good is None else good
    k = F.col("k")
    credit = lambda p, c: F.struct((p % 10).cast("int").alias("provider_id"), F.lit(c).alias("credit"))
    views = good.where("event_type = 'view'")
    credits = F.when(k % 2 == 0, F.array(credit(k, 0.75), credit(k + 1, 0.25))).otherwise(F.array(credit(k, 1.0)))
    impressions = views.select("user_id", "event_id", "campaign_id", "advertiser_id", "channel", "url", "site", "url_type", "ad_type", "ts", "value", credits.alias("attributions"))
    clicks = reconcile.as_of(good.where("event_type = 'click'").select("user_id", "event_id", "campaign_id", "advertiser_id", "channel", "url", "url_type", "ad_type", "ts"), views, ["user_id", "advertiser_id"], "impression_id")
    actions = good.where("event_type IN ('purchase', 'signup')").select("user_id", "event_id", F.col("event_type").alias("kind"), "campaign_id", "advertiser_id", "channel", F.col("value").alias("revenue"), "ts")
    actions = reconcile.as_of(actions, good.where("event_type = 'click'"), ["user_id", "advertiser_id"], "click_id")
    actions = reconcile.as_of(actions, views, ["user_id", "advertiser_id"], "impression_id")
    clicks = clicks.select("user_id", "event_id", "impression_id", "campaign_id", "advertiser_id", "channel", "url", "url_type", "ad_type", "ts")
    actions = actions.select("user_id", "event_id", "click_id", "impression_id", "kind", "campaign_id", "advertiser_id", "channel", "revenue", "ts")
    order = ["ts", "event_id"]
    return {"impressions": (impressions, "user_id", order), "clicks": (clicks, "user_id", order), "actions": (actions, "user_id", order)}


def offline_categories(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conforming assignments under platform users, ids resolved by majority; the latest date of each."""
    ok, _ = taxonomy.conform(tables.assignments(spark, sf_dir), tables.taxonomy(spark, sf_dir))
    linked, _ = linkage.link(ok, linkage.resolve(tables.mappings(spark, sf_dir), "majority"))
    return linked.groupBy("user_id", "provider_id", "taxonomy_id", "category_id").agg(F.max("as_of").alias("as_of"))


def behaviour_profiles(spark: SparkSession, sf_dir: str, good: DataFrame | None = None) -> DataFrame:
    """Store B: users with at least one good event; offline categories of those users only."""
    users = tables.geography(spark, sf_dir)
    entities = behaviour_entities(spark, sf_dir, good)
    seen = build_profiles(users, entities)
    categories = build_profiles(users, {"categories": (offline_categories(spark, sf_dir), "user_id", ["provider_id", "taxonomy_id", "category_id"])}, span=None).select("user_id", "categories")
    out = seen.join(categories, "user_id", "left")
    return out.withColumn("categories", F.coalesce("categories", F.array().cast(categories.schema["categories"].dataType)))


def commerce_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Store A: customers, their orders, and the lines of these, three levels deep."""
    o, l = tables.table(spark, sf_dir, "orders"), tables.table(spark, sf_dir, "lineitem")
    lines = l.join(o.select("o_orderkey", "o_totalprice"), F.col("l_orderkey") == F.col("o_orderkey"))
    lines = lines.select("l_orderkey", F.col("l_suppkey").alias("provider_id"), F.col("l_partkey").alias("part_id"), F.col("l_quantity").alias("quantity"), (F.col("l_extendedprice") / F.col("o_totalprice")).alias("credit"), "l_linenumber", "l_extendedprice", "l_discount", "l_tax", "l_shipdate")
    orders = o.select(F.col("o_custkey").alias("user_id"), F.col("o_orderkey").alias("event_id"), (F.col("o_orderkey") % 10).cast("int").alias("advertiser_id"), F.col("o_orderpriority").alias("ad_type"), F.col("o_orderstatus").alias("url_type"), F.col("o_orderdate").alias("ts"), F.col("o_totalprice").alias("price"))
    nested = nest(lines, orders, "l_orderkey", "attributions", "event_id")
    return build_profiles(tables.geography(spark, sf_dir), {"impressions": (nested, "user_id", ["ts", "event_id"])})


def behaviour(spark: SparkSession, sf_dir: str) -> Store:
    return once(spark, "behaviour", sf_dir, lambda: behaviour_profiles(spark, sf_dir))


def commerce(spark: SparkSession, sf_dir: str) -> Store:
    return once(spark, "commerce", sf_dir, lambda: commerce_profiles(spark, sf_dir))


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations with their turns in order: the same classes under another key."""
    rows = tables.table(spark, sf_dir, "conversations")
    return build_profiles(rows.select("conv_id").distinct(), {"turns": (rows, "conv_id", ["turn", "role", "text"])}, key="conv_id", span=None)
