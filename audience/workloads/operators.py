"""The operators around the methods, one workload each."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from audience.operators import taxonomy
from audience.operators.store import Store
from audience.sources import tables
from audience.sources.shared import materialize, scratch, ship_code
from audience.sources.tables import ASSIGNMENTS_SQL, EVENTS_SQL, TAXONOMY_SQL, table
from audience.workloads.register import workload

WITH = f"WITH {EVENTS_SQL.strip()}"


def good(spark, sf_dir):
    return tables.good_events(spark, sf_dir, located=False)


@workload("op_scan_parquet", """SELECT o_orderkey, o_custkey, o_totalprice FROM orders WHERE o_orderdate >= TIMESTAMP '1996-01-01'
  AND o_orderdate < TIMESTAMP '1996-04-01'""")  # fmt: skip
def scan_parquet(spark, sf_dir):
    o = table(spark, sf_dir, "orders")
    return o.where("o_orderdate >= TIMESTAMP_NTZ '1996-01-01' AND o_orderdate < TIMESTAMP_NTZ '1996-04-01'").select("o_orderkey", "o_custkey", "o_totalprice")


@workload("op_scan_csv_bad", f"""WITH {ASSIGNMENTS_SQL} SELECT provider_user_id % 50 = 10 AS corrupt, count(*) AS rows,
  count(*) FILTER (provider_user_id % 50 <> 10) AS with_category FROM asg GROUP BY 1""")  # fmt: skip
def scan_csv_bad(spark, sf_dir):
    """A provider's file with broken lines: good and quarantined rows."""
    path = scratch(spark)
    line = F.concat_ws(",", "provider_id", "provider_user_id", "category_id")
    rows = tables.assignments(spark, sf_dir).select(F.when(F.col("provider_user_id") % 50 == 10, "broken,x").otherwise(line).alias("value"))
    rows.write.text(path)
    schema = T.StructType.fromDDL("provider_id int, provider_user_id bigint, category_id string, _corrupt_record string")
    read = materialize(spark.read.schema(schema).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt_record").csv(path))
    return read.groupBy(F.col("_corrupt_record").isNotNull().alias("corrupt")).agg(F.count("*").alias("rows"), F.count("category_id").alias("with_category"))


@workload("op_scan_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def scan_json(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@workload("op_sink_partitioned", f"{WITH} SELECT event_id, channel FROM good WHERE CAST(ts AS DATE) = DATE '2024-01-15'")
def sink_partitioned(spark, sf_dir):
    path = scratch(spark)
    good(spark, sf_dir).select("event_id", "channel", F.to_date("ts").alias("day")).repartition("day").write.partitionBy("day").parquet(path)
    return spark.read.parquet(path).where("day = DATE '2024-01-15'").select("event_id", "channel")


@workload("op_sink_bucketed", f"{WITH} SELECT user_id, count(*) AS n FROM good GROUP BY 1")
def sink_bucketed(spark, sf_dir):
    return Store.of(good(spark, sf_dir).select("user_id", "event_id"), shards=4).frame().groupBy("user_id").agg(F.count("*").alias("n"))


@workload("op_project_nested", f"""{WITH} SELECT user_id, event_id, CAST(k % 10 AS INTEGER) AS provider_id FROM good WHERE event_type = 'view' UNION ALL
  SELECT user_id, event_id, CAST((k + 1) % 10 AS INTEGER) FROM good WHERE event_type = 'view' AND k % 2 = 0""")  # fmt: skip
def project_nested(spark, sf_dir):
    from audience.sources import stores

    df = stores.behaviour(spark, sf_dir).frame({"impressions.event_id", "impressions.attributions.provider_id"})
    return df.select("user_id", F.inline("impressions")).select("user_id", "event_id", F.inline("attributions"))


@workload("op_filter_conj", f"{WITH} SELECT event_id FROM good WHERE channel = 'mobile' AND ad_type IN ('autos', 'travel') AND value > 20")
def filter_conj(spark, sf_dir):
    return good(spark, sf_dir).where((F.col("channel") == "mobile") & F.col("ad_type").isin("autos", "travel") & (F.col("value") > 20)).select("event_id")


@workload("op_filter_disj", f"""{WITH} SELECT event_id FROM good WHERE (channel = 'mobile' OR channel = 'social') AND (ad_type = 'autos' OR value > 50)""")
def filter_disj(spark, sf_dir):
    return good(spark, sf_dir).where("(channel = 'mobile' OR channel = 'social') AND (ad_type = 'autos' OR value > 50)").select("event_id")


@workload("op_filter_null", """SELECT o_orderkey FROM orders LEFT JOIN (SELECT DISTINCT l_orderkey FROM lineitem) ON l_orderkey = o_orderkey
  WHERE l_orderkey IS NULL OR l_orderkey IS NOT DISTINCT FROM 5""")  # fmt: skip
def filter_null(spark, sf_dir):
    l = table(spark, sf_dir, "lineitem").select("l_orderkey").distinct()
    return table(spark, sf_dir, "orders").join(l, F.col("l_orderkey") == F.col("o_orderkey"), "left").where("l_orderkey IS NULL OR l_orderkey <=> 5").select("o_orderkey")


@workload("op_join_broadcast", """SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey""")
def join_broadcast(spark, sf_dir):
    return tables.geography(spark, sf_dir).select(F.col("user_id").alias("c_custkey"), F.col("country").alias("n_name"), F.col("region").alias("r_name"))


@workload("op_join_shuffle_hash", "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def join_shuffle_hash(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "part").hint("shuffle_hash"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"))


@workload("op_join_sort_merge", "SELECT o_orderstatus, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def join_sort_merge(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "orders").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


for _kind, _how in (("left", "left"), ("right", "right"), ("full", "full_outer")):

    @workload(f"op_join_{_kind}", f"""SELECT o_orderkey, n FROM (SELECT o_orderkey FROM orders WHERE o_orderkey % 3 <> 0) {_kind.upper()}
      JOIN (SELECT l_orderkey, count(*) AS n FROM lineitem WHERE l_orderkey % 2 = 0 GROUP BY 1) ON l_orderkey = o_orderkey""")  # fmt: skip
    def _join(spark, sf_dir, how=_how):
        l = table(spark, sf_dir, "lineitem").where("l_orderkey % 2 = 0").groupBy("l_orderkey").agg(F.count("*").alias("n"))
        return table(spark, sf_dir, "orders").where("o_orderkey % 3 <> 0").select("o_orderkey").join(l, F.col("l_orderkey") == F.col("o_orderkey"), how).select("o_orderkey", "n")


for _kind, _sql in (("semi", "IN"), ("anti", "NOT IN")):

    @workload(f"op_join_{_kind}", f"SELECT o_orderkey FROM orders WHERE o_orderkey {_sql} (SELECT l_orderkey FROM lineitem)")
    def _half(spark, sf_dir, how=f"left_{_kind}"):
        return table(spark, sf_dir, "orders").join(table(spark, sf_dir, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey"), how).select("o_orderkey")


@workload("op_join_cross", "SELECT r_name, c AS channel FROM region, (SELECT unnest(['display', 'video', 'social', 'mobile', 'search']) AS c)")
def join_cross(spark, sf_dir):
    channels = spark.createDataFrame([(c,) for c in tables.CHANNELS], "channel string")
    return table(spark, sf_dir, "region").select("r_name").crossJoin(F.broadcast(channels))  # five by five


@workload("op_join_theta", """SELECT p_partkey, CAST(floor(p_retailprice / 500) AS INTEGER) AS band FROM part WHERE p_retailprice >= 0 AND p_retailprice < 5000""")
def join_theta(spark, sf_dir):
    """Parts in price bands [low, high): a band join, with ten bands broadcast."""
    bands = spark.range(10).select(F.col("id").cast("int").alias("band"), (F.col("id") * 500.0).alias("low"), ((F.col("id") + 1) * 500.0).alias("high"))
    p = table(spark, sf_dir, "part")
    return p.join(F.broadcast(bands), (F.col("p_retailprice") >= F.col("low")) & (F.col("p_retailprice") < F.col("high"))).select("p_partkey", "band")


FLIGHTS = "SELECT campaign_id, CAST('2024-01-01' AS DATE) + CAST(campaign_id % 20 AS INTEGER) AS first_day, CAST('2024-01-01' AS DATE) + CAST(campaign_id % 20 + 5 AS INTEGER) AS last_day FROM (SELECT unnest(range(100)) AS campaign_id)"


@workload("op_join_range", f"""{WITH}, f AS ({FLIGHTS}) SELECT event_id FROM good JOIN f USING (campaign_id)
  WHERE event_type = 'view' AND CAST(ts AS DATE) BETWEEN first_day AND last_day""")  # fmt: skip
def join_range(spark, sf_dir):
    """Views inside their campaign's flight: equal campaign and day, a flight being six days."""
    i = F.col("id").cast("int")
    first = F.date_add(F.lit("2024-01-01").cast("date"), i % 20)
    days = spark.range(100).select(i.alias("campaign_id"), F.explode(F.sequence(first, F.date_add(first, 5))).alias("day"))
    return good(spark, sf_dir).where("event_type = 'view'").withColumn("day", F.to_date("ts")).join(days, ["campaign_id", "day"]).select("event_id")


@workload("op_join_asof", f"""{WITH} SELECT a.event_id, arg_max(b.event_id, (b.ts, b.event_id)) AS view_id FROM good a
  LEFT JOIN good b ON b.event_type = 'view' AND b.user_id = a.user_id AND b.ts < a.ts AND b.ts >= a.ts - INTERVAL 3 DAY
  WHERE a.event_type = 'click' GROUP BY 1""")  # fmt: skip
def join_asof(spark, sf_dir):
    from audience.operators import reconcile

    e = good(spark, sf_dir).select("user_id", "event_id", "event_type", "ts")
    return reconcile.as_of(e.where("event_type = 'click'"), e.where("event_type = 'view'"), ["user_id"], "view_id", "3 DAY").select("event_id", "view_id")


@workload("op_join_interval", f"""{WITH} SELECT a.event_id, b.event_id AS view_id FROM good a JOIN good b ON b.user_id = a.user_id AND b.advertiser_id = a.advertiser_id
  AND b.ts < a.ts AND b.ts >= a.ts - INTERVAL 1 DAY WHERE a.event_type = 'click' AND b.event_type = 'view'""")  # fmt: skip
def join_interval(spark, sf_dir):
    e = good(spark, sf_dir).select("user_id", "advertiser_id", "event_id", "event_type", "ts")
    a, b = e.where("event_type = 'click'").alias("a"), e.where("event_type = 'view'").alias("b")
    return a.join(b, F.expr("a.user_id = b.user_id AND a.advertiser_id = b.advertiser_id AND b.ts < a.ts AND b.ts >= a.ts - INTERVAL 1 DAY")).select(F.col("a.event_id"), F.col("b.event_id").alias("view_id"))


@workload("op_join_lateral", """SELECT o_orderkey, kind, part, amount FROM (SELECT l_orderkey AS o_orderkey, unnest(['net', 'tax']) AS kind, unnest([1, 2]) AS part,
  unnest([l_extendedprice * (1 - l_discount), l_extendedprice * l_tax]) AS amount FROM lineitem) WHERE amount > 1000""")  # fmt: skip
def join_lateral(spark, sf_dir):
    """A lateral subquery: its rows are made of the outer row's columns."""
    table(spark, sf_dir, "lineitem").createOrReplaceTempView("_lines")
    return spark.sql("""SELECT l_orderkey AS o_orderkey, x.kind, x.part, x.amount FROM _lines, LATERAL (
      SELECT stack(2, 'net', 1, l_extendedprice * (1 - l_discount), 'tax', 2, l_extendedprice * l_tax) AS (kind, part, amount)) x
      WHERE x.amount > 1000""")


@workload("op_join_self", """WITH b AS (SELECT DISTINCT l_orderkey AS k, p_type AS t FROM lineitem JOIN part ON l_partkey = p_partkey)
  SELECT a.t AS one, z.t AS other, count(*) AS n FROM b a JOIN b z ON a.k = z.k AND a.t < z.t GROUP BY ALL""")  # fmt: skip
def join_self(spark, sf_dir):
    b = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey")).select(F.col("l_orderkey").alias("k"), F.col("p_type").alias("t")).distinct()
    return b.withColumnRenamed("t", "one").join(b.withColumnRenamed("t", "other"), "k").where("one < other").groupBy("one", "other").agg(F.count("*").alias("n"))


@workload("op_agg_hash", "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS quantity, count(*) AS n FROM lineitem GROUP BY ALL")
def agg_hash(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.round(F.sum("l_quantity"), 2).alias("quantity"), F.count("*").alias("n"))


@workload("op_agg_sort", f"{WITH} SELECT user_id, max(url) AS last_url FROM good GROUP BY 1")
def agg_sort(spark, sf_dir):
    return good(spark, sf_dir).groupBy("user_id").agg(F.max("url").alias("last_url"))


@workload("op_agg_distinct", f"{WITH} SELECT advertiser_id, count(DISTINCT user_id) AS users FROM good GROUP BY 1")
def agg_distinct(spark, sf_dir):
    return good(spark, sf_dir).groupBy("advertiser_id").agg(F.countDistinct("user_id").alias("users"))


@workload("op_agg_multi_distinct", f"""{WITH} SELECT channel, count(DISTINCT user_id) AS users, count(DISTINCT campaign_id) AS campaigns FROM good GROUP BY 1""")
def agg_multi_distinct(spark, sf_dir):
    return good(spark, sf_dir).groupBy("channel").agg(F.countDistinct("user_id").alias("users"), F.countDistinct("campaign_id").alias("campaigns"))


@workload("op_agg_approx", f"{WITH} SELECT channel, count(DISTINCT user_id) AS exact, true AS near FROM good GROUP BY 1")
def agg_approx(spark, sf_dir):
    """Users by channel from sketches by channel and day, united: within a tenth of the exact number."""
    by_day = good(spark, sf_dir).groupBy("channel", F.to_date("ts").alias("day")).agg(F.hll_sketch_agg("user_id").alias("s"))
    users = by_day.groupBy("channel").agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("users"))
    exact = good(spark, sf_dir).groupBy("channel").agg(F.countDistinct("user_id").alias("exact"))
    return users.join(exact, "channel").select("channel", "exact", (F.abs(F.col("users") / F.col("exact") - 1) < 0.1).alias("near"))


@workload("op_agg_percentile", """SELECT o_orderpriority, round(quantile_cont(o_totalprice, 0.5), 4) AS median, round(quantile_cont(o_totalprice, 0.9), 4) AS p90
  FROM orders GROUP BY 1""")  # fmt: skip
def agg_percentile(spark, sf_dir):
    return table(spark, sf_dir, "orders").groupBy("o_orderpriority").agg(F.round(F.percentile("o_totalprice", 0.5), 4).alias("median"), F.round(F.percentile("o_totalprice", 0.9), 4).alias("p90"))


@workload("op_agg_filtered", f"""{WITH} SELECT advertiser_id, count(*) FILTER (event_type = 'view') AS views, count(*) FILTER (event_type = 'click') AS clicks,
  round(count(*) FILTER (event_type = 'click') / CAST(count(*) FILTER (event_type = 'view') AS DOUBLE), 6) AS ctr FROM good GROUP BY 1""")  # fmt: skip
def agg_filtered(spark, sf_dir):
    v, c = (F.count_if(F.col("event_type") == k) for k in ("view", "click"))
    return good(spark, sf_dir).groupBy("advertiser_id").agg(v.alias("views"), c.alias("clicks")).withColumn("ctr", F.round(F.try_divide(F.col("clicks").cast("double"), "views"), 6))


@workload("op_agg_minmax_by", f"{WITH} SELECT user_id, arg_max(event_type, (ts, event_id)) AS last_type FROM good GROUP BY 1")
def agg_minmax_by(spark, sf_dir):
    return good(spark, sf_dir).groupBy("user_id").agg(F.max_by("event_type", F.struct("ts", "event_id")).alias("last_type"))


@workload("op_agg_collect", f"{WITH} SELECT user_id, string_agg(channel, '>' ORDER BY ts, event_id) AS path FROM good GROUP BY 1")
def agg_collect(spark, sf_dir):
    path = F.array_sort(F.collect_list(F.struct("ts", "event_id", "channel")))
    return good(spark, sf_dir).groupBy("user_id").agg(path.alias("p")).select("user_id", F.array_join(F.transform("p", lambda x: x["channel"]), ">").alias("path"))


@workload("op_agg_stats", """SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 6) AS r, round(stddev_samp(l_quantity), 6) AS s,
  round(covar_pop(l_quantity, l_discount), 6) AS c FROM lineitem GROUP BY 1""")  # fmt: skip
def agg_stats(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.stddev_samp("l_quantity"), 6).alias("s"), F.round(F.covar_pop("l_quantity", "l_discount"), 6).alias("c"))


GEO_ORDERS = "FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def geo_orders(spark, sf_dir):
    return table(spark, sf_dir, "orders").join(tables.geography(spark, sf_dir), F.col("o_custkey") == F.col("user_id"))


@workload("op_group_sets", f"""SELECT r_name AS region, c_mktsegment AS segment, grouping(r_name) * 2 + grouping(c_mktsegment) AS g, count(*) AS n {GEO_ORDERS}
  GROUP BY GROUPING SETS ((r_name, c_mktsegment), (r_name), ())""")  # fmt: skip
def group_sets(spark, sf_dir):
    geo_orders(spark, sf_dir).createOrReplaceTempView("_geo_orders")
    return spark.sql("SELECT region, segment, grouping_id(region, segment) AS g, count(*) AS n FROM _geo_orders GROUP BY GROUPING SETS ((region, segment), (region), ())")


for _kind in ("cube", "rollup"):

    @workload(f"op_{_kind}", f"""SELECT r_name AS region, c_mktsegment AS segment, round(sum(o_totalprice), 2) AS total {GEO_ORDERS}
      GROUP BY {_kind.upper()} (r_name, c_mktsegment)""")  # fmt: skip
    def _grouping(spark, sf_dir, kind=_kind):
        return getattr(geo_orders(spark, sf_dir), kind)("region", "segment").agg(F.round(F.sum("o_totalprice"), 2).alias("total"))


@workload("op_pivot", f"""{WITH} SELECT channel, count(*) FILTER (event_type = 'view') AS view, count(*) FILTER (event_type = 'click') AS click,
  count(*) FILTER (event_type = 'purchase') AS purchase FROM good GROUP BY 1""")  # fmt: skip
def pivot(spark, sf_dir):
    return good(spark, sf_dir).groupBy("channel").pivot("event_type", ["view", "click", "purchase"]).count().na.fill(0)


@workload("op_having", "SELECT user_id, count(*) AS n FROM events GROUP BY 1 HAVING count(*) > 70")
def having(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy("user_id").agg(F.count("*").alias("n")).where("n > 70")


@workload("op_win_rank", """SELECT c_custkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY c_nationkey
  ORDER BY c_mktsegment) AS rk, dense_rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment) AS dr, ntile(4) OVER w AS nt
  FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)""")  # fmt: skip
def win_rank(spark, sf_dir):
    w, s = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"), Window.partitionBy("c_nationkey").orderBy("c_mktsegment")
    return table(spark, sf_dir, "customer").select("c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(s).alias("rk"), F.dense_rank().over(s).alias("dr"), F.ntile(4).over(w).alias("nt"))


@workload("op_win_lag_lead", """SELECT event_id, epoch_us(ts - lag(ts) OVER w) AS gap, lead(event_id) OVER w AS next_id FROM events WINDOW w AS (PARTITION BY user_id
  ORDER BY ts, event_id)""")  # fmt: skip
def win_lag_lead(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    return table(spark, sf_dir, "events").select("event_id", (us - F.lag(us).over(w)).alias("gap"), F.lead("event_id").over(w).alias("next_id"))


@workload("op_win_first_last", f"""{WITH} SELECT DISTINCT user_id, first_value(channel) OVER w AS first_channel, last_value(channel) OVER w AS last_channel
  FROM good WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)""")  # fmt: skip
def win_first_last(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return good(spark, sf_dir).select("user_id", F.first("channel").over(w).alias("first_channel"), F.last("channel").over(w).alias("last_channel")).distinct()


@workload("op_win_rows", """SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS spent FROM events""")
def win_rows(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, sf_dir, "events").select("event_id", F.round(F.sum("value").over(w), 4).alias("spent"))


@workload("op_win_range", """SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 604800 PRECEDING
  AND CURRENT ROW) AS n FROM events""")  # fmt: skip
def win_range(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy(F.unix_timestamp(F.col("ts").cast("timestamp"))).rangeBetween(-604800, 0)
    return table(spark, sf_dir, "events").select("event_id", F.count("*").over(w).alias("n"))


@workload("op_win_dist", """SELECT event_id, round(percent_rank() OVER (PARTITION BY user_id ORDER BY value), 6) AS pr, round(cume_dist() OVER (PARTITION BY user_id
  ORDER BY value), 6) AS cd FROM events""")  # fmt: skip
def win_dist(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("value")
    return table(spark, sf_dir, "events").select("event_id", F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@workload("op_sort_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey")
def sort_global(spark, sf_dir):
    return table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey")


@workload("op_limit", "SELECT count(*) AS n FROM (SELECT * FROM orders LIMIT 100)")
def limit(spark, sf_dir):
    return table(spark, sf_dir, "orders").limit(100).agg(F.count("*").alias("n"))


@workload("op_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def topk(spark, sf_dir):
    return sort_global(spark, sf_dir).limit(10)


@workload("op_topk_group", f"""{WITH}, c AS (SELECT country, campaign_id, count(*) AS n FROM good GROUP BY ALL) SELECT country, campaign_id, n FROM c
  QUALIFY row_number() OVER (PARTITION BY country ORDER BY n DESC, campaign_id) <= 3""")  # fmt: skip
def topk_group(spark, sf_dir):
    c = tables.good_events(spark, sf_dir).groupBy("country", "campaign_id").agg(F.count("*").alias("n"))
    w = Window.partitionBy("country").orderBy(F.desc("n"), "campaign_id")
    return c.withColumn("k", F.row_number().over(w)).where("k <= 3").drop("k")


def _who(spark, sf_dir, kind):
    return table(spark, sf_dir, "events").where(F.col("event_type") == kind).select("user_id", "value").where("value > 30").select("user_id")


_A, _B = ("SELECT user_id FROM events WHERE event_type = 'view' AND value > 30", "SELECT user_id FROM events WHERE event_type = 'click' AND value > 30")
for _name, _sql, _op in (
    ("union_all", "UNION ALL", "unionAll"), ("union_distinct", "UNION", None), ("intersect", "INTERSECT", "intersect"), ("except", "EXCEPT", "subtract"),
    ("intersect_all", "INTERSECT ALL", "intersectAll"), ("except_all", "EXCEPT ALL", "exceptAll"),
):

    @workload(f"op_{_name}", f"({_A}) {_sql} ({_B})")
    def _set(spark, sf_dir, op=_op):
        a, b = _who(spark, sf_dir, "view"), _who(spark, sf_dir, "click")
        return getattr(a, op)(b) if op else a.unionAll(b).distinct()


@workload("op_str", r"SELECT page_id, lower(regexp_extract(url, '^https?://([^/?#]+)', 1)) AS host, regexp_extract(url, '^https?://[^/?#]+(/[^?#]*)', 1) AS path, upper(substring(url, 1, 5)) AS scheme, length(trim(url)) AS n, regexp_replace(url, '[0-9]+', '#', 'g') AS shape FROM pages")
def strings(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.lower(tables.host("url")).alias("host"), F.regexp_extract("url", r"^https?://[^/?#]+(/[^?#]*)", 1).alias("path"), F.upper(F.substring("url", 1, 5)).alias("scheme"), F.length(F.trim("url")).cast("bigint").alias("n"), F.regexp_replace("url", "[0-9]+", "#").alias("shape"))


@workload("op_str_distance", """WITH b AS (SELECT DISTINCT p_brand AS b FROM part) SELECT a.b AS one, z.b AS other, levenshtein(a.b, z.b) AS d FROM b a
  JOIN b z ON length(a.b) = length(z.b) AND a.b < z.b""")  # fmt: skip
def string_distance(spark, sf_dir):
    """Names of equal length, compared within that block."""
    b = table(spark, sf_dir, "part").select("p_brand").distinct().withColumn("block", F.length("p_brand"))
    pairs = b.withColumnRenamed("p_brand", "one").join(b.withColumnRenamed("p_brand", "other"), "block").where("one < other")
    return pairs.select("one", "other", F.levenshtein("one", "other").cast("bigint").alias("d"))


@workload("op_hash", "SELECT c_custkey, sha256('s' || lower(trim(c_name))) AS h FROM customer")
def hashes(spark, sf_dir):
    return table(spark, sf_dir, "customer").select("c_custkey", F.sha2(F.concat(F.lit("s"), F.lower(F.trim("c_name"))), 256).alias("h"))


@workload("op_date", """SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, date_diff('day', CAST(o_orderdate AS DATE),
  DATE '2002-01-01') AS d, CAST(floor(epoch(o_orderdate)) AS BIGINT) AS e, dayofweek(o_orderdate) + 1 AS w,
  CAST(o_orderdate + INTERVAL 1 MONTH AS DATE) AS n FROM orders""")  # fmt: skip
def dates(spark, sf_dir):
    d = F.col("o_orderdate")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.trunc(d.cast("date"), "month").alias("m"), F.date_diff(F.lit("2002-01-01").cast("date"), d.cast("date")).cast("bigint").alias("d"), F.unix_timestamp(d.cast("timestamp")).alias("e"), F.dayofweek(d).cast("bigint").alias("w"), F.add_months(d.cast("date"), 1).alias("n"))


@workload("op_math", """SELECT l_orderkey, l_linenumber, l_partkey, CAST(l_orderkey % 7 AS INTEGER) AS m, l_orderkey // 7 AS q, round(l_extendedprice, 1) AS r,
  round(pow(l_quantity, 2), 2) AS p, round(ln(l_quantity + 1), 6) AS g, round(l_tax / nullif(l_discount, 0), 6) AS s FROM lineitem""")  # fmt: skip
def maths(spark, sf_dir):
    c = F.col
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.pmod("l_orderkey", F.lit(7)).cast("int").alias("m"), F.expr("l_orderkey div 7").alias("q"), F.round("l_extendedprice", 1).alias("r"), F.round(F.pow("l_quantity", F.lit(2)), 2).alias("p"), F.round(F.log(c("l_quantity") + 1), 6).alias("g"), F.round(F.try_divide("l_tax", "l_discount"), 6).alias("s"))


@workload("op_array", """SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS pos, round(list_sum(list_transform(embedding,
  lambda x: CAST(x AS DOUBLE) * x)), 4) AS norm, round(CAST(list_max(embedding) AS DOUBLE), 4) AS top, len(embedding[1:8]) AS head,
  list_contains(list_transform(embedding, lambda x: x > 0.3), true) AS any_large FROM embeddings""")  # fmt: skip
def arrays(spark, sf_dir):
    e = F.col("embedding")
    return table(spark, sf_dir, "embeddings").select("vec_id", F.size(F.filter(e, lambda x: x > 0)).cast("bigint").alias("pos"), F.round(F.aggregate(e, F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 4).alias("norm"), F.round(F.array_max(e).cast("double"), 4).alias("top"), F.size(F.slice(e, 1, 8)).cast("bigint").alias("head"), F.exists(e, lambda x: x > 0.3).alias("any_large"))


@workload("op_map", f"""{WITH} SELECT user_id, count(*) FILTER (channel = 'mobile') AS mobile, count(DISTINCT channel) AS channels FROM good GROUP BY 1""")
def maps(spark, sf_dir):
    per = good(spark, sf_dir).groupBy("user_id", "channel").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("channel", "n"))).alias("m"))
    return per.select("user_id", F.coalesce(F.try_element_at("m", F.lit("mobile")), F.lit(0)).alias("mobile"), F.size("m").cast("bigint").alias("channels"))


@workload("op_json", "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
def json(spark, sf_dir):
    again = F.to_json(F.struct(F.get_json_object("props", "$.k").cast("int").alias("k")))
    return table(spark, sf_dir, "events").select("event_id", F.from_json(again, "k string")["k"].alias("k"))


@workload("op_struct", "SELECT c_custkey, c_acctbal * 2 AS a, c_mktsegment AS s FROM customer")
def structs(spark, sf_dir):
    s = F.struct(F.col("c_acctbal").alias("a"), F.col("c_mktsegment").alias("s"), F.col("c_name").alias("n"))
    return table(spark, sf_dir, "customer").select("c_custkey", s.withField("a", F.col("c_acctbal") * 2).dropFields("n").alias("x")).select("c_custkey", "x.a", "x.s")


@workload("op_explode_outer", "SELECT o_orderkey, l_partkey FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey")
def explode_outer(spark, sf_dir):
    from audience.sources import stores

    df = stores.commerce(spark, sf_dir).frame({"impressions.event_id", "impressions.attributions.part_id"})
    return df.select(F.inline("impressions")).select(F.col("event_id").alias("o_orderkey"), F.inline_outer("attributions")).select("o_orderkey", F.col("part_id").alias("l_partkey"))


@workload("op_posexplode", """SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) - 1 AS pos FROM orders""")
def pos_explode(spark, sf_dir):
    from audience.sources import stores

    df = stores.commerce(spark, sf_dir).frame({"impressions.event_id"})
    return df.select(F.col("user_id").alias("o_custkey"), F.posexplode("impressions").alias("pos", "x")).select("o_custkey", F.col("x.event_id").alias("o_orderkey"), F.col("pos").cast("bigint").alias("pos"))


@workload("op_recursive", f"""WITH RECURSIVE {TAXONOMY_SQL}, up AS (SELECT taxonomy_id, category_id AS ancestor, category_id AS descendant, 0 AS depth FROM tx
  UNION ALL SELECT up.taxonomy_id, tx.parent_category_id, up.descendant, up.depth + 1 FROM up
  JOIN tx ON tx.taxonomy_id = up.taxonomy_id AND tx.category_id = up.ancestor WHERE tx.parent_category_id IS NOT NULL) SELECT * FROM up""")  # fmt: skip
def recursive(spark, sf_dir):
    from audience.sources.shared import materialize

    materialize(tables.taxonomy(spark, sf_dir)).createOrReplaceTempView("_taxonomy_nodes")
    return spark.sql(taxonomy.closure_sql("_taxonomy_nodes"))


@workload("op_case_cast", """SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'low' ELSE 'high' END AS band,
  try_cast(regexp_extract(c_name, '([0-9]+)$', 1) AS BIGINT) AS n, try_cast(c_mktsegment AS INTEGER) AS bad FROM customer""")  # fmt: skip
def case_cast(spark, sf_dir):
    b = F.col("c_acctbal")
    return table(spark, sf_dir, "customer").select("c_custkey", F.when(b < 0, "debt").when(b < 5000, "low").otherwise("high").alias("band"), F.regexp_extract("c_name", "([0-9]+)$", 1).try_cast("bigint").alias("n"), F.col("c_mktsegment").try_cast("int").alias("bad"))


@workload("op_sample")
def sample(spark, sf_dir):
    """A sampling operator: a tenth of the lines, by a fixed seed."""
    return table(spark, sf_dir, "lineitem").sample(fraction=0.1, seed=7).select("l_orderkey", "l_linenumber", "l_partkey")


@workload("op_vector", """WITH e AS (SELECT vec_id, label, unnest(range(1, len(embedding) + 1)) AS i, unnest(embedding) AS x
  FROM embeddings), c AS (SELECT label AS l, i, avg(CAST(x AS DOUBLE)) AS y FROM e
  GROUP BY ALL), s AS (SELECT vec_id, l, sum(x * y) / sqrt(sum(y * y)) AS cos FROM e JOIN c USING (i) GROUP BY ALL)
  SELECT vec_id, arg_max(l, cos) AS nearest FROM s GROUP BY 1""")  # fmt: skip
def vectors(spark, sf_dir):
    """The label whose centroid is nearest by cosine; centroids are a row a label."""
    e = table(spark, sf_dir, "embeddings")
    flat = e.select("label", F.posexplode("embedding").alias("i", "x")).groupBy("label", "i").agg(F.avg(F.col("x").cast("double")).alias("y"))
    c = flat.groupBy(F.col("label").alias("l")).agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "y"))), lambda t: t["y"]).alias("c"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, v: s + v)
    every = c.agg(F.collect_list(F.struct("l", "c")).alias("cs"))
    scored = e.select("vec_id", "embedding").crossJoin(F.broadcast(every))  # one row
    best = F.array_max(F.transform("cs", lambda t: F.struct((dot(F.col("embedding"), t["c"]) / F.sqrt(dot(t["c"], t["c"]))).alias("s"), t["l"].alias("l"))))
    return scored.select("vec_id", best["l"].alias("nearest"))


@workload("op_html", r"SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, length(html) AS n FROM pages")
def html(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.char_length("html").cast("bigint").alias("n"))


@workload("op_lineage_convs", """WITH c AS (SELECT conv_id, role, lag(role) OVER (PARTITION BY conv_id ORDER BY turn) AS before FROM conversations)
  SELECT conv_id, count(*) FILTER (role = 'user') AS users, count(*) FILTER (role = 'assistant') AS assistants,
  bool_and(coalesce(role <> before, true)) AS alternates FROM c GROUP BY 1""")  # fmt: skip
def conversations(spark, sf_dir):
    c = table(spark, sf_dir, "conversations").withColumn("before", F.lag("role").over(Window.partitionBy("conv_id").orderBy("turn")))
    return c.groupBy("conv_id").agg(F.count_if(F.col("role") == "user").alias("users"), F.count_if(F.col("role") == "assistant").alias("assistants"), F.bool_and(F.coalesce(F.col("role") != F.col("before"), F.lit(True))).alias("alternates"))


@workload("op_tumbling", "SELECT time_bucket(INTERVAL 1 DAY, ts) AS window_start, event_type, count(*) AS n FROM events GROUP BY ALL")
def tumbling(spark, sf_dir):
    w = table(spark, sf_dir, "events").groupBy(F.window(F.col("ts").cast("timestamp"), "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "event_type", "n")


@workload("op_sliding", """SELECT window_start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 12 HOUR, ts),
  time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS window_start FROM events) GROUP BY ALL""")  # fmt: skip
def sliding(spark, sf_dir):
    w = table(spark, sf_dir, "events").groupBy(F.window(F.col("ts").cast("timestamp"), "1 day", "12 hours").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "event_type", "n")


SESSIONS = "WITH g AS (SELECT user_id, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM events) SELECT user_id, count(*) FILTER (gap IS NULL OR gap >= INTERVAL 30 MINUTE) AS sessions FROM g GROUP BY 1"


@workload("op_session", SESSIONS)
def session(spark, sf_dir):
    w = table(spark, sf_dir, "events").groupBy("user_id", F.session_window(F.col("ts").cast("timestamp"), "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return w.groupBy("user_id").agg(F.count("*").alias("sessions"))


@workload("session_count", SESSIONS)
def session_count(spark, sf_dir):
    """The same by gaps between neighbours."""
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    gap = us - F.lag(us).over(Window.partitionBy("user_id").orderBy("ts"))
    return table(spark, sf_dir, "events").select("user_id", gap.alias("gap")).groupBy("user_id").agg(F.count_if(F.col("gap").isNull() | (F.col("gap") >= 1_800_000_000)).alias("sessions"))


UDF_SQL = "SELECT event_id, round(ln(1 + value) * 2 + user_id % 3, 6) AS score FROM events"


@workload("udf_sql", UDF_SQL)
def udf_sql(spark, sf_dir):
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION audience_score(v DOUBLE, u BIGINT) RETURNS DOUBLE RETURN ln(1 + v) * 2 + u % 3")
    return table(spark, sf_dir, "events").select("event_id", F.round(F.expr("audience_score(value, user_id)"), 6).alias("score"))


@workload("udf_python", UDF_SQL)
def udf_python(spark, sf_dir):
    """Row by row: kept only to compare with the other two."""
    import math

    f = F.udf(lambda v, u: math.log(1 + v) * 2 + u % 3, "double")
    return table(spark, sf_dir, "events").select("event_id", F.round(f("value", "user_id"), 6).alias("score"))


@workload("udf_pandas", UDF_SQL)
def udf_pandas(spark, sf_dir):
    import numpy as np

    @F.pandas_udf("double")
    def f(v: pd.Series, u: pd.Series) -> pd.Series:
        return np.log1p(v) * 2 + u % 3

    return table(spark, sf_dir, "events").select("event_id", F.round(f("value", "user_id"), 6).alias("score"))


@workload("udaf_pandas", "SELECT user_id, round(exp(avg(ln(value))), 6) AS mean FROM events GROUP BY 1")
def udaf_pandas(spark, sf_dir):
    import numpy as np

    @F.pandas_udf("double")
    def mean(v: pd.Series) -> float:
        return float(np.exp(np.log(v).mean()))

    return table(spark, sf_dir, "events").groupBy("user_id").agg(F.round(mean("value"), 6).alias("mean"))


@workload("udtf_attribution", """SELECT user_id, ts, round(1.0 / count(*) OVER (PARTITION BY user_id), 6) AS credit FROM events WHERE event_type = 'view'""")
def udtf_attribution(spark, sf_dir):
    """A table function: one user's touches in, a credit for each out."""

    class Even:
        def __init__(self):
            self.rows = []

        def eval(self, row):
            self.rows.append((row["user_id"], row["ts"]))

        def terminate(self):
            for u, t in self.rows:
                yield u, t, round(1.0 / len(self.rows), 6)

    spark.udtf.register("even_credit", F.udtf(Even, returnType="user_id bigint, ts timestamp_ntz, credit double"))
    table(spark, sf_dir, "events").where("event_type = 'view'").select("user_id", "ts").createOrReplaceTempView("_views")
    return spark.sql("SELECT * FROM even_credit(TABLE(_views) PARTITION BY user_id ORDER BY ts)")


@workload("udf_group_map")
def udf_group_map(spark, sf_dir):
    """Strict pacing in each campaign and day: a cost that doesn't fit is passed over, later ones may fit."""
    ship_code(spark)
    e = good(spark, sf_dir).where("event_type = 'view'").select("campaign_id", F.to_date("ts").alias("day"), "ts", "event_id", "value")

    def greedy(rows: pd.DataFrame) -> pd.DataFrame:
        left, keep = 60.0, []
        for v in rows.sort_values(["ts", "event_id"])["value"]:
            keep.append(v <= left)
            left -= v if v <= left else 0.0
        out = rows.sort_values(["ts", "event_id"])[keep]
        return out[["campaign_id", "day", "event_id", "value"]]

    return e.groupBy("campaign_id", "day").applyInPandas(greedy, "campaign_id int, day date, event_id bigint, value double")
