"""Given tables, and what the engine's inputs are derived from them: events, mappings, assignments, campaigns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

CHANNELS = ("display", "video", "social", "mobile", "search")
AD_TYPES = ("stock-trading", "autos", "travel", "retail")
BAD_EVENT = "error"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One given table; nothing but Spark opens the path."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def pick(names, index):
    """The name at an index column, as a chain of comparisons (stays in generated code)."""
    out = F.lit(names[-1])
    for k in range(len(names) - 2, -1, -1):
        out = F.when(index == k, names[k]).otherwise(out)
    return out


def host(url):
    return F.regexp_extract(url, r"^https?://([^/?#]+)", 1)


def first_segment(url):
    return F.regexp_extract(url, r"^https?://[^/?#]+/([^/?#]*)", 1)


def geography(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user_id, country, region, segment, acctbal of every customer; the two dimension tables are 25 and 5 rows."""
    c, n, r = (table(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    return (
        c.join(F.broadcast(n.join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))), F.col("c_nationkey") == F.col("n_nationkey"))
        .select(F.col("c_custkey").alias("user_id"), F.col("n_name").alias("country"), F.col("r_name").alias("region"), F.col("c_mktsegment").alias("segment"), F.col("c_acctbal").alias("acctbal"))
    )


def events(spark: SparkSession, sf_dir: str, located: bool = True) -> DataFrame:
    """Events with campaign, channel, ad type and page; located adds country and region of the user."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    n_pages = pages.agg(F.count("*")).scalar()
    k = F.get_json_object("props", "$.k").cast("int")
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "value", k.alias("k"))
    e = e.select("*", F.col("k").alias("campaign_id"), F.expr("int(k div 10)").alias("advertiser_id"), pick(CHANNELS, F.col("k") % 5).alias("channel"), pick(AD_TYPES, F.col("k") % 4).alias("ad_type"), (F.col("event_id") % n_pages).alias("page_id"))
    e = e.join(pages, "page_id").select("*", host("url").alias("site"), first_segment("url").alias("url_type"))
    return e.join(geography(spark, sf_dir).select("user_id", "country", "region"), "user_id") if located else e


def good_events(spark: SparkSession, sf_dir: str, located: bool = True) -> DataFrame:
    return events(spark, sf_dir, located).where(F.col("event_type") != BAD_EVENT)


#: DuckDB twin of events(): a WITH list to put before a query.
EVENTS_SQL = """
ev0 AS (SELECT event_id, ts, user_id, event_type, value, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events),
geo AS (SELECT c_custkey AS user_id, n_name AS country, r_name AS region, c_mktsegment AS segment, c_acctbal AS acctbal
        FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
ev AS (SELECT e.*, k AS campaign_id, k // 10 AS advertiser_id,
         CASE k % 5 WHEN 0 THEN 'display' WHEN 1 THEN 'video' WHEN 2 THEN 'social' WHEN 3 THEN 'mobile' ELSE 'search' END AS channel,
         CASE k % 4 WHEN 0 THEN 'stock-trading' WHEN 1 THEN 'autos' WHEN 2 THEN 'travel' ELSE 'retail' END AS ad_type,
         p.page_id, p.url, regexp_extract(url, '^https?://([^/?#]+)', 1) AS site,
         regexp_extract(url, '^https?://[^/?#]+/([^/?#]*)', 1) AS url_type, g.country, g.region
       FROM ev0 e JOIN pages p ON p.page_id = e.event_id % (SELECT count(*) FROM pages) JOIN geo g USING (user_id)),
good AS (SELECT * FROM ev WHERE event_type <> 'error')
"""


def repeated_clicks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clicks, and a second later a copy of every one whose id is divisible by 20; planted marks the copies."""
    clicks = events(spark, sf_dir, located=False).where("event_type = 'click'").select("event_id", "user_id", "campaign_id", "advertiser_id", "ts", F.lit(False).alias("planted"))
    copies = clicks.where("event_id % 20 = 0").select((F.col("event_id") + 10_000_000).alias("event_id"), "user_id", "campaign_id", "advertiser_id", (F.col("ts") + F.expr("INTERVAL 1 SECOND")).alias("ts"), F.lit(True).alias("planted"))
    return clicks.unionAll(copies)


REPEATED_SQL = """
rc AS (SELECT event_id, user_id, campaign_id, advertiser_id, ts, false AS planted FROM ev WHERE event_type = 'click'
       UNION ALL SELECT event_id + 10000000, user_id, campaign_id, advertiser_id, ts + INTERVAL 1 SECOND, true FROM ev WHERE event_type = 'click' AND event_id % 20 = 0)
"""


def mappings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What five match partners claim about each customer, with planted errors; truth is kept for scoring."""
    users = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("u"))
    n = table(spark, sf_dir, "customer").agg(F.count("*")).scalar()
    rows = users.select("u", F.explode(F.array(*(F.lit(m) for m in range(1, 6)))).alias("partner_id"))
    u, m = F.col("u"), F.col("partner_id")
    claim = (
        F.when(m <= 3, F.when((u * (m + 1)) % 11 == 0, (u + 1) % n).otherwise(u))
        .when(m == 4, u - u % 2)
        .otherwise(F.when(u % 3 == 0, (u + 2) % n).otherwise(u))
    )
    return rows.where((m < 5) | (u % 5 != 0)).select(
        "partner_id", (u * 7 + 3).alias("provider_user_id"), claim.cast("bigint").alias("user_id"),
        (F.lit("2024-01-01").cast("timestamp_ntz") + F.make_dt_interval(((u * 13 + m * 7) % 30).cast("int"))).alias("matched_at"), u.alias("truth"),
    )


MAPPINGS_SQL = """
mp AS (SELECT m AS partner_id, u * 7 + 3 AS provider_user_id,
         CASE WHEN m <= 3 THEN CASE WHEN (u * (m + 1)) % 11 = 0 THEN (u + 1) % n ELSE u END WHEN m = 4 THEN u - u % 2
              ELSE CASE WHEN u % 3 = 0 THEN (u + 2) % n ELSE u END END AS user_id,
         TIMESTAMP '2024-01-01' + to_days(CAST((u * 13 + m * 7) % 30 AS INTEGER)) AS matched_at, u AS truth
       FROM (SELECT c_custkey AS u, (SELECT count(*) FROM customer) AS n FROM customer), (SELECT unnest([1, 2, 3, 4, 5]) AS m) WHERE m < 5 OR u % 5 <> 0)
"""


def taxonomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two trees: 1 geography (root, regions, nations), 2 goods (root, types, type/brand for brands up to 20)."""
    r, n, p = (table(spark, sf_dir, t) for t in ("region", "nation", "part"))
    brand = F.regexp_extract("p_brand", r"(\d+)$", 1).cast("int")
    node = lambda t, i, name, parent: (F.lit(t).alias("taxonomy_id"), i.alias("category_id"), name.alias("category_name"), parent.cast("string").alias("parent_category_id"))
    none, root = F.lit(None), F.lit("root")
    one = r.limit(1)
    kinds = p.select("p_type").distinct()
    goods = p.where(brand <= 20).select("p_type", "p_brand").distinct()
    parts = [
        one.select(*node(1, root, F.lit("all places"), none)),
        r.select(*node(1, F.col("r_name"), F.col("r_name"), root)),
        n.join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).select(*node(1, F.col("n_name"), F.col("n_name"), F.col("r_name"))),
        one.select(*node(2, root, F.lit("all goods"), none)),
        kinds.select(*node(2, F.col("p_type"), F.col("p_type"), root)),
        goods.select(*node(2, F.concat_ws("/", "p_type", "p_brand"), F.col("p_brand"), F.col("p_type"))),
    ]
    out = parts[0]
    for x in parts[1:]:
        out = out.unionAll(x)
    return out


TAXONOMY_SQL = """
tx AS (SELECT 1 AS taxonomy_id, 'root' AS category_id, 'all places' AS category_name, CAST(NULL AS VARCHAR) AS parent_category_id
       UNION ALL SELECT 1, r_name, r_name, 'root' FROM region
       UNION ALL SELECT 1, n_name, n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey
       UNION ALL SELECT 2, 'root', 'all goods', NULL
       UNION ALL SELECT DISTINCT 2, p_type, p_type, 'root' FROM part
       UNION ALL SELECT DISTINCT 2, p_type || '/' || p_brand, p_brand, p_type FROM part WHERE CAST(regexp_extract(p_brand, '(\\d+)$', 1) AS INTEGER) <= 20)
"""


def assignments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What ten providers say about their users: a category of goods with its date; some categories don't exist."""
    l, o, p = (table(spark, sf_dir, t) for t in ("lineitem", "orders", "part"))
    rows = l.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(p, F.col("l_partkey") == F.col("p_partkey"))
    return rows.select(
        (F.col("l_suppkey") % 10).cast("int").alias("provider_id"), (F.col("o_custkey") * 7 + 3).alias("provider_user_id"), F.lit(2).alias("taxonomy_id"),
        F.concat_ws("/", "p_type", "p_brand").alias("category_id"), F.col("o_orderdate").alias("as_of"),
    )


ASSIGNMENTS_SQL = """
asg AS (SELECT CAST(l_suppkey % 10 AS INTEGER) AS provider_id, o_custkey * 7 + 3 AS provider_user_id, 2 AS taxonomy_id, p_type || '/' || p_brand AS category_id, o_orderdate AS as_of
        FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey)
"""


def campaigns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A hundred campaigns at most, of three buyers."""
    p = table(spark, sf_dir, "part").where("p_partkey < 100")
    i = F.col("p_partkey").cast("int")
    return p.select(
        i.alias("campaign_id"), (i % 3).alias("buyer_id"), pick(("impressions", "clicks", "actions"), i % 3).alias("goal"), F.col("p_retailprice").cast("decimal(18,4)").alias("budget"),
        F.lit(30).alias("days"), ((F.col("p_size") + 1) / 10.0).alias("base_bid"), (i % 8).alias("segment_id"),
    )


CAMPAIGNS_SQL = """
cp AS (SELECT CAST(p_partkey AS INTEGER) AS campaign_id, CAST(p_partkey % 3 AS INTEGER) AS buyer_id,
         CASE p_partkey % 3 WHEN 0 THEN 'impressions' WHEN 1 THEN 'clicks' ELSE 'actions' END AS goal, CAST(p_retailprice AS DECIMAL(18,4)) AS budget, 30 AS days,
         (p_size + 1) / 10.0 AS base_bid, CAST(p_partkey % 8 AS INTEGER) AS segment_id FROM part WHERE p_partkey < 100)
"""
