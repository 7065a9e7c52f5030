"""The nested-query workloads: worked queries, list functions, strategies, batches, views, storage."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from audience.functions.lists import compile_list, nested_count, nested_first, nested_has, nested_max, nested_min, nested_sum, outer
from audience.functions.predicates import Pred, reorder
from audience.operators import analytics, baselines, codec, store
from audience.operators.store import Store
from audience.plans import batch, metrics, views
from audience.plans.query import DAY, Measure, Query, count, count_distinct, explain_counts, query, ratio, row
from audience.sources import stores, tables
from audience.sources.tables import EVENTS_SQL
from audience.workloads.register import workload

DAYS = ("2024-01-01", "2024-01-30")
COUNTRIES = ("NATION_19", "NATION_11")
WITH = f"WITH {EVENTS_SQL.strip()}"


def visits_and_ctr(s: Store) -> Query:
    """Users by their daily visits to news pages and their click rate on ads of stock trading."""
    news, clicks, views_ = nested_count("impressions", url_type="en"), nested_count("clicks", ad_type="stock-trading"), nested_count("impressions", ad_type="stock-trading")
    visits = row(lambda c: F.round(c("news") / F.lit(30.0), 4), "news")
    rate = row(lambda c: F.round(F.try_divide(c("stock_clicks").cast("double"), c("stock_views")), 4), "stock_clicks", "stock_views")
    return query(s).dates(*DAYS).let(news=news, stock_clicks=clicks, stock_views=views_).select(news_visits_per_day=visits, stock_ctr=rate).measure(users=count())


VISITS_SQL = f"""{WITH}, u AS (
  SELECT user_id, round(count(*) FILTER (event_type = 'view' AND url_type = 'en') / 30.0, 4) AS news_visits_per_day,
         round(CAST(count(*) FILTER (event_type = 'click' AND ad_type = 'stock-trading') AS DOUBLE) / nullif(count(*) FILTER (event_type = 'view' AND ad_type = 'stock-trading'), 0), 4) AS stock_ctr
  FROM good GROUP BY user_id)"""


@workload("hist_visits_ctr", f"{VISITS_SQL} SELECT news_visits_per_day, stock_ctr, count(*) AS users FROM u GROUP BY ALL")
def hist_visits_ctr(spark: SparkSession, sf_dir: str) -> DataFrame:
    return visits_and_ctr(stores.behaviour(spark, sf_dir)).frame()


@workload("hist_corr", f"{VISITS_SQL} SELECT round(corr(news_visits_per_day, stock_ctr), 6) AS r FROM u")
def hist_corr(spark, sf_dir):
    r = analytics.weighted_corr(hist_visits_ctr(spark, sf_dir), "news_visits_per_day", "stock_ctr", "users")
    return r.select(F.round("r", 6).alias("r"))


def reach(s: Store, *countries: str) -> Query:
    """How many users saw an advertiser's ads how often."""
    q = query(s).over("impressions")
    q = q.where(Pred("country", "in", countries)) if countries else q
    return q.let(seen=nested_count("impressions", advertiser_id=outer("advertiser_id"))).select(advertiser_id="advertiser_id", frequency="seen").measure(users=count_distinct("user_id"))


def reach_sql(where: str = "true") -> str:
    return f"{WITH} SELECT advertiser_id, frequency, count(*) AS users FROM (SELECT user_id, advertiser_id, count(*) AS frequency FROM good WHERE event_type = 'view' AND {where} GROUP BY ALL) GROUP BY ALL"


IN_COUNTRIES = f"country IN {COUNTRIES}"


@workload("reach_by_frequency", reach_sql(IN_COUNTRIES))
def reach_by_frequency(spark, sf_dir):
    return reach(stores.behaviour(spark, sf_dir), *COUNTRIES).frame()


@workload("reach_by_frequency_a", """SELECT advertiser_id, frequency, count(*) AS users FROM (
  SELECT o_custkey, CAST(o_orderkey % 10 AS INTEGER) AS advertiser_id, count(*) AS frequency FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
  WHERE n_name = 'NATION_1' GROUP BY ALL) GROUP BY ALL""")  # fmt: skip
def reach_by_frequency_a(spark, sf_dir):
    return reach(stores.commerce(spark, sf_dir), "NATION_1").frame()


for _name in ("nested_loop", "cached_loop", "hash_join", "group_join"):

    @workload(f"dep_{_name}", reach_sql())
    def _dependent(spark, sf_dir, strategy=_name):
        return reach(stores.behaviour(spark, sf_dir)).frame(strategy)


@workload("query_counts", f"""{WITH}, v AS (SELECT * FROM good WHERE event_type = 'view'),
  u AS (SELECT user_id, any_value(country) IN {COUNTRIES} AS low, count(*) FILTER (event_type = 'view') AS n, count(*) FILTER (event_type = 'view' AND channel = 'mobile') AS p,
    count(DISTINCT advertiser_id) FILTER (event_type = 'view' AND channel = 'mobile') AS d FROM good GROUP BY 1),
  t AS (SELECT count(*) AS a, count(*) FILTER (low) AS b, sum(n) FILTER (low) AS c, sum(n) AS e, sum(p) FILTER (low) AS f, sum(p * n) FILTER (low) AS g, sum(d * n + p) FILTER (low) AS h, sum(p + n) FILTER (low) AS i FROM u)
  SELECT unnest(['profiles read', 'profiles left', 'rows opened', 'rows opened eagerly', 'rows left', 'list functions once a profile', 'dependent, nested_loop', 'dependent, cached_loop', 'dependent, hash_join']) AS step,
    CAST(unnest([a, b, coalesce(c, 0), e, coalesce(f, 0), 0, coalesce(g, 0), coalesce(h, 0), coalesce(i, 0)]) AS BIGINT) AS rows FROM t""")  # fmt: skip
def query_counts(spark, sf_dir):
    """What reach by frequency on one channel costs in rows, and would by other strategies."""
    return explain_counts(reach(stores.behaviour(spark, sf_dir), *COUNTRIES).where(Pred("impressions.channel", "=", "mobile")))


@workload("dep_functions", f"""{WITH}, g AS (SELECT * FROM good WHERE ts >= TIMESTAMP '2024-01-03' AND ts < TIMESTAMP '2024-01-26') SELECT c.event_id,
    (SELECT count(*) FROM g x WHERE x.event_type = 'view' AND x.user_id = c.user_id AND x.advertiser_id = c.advertiser_id AND x.channel = 'mobile') AS n_views,
    (SELECT round(sum(x.value), 4) FROM g x WHERE x.event_type IN ('purchase', 'signup') AND x.user_id = c.user_id AND x.advertiser_id = c.advertiser_id AND x.channel = c.channel) AS spent,
    (SELECT min(x.ts) FROM g x WHERE x.event_type = 'view' AND x.user_id = c.user_id AND x.advertiser_id = c.advertiser_id) AS first_view,
    (SELECT count(*) > 0 FROM g x WHERE x.event_type = 'signup' AND x.user_id = c.user_id AND x.advertiser_id = c.advertiser_id) AS signed_up
  FROM g c WHERE c.event_type = 'click' AND c.ad_type <> 'autos'""")  # fmt: skip
def dep_functions(spark, sf_dir, strategy="hash_join"):
    """Functions of every kind over other tables, with conditions and dates, of one parameter and of two."""
    own = {"advertiser_id": outer("advertiser_id")}
    q = query(stores.behaviour(spark, sf_dir)).over("clicks").dates("2024-01-03", "2024-01-25").where(Pred("clicks.ad_type", "in", ["stock-trading", "travel", "retail"]))
    q = q.let(n_views=nested_count("impressions", channel="mobile", **own), spent=nested_sum("actions", "revenue", channel=outer("channel"), **own))
    q = q.let(first_view=nested_min("impressions", "ts", **own), signed_up=nested_has("actions", kind="signup", **own))
    out = q.select(event_id="event_id", **{n: n for n in ("n_views", "spent", "first_view", "signed_up")}).frame(strategy)
    return out.withColumn("spent", F.round("spent", 4))


@workload("nested_join", f"""{WITH}, v AS (SELECT * FROM good WHERE event_type = 'view'),
  j AS (SELECT c.channel, arg_max(v.channel, (v.ts, v.event_id)) AS seen_on FROM (SELECT * FROM good WHERE event_type = 'click') c
    LEFT JOIN v ON v.user_id = c.user_id AND v.advertiser_id = c.advertiser_id AND v.ts < c.ts GROUP BY c.event_id, c.channel)
  SELECT channel, seen_on, count(*) AS n FROM j GROUP BY ALL""")  # fmt: skip
def nested_join(spark, sf_dir):
    """Clicks with the channel of the impression that they came from: a join inside the profile."""
    q = query(stores.behaviour(spark, sf_dir)).over("clicks").let(seen=nested_first("impressions", "channel", event_id=outer("impression_id")))
    return q.select(channel="channel", seen_on="seen").measure(n=count()).frame()


@workload("outer_unnest", f"""{WITH}, u AS (SELECT user_id, count(*) FILTER (event_type = 'view' AND channel = 'mobile') AS frequency FROM good GROUP BY 1)
  SELECT frequency, count(*) AS users FROM u GROUP BY 1""")  # fmt: skip
def outer_unnest(spark, sf_dir):
    """Users by how many ads they saw on mobile, those who saw none too."""
    q = query(stores.behaviour(spark, sf_dir)).over("impressions").where(Pred("impressions.channel", "=", "mobile")).keep_empty()
    per_user = q.select(user_id="user_id").measure(frequency=count("event_id")).frame()
    return per_user.groupBy("frequency").agg(F.count("*").alias("users"))


@workload("dep_cost", f"""{WITH}, u AS (SELECT user_id, count(*) AS p, count(DISTINCT advertiser_id) AS d FROM good WHERE event_type = 'view' GROUP BY user_id)
  SELECT 'nested_loop' AS strategy, CAST(sum(p * p) AS BIGINT) AS cost FROM u UNION ALL SELECT 'cached_loop', CAST(sum(d * p + p) AS BIGINT) FROM u UNION ALL SELECT 'hash_join', CAST(sum(2 * p) AS BIGINT) FROM u""")  # fmt: skip
def dep_cost(spark, sf_dir):
    return metrics.dependent_cost(stores.behaviour(spark, sf_dir).frame({"impressions.advertiser_id"}), "impressions", "advertiser_id")


@workload("reach_relational", reach_sql(IN_COUNTRIES))
def reach_relational(spark, sf_dir):
    """The same as reach_by_frequency on flat tables."""
    return baselines.relational_reach(tables.good_events(spark, sf_dir, located=False), tables.geography(spark, sf_dir), list(COUNTRIES))


@workload("cross_profile_count", f"""{WITH} SELECT v.event_id, v.campaign_id, c.everyone FROM good v JOIN (SELECT campaign_id, count(*) AS everyone FROM good
  WHERE event_type = 'view' GROUP BY 1) c USING (campaign_id) WHERE v.event_type = 'view'""")  # fmt: skip
def cross_profile_count(spark, sf_dir):
    flat = store.flatten(stores.behaviour(spark, sf_dir).frame({"impressions.campaign_id", "impressions.event_id"}), "impressions", ["user_id"])
    return baselines.cross_profile_count(flat, "campaign_id").select("event_id", "campaign_id", "everyone")


@workload("provider_reach", """SELECT l_suppkey AS provider_id, count(DISTINCT o_custkey) AS users, round(sum(l_extendedprice / o_totalprice), 4) AS credit
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1""")  # fmt: skip
def provider_reach(spark, sf_dir):
    q = query(stores.commerce(spark, sf_dir)).over("impressions.attributions").select(provider_id="provider_id").measure(users=count_distinct("user_id"), credit=Measure("sum", "credit"))
    return q.frame().withColumn("credit", F.round("credit", 4))


def per_user(spark, sf_dir, name, fn):
    s = stores.behaviour(spark, sf_dir)
    return s.frame(fn.leaves).select("user_id", compile_list(fn).alias(name))


@workload("list_count", f"{WITH} SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks FROM good GROUP BY 1")
def list_count(spark, sf_dir):
    return per_user(spark, sf_dir, "clicks", nested_count("clicks"))


@workload("list_sum", f"{WITH} SELECT user_id, round(sum(value) FILTER (event_type = 'purchase'), 4) AS revenue FROM good GROUP BY 1")
def list_sum(spark, sf_dir):
    return per_user(spark, sf_dir, "revenue", nested_sum("actions", "revenue", kind="purchase")).withColumn("revenue", F.round("revenue", 4))


@workload("list_min", f"{WITH} SELECT user_id, min(ts) FILTER (event_type = 'click') AS first_click FROM good GROUP BY 1")
def list_min(spark, sf_dir):
    return per_user(spark, sf_dir, "first_click", nested_min("clicks", "ts"))


@workload("list_max", f"{WITH} SELECT user_id, max(value) FILTER (event_type = 'view' AND channel = 'mobile') AS top FROM good GROUP BY 1")
def list_max(spark, sf_dir):
    return per_user(spark, sf_dir, "top", nested_max("impressions", "value", channel="mobile"))


@workload("list_has", f"{WITH} SELECT user_id, count(*) FILTER (event_type = 'signup') > 0 AS signed_up FROM good GROUP BY 1")
def list_has(spark, sf_dir):
    return per_user(spark, sf_dir, "signed_up", nested_has("actions", kind="signup"))


@workload("list_alternatives", f"""{WITH} SELECT user_id, count(*) FILTER (event_type = 'view' AND channel IN ('mobile', 'social') AND ad_type = 'autos') AS n FROM good
  GROUP BY 1""")  # fmt: skip
def list_alternatives(spark, sf_dir):
    return per_user(spark, sf_dir, "n", nested_count("impressions", channel=["mobile", "social"], ad_type="autos"))


UNNEST_SQL = f"{WITH} SELECT advertiser_id, count(*) AS n FROM good WHERE event_type = 'view' AND {IN_COUNTRIES} AND channel = 'mobile' GROUP BY 1"


def narrowed(s: Store) -> Query:
    return query(s).over("impressions").where(Pred("country", "in", COUNTRIES), Pred("impressions.channel", "=", "mobile")).select(advertiser_id="advertiser_id").measure(n=count())


@workload("lazy_unnest", UNNEST_SQL)
def lazy_unnest(spark, sf_dir):
    return narrowed(stores.behaviour(spark, sf_dir)).frame()


@workload("eager_unnest", UNNEST_SQL)
def eager_unnest(spark, sf_dir):
    return narrowed(stores.behaviour(spark, sf_dir)).frame(mode="eager")


def three_queries(s: Store) -> dict[str, Query]:
    by_segment = query(s).let(clicks_n=nested_count("clicks"), views_n=nested_count("impressions")).select(segment="segment").measure(ctr=ratio("clicks_n", "views_n"))
    return {"visits": visits_and_ctr(s), "reach": reach(s, *COUNTRIES), "ctr": by_segment}


BATCH_SQL = f"""{VISITS_SQL}, r AS (SELECT user_id, advertiser_id, count(*) AS f FROM good WHERE event_type = 'view' AND {IN_COUNTRIES} GROUP BY ALL)
  SELECT 'visits' AS query_id, CAST(news_visits_per_day AS VARCHAR) AS d1, CAST(stock_ctr AS VARCHAR) AS d2, CAST(count(*) AS DOUBLE) AS m1 FROM u GROUP BY ALL
  UNION ALL SELECT 'reach', CAST(advertiser_id AS VARCHAR), CAST(f AS VARCHAR), CAST(count(*) AS DOUBLE) FROM r GROUP BY ALL
  UNION ALL SELECT 'ctr', segment, NULL, round(CAST(count(*) FILTER (event_type = 'click') AS DOUBLE) / count(*) FILTER (event_type = 'view'), 6) FROM good JOIN geo USING (user_id) GROUP BY segment"""


@workload("multi_query_batch", BATCH_SQL)
def multi_query_batch(spark, sf_dir):
    return batch.run(three_queries(stores.behaviour(spark, sf_dir))).withColumn("m1", F.round("m1", 6))


@workload("multi_query_separate", BATCH_SQL)
def multi_query_separate(spark, sf_dir):
    return batch.run(three_queries(stores.behaviour(spark, sf_dir)), shared=False).withColumn("m1", F.round("m1", 6))


def wide_queries(s: Store) -> dict[str, Query]:
    """One two levels down, one of profiles; several dimensions and measures."""
    credit = query(s).over("impressions.attributions").where(Pred("impressions.channel", "in", ["mobile", "search"])).dates("2024-01-03", "2024-01-25")
    credit = credit.select(provider="provider_id", channel="channel", country="country")
    profiles = query(s).let(views_n=nested_count("impressions"), spent=nested_sum("actions", "revenue")).select(segment="segment")
    return {
        "credit": credit.measure(n=count(), credit=Measure("sum", "credit"), users=count_distinct("user_id")),
        "profiles": profiles.measure(users=count(), views=Measure("max", "views_n"), spent=Measure("avg", "spent")),
    }


WIDE_SQL = f"""{WITH}, u AS (SELECT user_id, count(*) FILTER (event_type = 'view') AS views_n, sum(value) FILTER (event_type IN ('purchase', 'signup')) AS spent FROM good GROUP BY 1),
  a AS (SELECT *, unnest(CASE WHEN k % 2 = 0 THEN [{{{{p: k % 10, c: 0.75}}}}, {{{{p: (k + 1) % 10, c: 0.25}}}}] ELSE [{{{{p: k % 10, c: 1.0}}}}] END) AS x FROM good
    WHERE event_type = 'view' AND channel IN ('mobile', 'search') AND ts >= TIMESTAMP '2024-01-03' AND ts < TIMESTAMP '2024-01-26')
  SELECT 'credit' AS query_id, CAST(x.p AS VARCHAR) AS d1, channel AS d2, country AS d3, CAST(count(*) AS DOUBLE) AS m1, round(CAST(sum(x.c) AS DOUBLE), 4) AS m2, CAST(count(DISTINCT user_id) AS DOUBLE) AS m3 FROM a GROUP BY ALL
  UNION ALL SELECT 'profiles', segment, NULL, NULL, count(*), max(views_n), round(avg(spent), 4) FROM u JOIN geo USING (user_id) GROUP BY segment""".replace("{{", "{").replace("}}", "}")


@workload("multi_query_wide", WIDE_SQL)
def multi_query_wide(spark, sf_dir, shared=True):
    out = batch.run(wide_queries(stores.behaviour(spark, sf_dir)), shared)
    return out.select(*(F.round(c, 4).alias(c) if c.startswith("m") else c for c in out.columns))


CONJUNCTS = [Pred("o_orderpriority", "rlike", "^[12]"), Pred("l_quantity", ">=", 25.0), Pred("l_returnflag", "=", "R")]
ORDER_SQL = "FROM lineitem JOIN orders ON l_orderkey = o_orderkey"


@workload("predicate_order", f"""SELECT count(*) AS rows, round(sum(l_extendedprice), 2) AS revenue {ORDER_SQL}
  WHERE regexp_matches(o_orderpriority, '^[12]') AND l_quantity >= 25 AND l_returnflag = 'R'""")  # fmt: skip
def predicate_order(spark, sf_dir):
    df = tables.table(spark, sf_dir, "lineitem").join(tables.table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    for p in reorder(CONJUNCTS, [0.4, 0.5, 0.33]):
        df = df.where(p.on(F.col(p.leaf)))
    return df.agg(F.count("*").alias("rows"), F.round(F.sum("l_extendedprice"), 2).alias("revenue"))


@workload("predicate_order_sampled", f"""{WITH} SELECT advertiser_id, count(*) AS n FROM good WHERE event_type = 'view' AND regexp_matches(url, '[aeiou]') AND channel = 'mobile'
  AND {IN_COUNTRIES} GROUP BY 1""")  # fmt: skip
def predicate_order_sampled(spark, sf_dir):
    """Conditions in the order that a sample of profiles suggests, each at the level where it can first be tested."""
    q = query(stores.behaviour(spark, sf_dir)).over("impressions").select(advertiser_id="advertiser_id").measure(n=count())
    q = q.where(Pred("impressions.url", "rlike", "[aeiou]"), Pred("impressions.channel", "=", "mobile"), Pred("country", "in", COUNTRIES))
    return q.tuned(0.5).frame()


@workload("predicate_evals", f"""WITH t AS (SELECT regexp_matches(o_orderpriority, '^[12]') AS a, l_quantity >= 25 AS b, l_returnflag = 'R' AS c {ORDER_SQL})
  SELECT 'written' AS kind, unnest([0, 1, 2]) AS position, unnest([count(*), count(*) FILTER (a), count(*) FILTER (a AND b)]) AS evaluated FROM t
  UNION ALL SELECT 'reordered', unnest([0, 1, 2]), unnest([count(*), count(*) FILTER (c), count(*) FILTER (c AND b)]) FROM t""")  # fmt: skip
def predicate_evals(spark, sf_dir):
    """Rows that reach each conjunct, as written and in the cheaper order."""
    from audience.functions.predicates import evaluations

    df = tables.table(spark, sf_dir, "lineitem").join(tables.table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    runs = {"written": CONJUNCTS, "reordered": reorder(CONJUNCTS, [0.4, 0.5, 0.33])}
    parts = [evaluations(df, [p.on(F.col(p.leaf)) for p in ps]).withColumn("kind", F.lit(k)) for k, ps in runs.items()]
    return parts[0].unionByName(parts[1])


AGG_DIMS = ["advertiser_id", "campaign_id", "country", "day"]
METRICS = {
    "impressions": views.Metric("impressions", "count"), "clicks": views.Metric("clicks", "count"), "actions": views.Metric("actions", "count"),
    "revenue": views.Metric("actions", "sum", "revenue"), "paid": views.Metric("actions", "values", "revenue"),
    "top_value": views.Metric("impressions", "max", "value"), "low_value": views.Metric("impressions", "min", "value"),
    "viewers": views.Metric("impressions", "approx_distinct", "user_id"),
}


def kinds() -> dict:
    """Which events are rows of which nested table."""
    kind = F.col("event_type")
    return {"impressions": kind == "view", "clicks": kind == "click", "actions": kind.isin("purchase", "signup")}


_views: dict[tuple, object] = {}


def view(spark, sf_dir, name, make):
    """A view, built once a session."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _views:
        _views[key] = make()
    return _views[key]


def by_day(spark, sf_dir) -> views.AggregateView:
    def make():
        rows = tables.good_events(spark, sf_dir).withColumns({"day": F.to_date("ts"), "revenue": F.col("value")})
        last = F.lit("2024-01-30").cast("date")
        made = views.build_aggregate(rows.where(F.col("day") < last), AGG_DIMS, METRICS, kinds(), stores.behaviour(spark, sf_dir))
        for _ in range(2):  # the day's delta, and once more as after a failure
            views.refresh(made, rows.where(F.col("day") >= last), kinds())
        return made

    return view(spark, sf_dir, "by_day", make)


def through(q: Query, *catalog) -> DataFrame:
    """The answer from a view of the catalog; a query that none of them matches is a mistake here."""
    chosen = views.choose(q, list(catalog))
    if chosen is None:
        raise ValueError("no view matches")
    return chosen.rewrite(q)


COUNTS_SQL = "count(*) FILTER (event_type = 'view') AS impressions, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (event_type IN ('purchase', 'signup')) AS actions"


@workload("view_agg", f"{WITH} SELECT advertiser_id, campaign_id, country, CAST(ts AS DATE) AS day, {COUNTS_SQL} FROM good GROUP BY ALL")
def view_agg(spark, sf_dir):
    return by_day(spark, sf_dir).store.frame().select(*AGG_DIMS, "impressions", "clicks", "actions")


@workload("view_agg_rollup", f"{WITH} SELECT advertiser_id, country, {COUNTS_SQL} FROM good GROUP BY ALL")
def view_agg_rollup(spark, sf_dir):
    return by_day(spark, sf_dir).rollup("advertiser_id", "country").select("advertiser_id", "country", "impressions", "clicks", "actions")


@workload("view_agg_dates", f"""{WITH} SELECT advertiser_id, CAST(ts AS DATE) AS day, count(*) AS n, max(value) AS top FROM good
  WHERE event_type = 'view' AND ts >= TIMESTAMP '2024-01-05' AND ts < TIMESTAMP '2024-01-13' GROUP BY ALL""")  # fmt: skip
def view_agg_dates(spark, sf_dir):
    """Days of the query become a range of the view's day."""
    q = query(stores.behaviour(spark, sf_dir)).over("impressions").dates("2024-01-05", "2024-01-12")
    q = q.select(advertiser_id="advertiser_id", day=DAY).measure(n=count(), top=Measure("max", "value"))
    return through(q, by_day(spark, sf_dir))


@workload("view_agg_having", f"""{WITH} SELECT campaign_id, count(*) AS n, round(avg(value), 4) AS mean FROM good
  WHERE event_type IN ('purchase', 'signup') AND country IN {COUNTRIES} GROUP BY ALL HAVING count(*) > 1 ORDER BY n, campaign_id LIMIT 6""")  # fmt: skip
def view_agg_having(spark, sf_dir):
    """An average from a sum and a count; groups are selected, ordered and cut after the view's have been put together."""
    q = query(stores.behaviour(spark, sf_dir)).over("actions").where(Pred("country", "in", COUNTRIES)).select(campaign_id="campaign_id")
    q = q.measure(n=count(), mean=Measure("avg", "revenue")).having("n > 1").order_by("n", "campaign_id").limit(6)
    return through(q, by_day(spark, sf_dir)).withColumn("mean", F.round("mean", 4))


@workload("view_agg_distinct", f"{WITH} SELECT country, true AS near FROM good WHERE event_type = 'view' GROUP BY 1")
def view_agg_distinct(spark, sf_dir):
    """Users by country from a union of sketches, against the exact number."""
    s = stores.behaviour(spark, sf_dir)
    q = query(s).over("impressions").select(country="country")
    near = through(q.measure(users=Measure("approx_distinct", "user_id")), by_day(spark, sf_dir))
    exact = q.measure(exact=count_distinct("user_id")).frame()
    return near.join(exact, "country").select("country", (F.abs(F.col("users") / F.col("exact") - 1) < 0.1).alias("near"))


FINE = {"country", "impressions.advertiser_id"}


def fine(spark, sf_dir):
    return view(spark, sf_dir, "fine", lambda: views.build_vertical(stores.behaviour(spark, sf_dir), leaves=FINE, name="fine"))


def coarse(spark, sf_dir):
    return view(spark, sf_dir, "coarse", lambda: views.build_vertical(stores.behaviour(spark, sf_dir), tables=["country", "impressions"], name="coarse"))


def deep(spark, sf_dir):
    return view(spark, sf_dir, "deep", lambda: views.build_deep(stores.behaviour(spark, sf_dir), "advertiser_id"))


def shallow(spark, sf_dir):
    return view(spark, sf_dir, "shallow", lambda: views.build_shallow(stores.commerce(spark, sf_dir)))


def combined(spark, sf_dir):
    return view(spark, sf_dir, "combined", lambda: views.build_combined(stores.behaviour(spark, sf_dir), {*FINE, "impressions.ts"}, "advertiser_id"))


@workload("view_vertical_fine", reach_sql(IN_COUNTRIES))
def view_vertical_fine(spark, sf_dir):
    return fine(spark, sf_dir).rewrite(reach(stores.behaviour(spark, sf_dir), *COUNTRIES))


@workload("view_vertical_coarse", reach_sql(IN_COUNTRIES))
def view_vertical_coarse(spark, sf_dir):
    return coarse(spark, sf_dir).rewrite(reach(stores.behaviour(spark, sf_dir), *COUNTRIES))


def one_advertiser(s: Store) -> Query:
    return reach(s, *COUNTRIES).where(Pred("impressions.advertiser_id", "=", 3))


@workload("view_deep", reach_sql(f"{IN_COUNTRIES} AND advertiser_id = 3"))
def view_deep(spark, sf_dir):
    return deep(spark, sf_dir).rewrite(one_advertiser(stores.behaviour(spark, sf_dir)))


@workload("view_combined", reach_sql(f"{IN_COUNTRIES} AND advertiser_id = 3"))
def view_combined(spark, sf_dir):
    return combined(spark, sf_dir).rewrite(one_advertiser(stores.behaviour(spark, sf_dir)))


LISTS_SQL = f"""{WITH}, u AS (SELECT user_id, count(*) AS n, count(*) FILTER (event_type = 'click') AS all_clicks, count(*) FILTER (event_type = 'click' AND advertiser_id = 3) AS clicks,
    count(*) FILTER (event_type = 'view' AND advertiser_id = 3) AS views FROM good GROUP BY 1)
  SELECT {{}} AS clicks, sum(views)::BIGINT AS views, count(*) AS users FROM u WHERE views > 0 GROUP BY 1"""


def clickers(s: Store, **only) -> Query:
    """Impressions of one advertiser by how many clicks their users made (on it, or on all)."""
    q = query(s).over("impressions").where(Pred("impressions.advertiser_id", "=", 3)).let(c=nested_count("clicks", **only))
    return q.select(clicks="c").measure(views=count(), users=count_distinct("user_id"))


@workload("view_deep_lists", LISTS_SQL.format("clicks"))
def view_deep_lists(spark, sf_dir):
    """A list function that asks for the part's own advertiser."""
    return through(clickers(stores.behaviour(spark, sf_dir), advertiser_id=3), deep(spark, sf_dir))


@workload("view_deep_refused", LISTS_SQL.format("all_clicks"))
def view_deep_refused(spark, sf_dir):
    """A list function over all advertisers: no part has what it counts, so the full store answers."""
    return views.answer(clickers(stores.behaviour(spark, sf_dir)), [deep(spark, sf_dir)])


@workload("view_combined_dates", f"""{WITH} SELECT advertiser_id, frequency, count(*) AS users FROM (SELECT user_id, advertiser_id, count(*) AS frequency FROM good
  WHERE event_type = 'view' AND {IN_COUNTRIES} AND advertiser_id = 3 AND ts >= TIMESTAMP '2024-01-01' AND ts < TIMESTAMP '2024-01-13' GROUP BY ALL) GROUP BY ALL""")  # fmt: skip
def view_combined_dates(spark, sf_dir):
    """One folder of the advertiser, and of these the ones whose life spans meet the dates."""
    return through(one_advertiser(stores.behaviour(spark, sf_dir)).dates("2024-01-01", "2024-01-12"), combined(spark, sf_dir))


@workload("view_shallow_dates", """SELECT CAST(o_orderkey % 10 AS INTEGER) AS advertiser_id, count(*) AS n, count(DISTINCT o_custkey) AS users FROM orders
  WHERE o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1996-04-01' AND o_custkey IN (SELECT c_custkey FROM customer) GROUP BY 1""")  # fmt: skip
def view_shallow_dates(spark, sf_dir):
    q = query(stores.commerce(spark, sf_dir)).over("impressions").dates("1996-01-01", "1996-03-31").select(advertiser_id="advertiser_id")
    return through(q.measure(n=count(), users=count_distinct("user_id")), shallow(spark, sf_dir))


def advised(spark, sf_dir, coarse=False) -> list[views.VerticalView]:
    s = stores.behaviour(spark, sf_dir)
    asked = [(reach(s, *COUNTRIES), 10.0), (reach(s), 5.0), (visits_and_ctr(s), 1.0), (clickers(s), 1.0)]
    return view(spark, sf_dir, f"advised {coarse}", lambda: views.advised(s, asked, 0.4, coarse))


@workload("view_advised", reach_sql(IN_COUNTRIES))
def view_advised(spark, sf_dir):
    """Through what the advisor built for four queries within two fifths of the store's bytes."""
    return through(reach(stores.behaviour(spark, sf_dir), *COUNTRIES), *advised(spark, sf_dir))


@workload("view_cached", reach_sql(IN_COUNTRIES))
def view_cached(spark, sf_dir):
    """Asked twice: the second answer is the one that was kept."""
    cache = views.ResultCache(spark)
    cache.get(reach(stores.behaviour(spark, sf_dir), *COUNTRIES))
    return cache.get(reach(stores.behaviour(spark, sf_dir), *COUNTRIES))


LIFESPAN_SQL = "SELECT o_custkey AS user_id FROM orders GROUP BY 1 HAVING min(o_orderdate) < TIMESTAMP '1996-04-01' AND max(o_orderdate) >= TIMESTAMP '1996-01-01'"


@workload("view_lifespan", LIFESPAN_SQL)
def view_lifespan(spark, sf_dir):
    return shallow(spark, sf_dir).prune("1996-01-01", "1996-03-31").select("user_id")


@workload("view_lifespan_clusters", LIFESPAN_SQL)
def view_lifespan_clusters(spark, sf_dir):
    made = view(spark, sf_dir, "clusters", lambda: views.build_shallow(stores.commerce(spark, sf_dir), "clusters", "kmeans", leaves={"country"}))
    return made.prune("1996-01-01", "1996-03-31").select("user_id")


@workload("view_match_log", """SELECT * FROM (VALUES ('totals by advertiser and country', 'by_day'), ('reach', 'fine'), ('reach of one advertiser', 'combined'),
  ('visits', 'none')) t(query, view)""")  # fmt: skip
def view_match_log(spark, sf_dir):
    s = stores.behaviour(spark, sf_dir)
    catalog = [f(spark, sf_dir) for f in (by_day, fine, coarse, deep, combined)]
    totals = query(s).over("impressions").select(advertiser_id="advertiser_id", country="country").measure(impressions=count())
    asked = {"totals by advertiser and country": totals, "reach": reach(s, *COUNTRIES), "reach of one advertiser": one_advertiser(s), "visits": visits_and_ctr(s)}
    chosen = {name: views.choose(q, catalog) for name, q in asked.items()}
    return spark.createDataFrame([(name, v.name if v else "none") for name, v in chosen.items()], "query string, view string")


def split_stores(spark, sf_dir, shards=8) -> list[Store]:
    """Two bucketed stores, built once a session: all events before the last day, and that day."""

    def make():
        users, good = tables.geography(spark, sf_dir), tables.good_events(spark, sf_dir)
        cut = F.col("ts") < F.lit("2024-01-30").cast("timestamp_ntz")
        return [Store.of(store.build_profiles(users, stores.behaviour_entities(spark, sf_dir, good.where(c))), shards=shards) for c in (cut, ~cut)]

    return view(spark, sf_dir, f"split {shards}", make)


@workload("profile_merge", f"{WITH} SELECT user_id, {COUNTS_SQL} FROM good GROUP BY 1")
def profile_merge(spark, sf_dir):
    a, b = split_stores(spark, sf_dir)
    store.check_compatible(a, b)
    merged = store.merge(a.frame(), b.frame())
    return merged.select("user_id", *(F.size(n).cast("bigint").alias(n) for n in ("impressions", "clicks", "actions")))


@workload("profile_merge_by_group", f"{WITH} SELECT user_id, {COUNTS_SQL} FROM good GROUP BY 1")
def profile_merge_by_group(spark, sf_dir):
    a, b = split_stores(spark, sf_dir)
    merged = store.merge_by_group(a.frame(), b.frame())
    return merged.select("user_id", *(F.size(n).cast("bigint").alias(n) for n in ("impressions", "clicks", "actions")))


@workload("profile_roundtrip", f"{WITH} SELECT user_id, event_id, campaign_id, channel, url, ts, value FROM good WHERE event_type = 'view'")
def profile_roundtrip(spark, sf_dir):
    flat = store.flatten(stores.behaviour(spark, sf_dir).frame(), "impressions", ["user_id"])
    return flat.select("user_id", "event_id", "campaign_id", "channel", "url", "ts", "value")


@workload("header_payload", """WITH r AS (SELECT o_custkey AS u, o_orderdate AS t, o_orderkey AS k, count(l_orderkey) AS n FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY ALL),
  u AS (SELECT u, sum(n) AS n FROM r GROUP BY u)
  SELECT CAST(u % 4 AS INTEGER) AS shard, 1 AS level, row_number() OVER (PARTITION BY u % 4 ORDER BY u) - 1 AS idx,
         CAST(coalesce(sum(n) OVER (PARTITION BY u % 4 ORDER BY u ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS start, CAST(n AS BIGINT) AS cnt FROM u
  UNION ALL SELECT CAST(u % 4 AS INTEGER), 2, row_number() OVER (PARTITION BY u % 4 ORDER BY u, t, k) - 1,
         CAST(coalesce(sum(n) OVER (PARTITION BY u % 4 ORDER BY u, t, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT), CAST(n AS BIGINT) FROM r""")  # fmt: skip
def header_payload(spark, sf_dir):
    return codec.sub_headers(stores.commerce(spark, sf_dir).frame({"impressions.attributions.provider_id"}), "impressions", "attributions", 4)


@workload("codec_roundtrip", """SELECT o_custkey AS user_id, count(l_orderkey) AS n, CAST(coalesce(sum(l_suppkey), 0) AS BIGINT) AS total FROM orders
  LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1""")  # fmt: skip
def codec_roundtrip(spark, sf_dir):
    """Encoded to header and payload, decoded, and summed by user."""
    s = stores.commerce(spark, sf_dir).frame({"impressions.attributions.provider_id"})
    back = codec.decode(codec.encode(s, "impressions", "attributions", "provider_id", 4))
    values = F.flatten("lists")
    return back.select("user_id", F.size(values).cast("bigint").alias("n"), F.aggregate(values, F.lit(0).cast("bigint"), lambda a, x: a + x).alias("total"))


@workload("shard_balance", f"{WITH} SELECT CAST(user_id % 8 AS INTEGER) AS shard, count(DISTINCT user_id) AS users FROM good GROUP BY 1")
def shard_balance(spark, sf_dir):
    return stores.behaviour(spark, sf_dir).frame(set()).groupBy(store.shard_of(F.col("user_id"), 8).alias("shard")).agg(F.count("*").alias("users"))


@workload("compression_ratio")
def compression_ratio(spark, sf_dir):
    """Bytes of each leaf of the store, before and after encoding and compression."""
    return metrics.compression(stores.behaviour(spark, sf_dir))


MEASURED = {"actions": nested_count("actions"), "clicks": nested_count("clicks"), "revenue": nested_sum("actions", "revenue"), "views": nested_count("impressions")}


@workload("behaviour_corr", f"""{WITH}, u AS (SELECT user_id, count(*) FILTER (event_type IN ('purchase', 'signup')) AS actions, count(*) FILTER (event_type = 'click') AS clicks,
    sum(value) FILTER (event_type IN ('purchase', 'signup')) AS revenue, count(*) FILTER (event_type = 'view') AS views FROM good GROUP BY 1)
  SELECT 'actions' AS x, 'clicks' AS y, round(corr(actions, clicks), 6) AS r FROM u UNION ALL SELECT 'actions', 'revenue', round(corr(actions, revenue), 6) FROM u
  UNION ALL SELECT 'actions', 'views', round(corr(actions, views), 6) FROM u UNION ALL SELECT 'clicks', 'revenue', round(corr(clicks, revenue), 6) FROM u
  UNION ALL SELECT 'clicks', 'views', round(corr(clicks, views), 6) FROM u UNION ALL SELECT 'revenue', 'views', round(corr(revenue, views), 6) FROM u""")  # fmt: skip
def behaviour_corr(spark, sf_dir):
    return analytics.behaviour_corr(stores.behaviour(spark, sf_dir).frame(), MEASURED).withColumn("r", F.round("r", 6))


@workload("xchannel_cube", f"""{WITH} SELECT channel, country, {COUNTS_SQL}, round(CAST(count(*) FILTER (event_type = 'click') AS DOUBLE) / nullif(count(*) FILTER (event_type = 'view'), 0), 6) AS ctr
  FROM good GROUP BY CUBE (channel, country)""")  # fmt: skip
def xchannel_cube(spark, sf_dir):
    out = analytics.cross_channel(tables.good_events(spark, sf_dir), ["channel", "country"])
    return out.select("channel", "country", "impressions", "clicks", "actions", F.round("ctr", 6).alias("ctr"))


@workload("xchannel_manual", f"""{WITH} SELECT channel, count(*) FILTER (event_type = 'view') AS impressions, count(*) FILTER (event_type = 'click') AS clicks FROM good
  GROUP BY 1""")  # fmt: skip
def xchannel_manual(spark, sf_dir):
    """A scan a channel: the way of reporting that a shared store replaces."""
    return baselines.per_channel_report(tables.good_events(spark, sf_dir, located=False), list(tables.CHANNELS))


@workload("channel_mix", f"""{WITH} SELECT user_id, count(*) FILTER (channel = 'mobile') AS mobile, string_agg(channel, '>' ORDER BY ts, event_id) AS sequence FROM good WHERE event_type = 'view' GROUP BY 1""")
def channel_mix(spark, sf_dir):
    out = analytics.channel_mix(stores.behaviour(spark, sf_dir).frame({"impressions.channel"})).where("sequence <> ''")
    return out.select("user_id", F.coalesce(F.try_element_at("mix", F.lit("mobile")), F.lit(0)).cast("bigint").alias("mobile"), "sequence")


@workload("campaign_measures", f"""{WITH} SELECT campaign_id, count(*) FILTER (event_type = 'view') AS views, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (event_type IN ('purchase', 'signup')) AS actions,
    round(coalesce(sum(value) FILTER (event_type IN ('purchase', 'signup')), 0), 4) AS revenue, round(CAST(count(*) FILTER (event_type = 'click') AS DOUBLE) / nullif(count(*) FILTER (event_type = 'view'), 0), 6) AS ctr
  FROM good GROUP BY 1""")  # fmt: skip
def campaign_measures(spark, sf_dir):
    return metrics.campaign(tables.good_events(spark, sf_dir, located=False)).select("campaign_id", "views", "clicks", "actions", F.round("revenue", 4).alias("revenue"), F.round("ctr", 6).alias("ctr"))


@workload("page_profile", f"""{WITH} SELECT p.page_id, count(g.event_id) AS views, count(DISTINCT g.user_id) AS users, length(any_value(p.html)) AS html_chars
  FROM pages p LEFT JOIN (SELECT * FROM good WHERE event_type = 'view') g ON g.page_id = p.page_id GROUP BY 1""")  # fmt: skip
def page_profile(spark, sf_dir):
    """Profiles of pages, by the same classes under another key."""
    pages = tables.table(spark, sf_dir, "pages").select("page_id", F.char_length("html").cast("bigint").alias("html_chars"))
    seen = tables.good_events(spark, sf_dir, located=False).where("event_type = 'view'").select("page_id", "event_id", "user_id", "ts")
    out = store.build_profiles(pages, {"visits": (seen, "page_id", ["ts", "event_id"])}, key="page_id", keep_idle=True)
    return out.select("page_id", F.size("visits").cast("bigint").alias("views"), F.size(F.array_distinct(F.transform("visits", lambda x: x["user_id"]))).cast("bigint").alias("users"), "html_chars")


@workload("conversation_profile", "SELECT conv_id, count(*) AS turns, count(*) FILTER (role = 'user') AS user_turns FROM conversations GROUP BY 1")
def conversation_profile(spark, sf_dir):
    return stores.conversations(spark, sf_dir).select("conv_id", F.size("turns").cast("bigint").alias("turns"), compile_list(nested_count("turns", role="user")).alias("user_turns"))


@workload("schema_width", "SELECT 'generic' AS kind, 5 AS columns UNION ALL SELECT 'global', 1 + 2 * 10")
def schema_width(spark, sf_dir):
    """Columns of the generic shape of ten providers' data, and of one wide table that has each provider's own."""
    rows = tables.assignments(spark, sf_dir)
    feeds = [rows.where(F.col("provider_id") == k).select("provider_user_id", F.col("category_id").alias(f"category_{k}"), F.col("as_of").alias(f"as_of_{k}")) for k in range(10)]
    return spark.createDataFrame([("generic", metrics.schema_width(rows)), ("global", metrics.schema_width(baselines.global_schema(feeds)))], "kind string, columns int")


@workload("sql_entry", reach_sql(IN_COUNTRIES))
def sql_entry(spark, sf_dir):
    """Plain SQL over the registered store."""
    from audience.plans.query import register

    register(stores.behaviour(spark, sf_dir), "profile_b")
    return spark.sql(f"""
      SELECT advertiser_id, frequency, count(*) AS users FROM (
        SELECT user_id, advertiser_id, count(*) AS frequency FROM profile_b_impressions WHERE {IN_COUNTRIES} GROUP BY ALL)
      GROUP BY ALL""")  # fmt: skip
