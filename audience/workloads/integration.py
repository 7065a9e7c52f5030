"""Integration workloads: cleaning, reconciliation, taxonomies, linkage."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from audience.functions import attribution
from audience.operators import linkage, quality, reconcile, taxonomy
from audience.sources import stores, tables
from audience.sources.shared import materialize
from audience.sources.tables import ASSIGNMENTS_SQL, EVENTS_SQL, MAPPINGS_SQL, REPEATED_SQL, TAXONOMY_SQL
from audience.workloads.register import workload

WITH = f"WITH {EVENTS_SQL.strip()}"
BY_USER = ["user_id", "advertiser_id"]


@workload("sanity_report", """SELECT 'unknown type' AS reason, count(*) AS rows FROM events WHERE event_type NOT IN ('view', 'click', 'purchase', 'signup')
  HAVING count(*) > 0""")  # fmt: skip
def sanity_report(spark, sf_dir):
    _, bad = quality.sanity(tables.table(spark, sf_dir, "events"), quality.event_rules())
    return bad.groupBy("reason").agg(F.count("*").alias("rows"))


BURST_SQL = f"""{WITH}, {REPEATED_SQL}, w AS (SELECT *, lag(ts) OVER (PARTITION BY user_id, campaign_id ORDER BY ts, event_id) AS before FROM rc),
  kept AS (SELECT * FROM w WHERE before IS NULL OR ts - before > INTERVAL 2 SECOND)"""


@workload("click_dedup", f"{BURST_SQL} SELECT event_id, user_id, campaign_id, ts FROM kept")
def click_dedup(spark, sf_dir):
    return quality.dedup_burst(tables.repeated_clicks(spark, sf_dir), ["user_id", "campaign_id"], gap=2.0).select("event_id", "user_id", "campaign_id", "ts")


@workload("click_dedup_exact", f"{WITH}, {REPEATED_SQL} SELECT event_id, user_id FROM rc")
def click_dedup_exact(spark, sf_dir):
    twice = tables.repeated_clicks(spark, sf_dir)
    return quality.dedup_exact(twice.unionAll(twice), ["event_id"]).select("event_id", "user_id")


@workload("dedup_report", f"""{BURST_SQL} SELECT (SELECT count(*) FROM rc) - count(*) AS removed, (SELECT count(*) FILTER (planted)
  FROM rc) - count(*) FILTER (planted) AS removed_planted, ((SELECT count(*) FILTER (planted)
  FROM rc) - count(*) FILTER (planted)) / CAST((SELECT count(*) FILTER (planted) FROM rc) AS DOUBLE) AS recall FROM kept""")  # fmt: skip
def dedup_report(spark, sf_dir):
    clicks = tables.repeated_clicks(spark, sf_dir)
    return quality.dedup_report(clicks, quality.dedup_burst(clicks, ["user_id", "campaign_id"], gap=2.0))


@workload("fraud_flags", """WITH c AS (SELECT user_id, time_bucket(INTERVAL 1 HOUR, ts) AS w, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (event_type = 'view') AS views FROM events GROUP BY ALL),
  u AS (SELECT user_id, max(clicks) AS most_clicks, sum(clicks) AS clicks, sum(views) AS views FROM c GROUP BY 1)
  SELECT user_id, most_clicks, round(CAST(clicks AS DOUBLE) / nullif(views, 0), 6) AS clicks_per_view, most_clicks > 2 OR coalesce(CAST(clicks AS DOUBLE) / nullif(views, 0) > 2.0, clicks > 0) AS suspicious FROM u""")  # fmt: skip
def fraud_flags(spark, sf_dir):
    return quality.fraud_flags(tables.table(spark, sf_dir, "events"), rate_limit=2, ctr_limit=2.0).withColumn("clicks_per_view", F.round("clicks_per_view", 6))


def latest_sql(left: str, right: str, out: str) -> str:
    return f"""SELECT a.event_id, arg_max(b.event_id, (b.ts, b.event_id)) AS {out} FROM good a LEFT JOIN good b
      ON b.event_type = '{right}' AND b.user_id = a.user_id AND b.advertiser_id = a.advertiser_id AND b.ts < a.ts WHERE a.event_type = '{left}' GROUP BY 1"""


@workload("reconcile_clicks", f"{WITH} {latest_sql('click', 'view', 'impression_id')}")
def reconcile_clicks(spark, sf_dir):
    good = tables.good_events(spark, sf_dir, located=False).select(*BY_USER, "event_id", "event_type", "ts")
    return reconcile.as_of(good.where("event_type = 'click'"), good.where("event_type = 'view'"), BY_USER, "impression_id").select("event_id", "impression_id")


@workload("reconcile_actions", f"{WITH} {latest_sql('purchase', 'view', 'impression_id')}")
def reconcile_actions(spark, sf_dir):
    good = tables.good_events(spark, sf_dir, located=False).select(*BY_USER, "event_id", "event_type", "ts")
    return reconcile.as_of(good.where("event_type = 'purchase'"), good.where("event_type = 'view'"), BY_USER, "impression_id").select("event_id", "impression_id")


@workload("reconcile_by_id", f"""{WITH}, c AS ({latest_sql('click', 'view', 'impression_id')}), a AS ({latest_sql('purchase', 'click', 'click_id')})
  SELECT a.event_id, a.click_id, c.impression_id FROM a LEFT JOIN c ON c.event_id = a.click_id""")  # fmt: skip
def reconcile_by_id(spark, sf_dir):
    """Through ids that events carry; the ids themselves come from reconciliation by time."""
    good = tables.good_events(spark, sf_dir, located=False).select(*BY_USER, "event_id", "event_type", "ts")
    views = good.where("event_type = 'view'")
    clicks = reconcile.as_of(good.where("event_type = 'click'"), views, BY_USER, "impression_id")
    actions = reconcile.as_of(good.where("event_type = 'purchase'"), good.where("event_type = 'click'"), BY_USER, "click_id")
    return reconcile.by_id(actions, clicks, views).select("event_id", "click_id", "impression_id")


PATHS_SQL = f"""{WITH}, t AS (
  SELECT a.event_id AS action_id, a.ts AS action_ts, b.event_id AS touch_id, b.channel, b.ts, b.event_type,
         row_number() OVER (PARTITION BY a.event_id ORDER BY b.ts, b.event_id) AS i, count(*) OVER (PARTITION BY a.event_id) AS n
  FROM good a JOIN good b ON b.user_id = a.user_id AND b.advertiser_id = a.advertiser_id AND b.ts < a.ts AND b.ts >= a.ts - INTERVAL 7 DAY
  WHERE a.event_type = 'purchase' AND b.event_type IN ('view', 'click'))"""


def paths(spark, sf_dir) -> DataFrame:
    good = tables.good_events(spark, sf_dir, located=False)
    return reconcile.touch_paths(good.where("event_type = 'purchase'"), good.where("event_type IN ('view', 'click')"), BY_USER)


@workload("touch_paths", f"{PATHS_SQL} SELECT action_id, touch_id, channel, ts FROM t")
def touch_paths(spark, sf_dir):
    return paths(spark, sf_dir).select("action_id", F.inline("touches")).select("action_id", F.col("event_id").alias("touch_id"), "channel", F.col("t").alias("ts"))


@workload("touch_paths_nested", f"{PATHS_SQL} SELECT action_id, touch_id, channel, ts FROM t")
def touch_paths_nested(spark, sf_dir):
    """The same inside the profiles, without a shuffle."""
    found = reconcile.profile_paths(stores.behaviour(spark, sf_dir).frame()).select("action_id", F.inline("touches"))
    return found.select("action_id", F.col("event_id").alias("touch_id"), "channel", F.col("t").alias("ts"))


CREDIT_SQL = {
    "last_touch": "CASE WHEN i = n THEN 1.0 ELSE 0.0 END",
    "first_touch": "CASE WHEN i = 1 THEN 1.0 ELSE 0.0 END",
    "linear": "1.0 / n",
    "last_click": "CASE WHEN i = coalesce(max(i) FILTER (event_type = 'click') OVER (PARTITION BY action_id), n) THEN 1.0 ELSE 0.0 END",
    "time_decay": "pow(2.0, -epoch_us(action_ts - ts) / (86400e6 * 7.0)) / sum(pow(2.0, -epoch_us(action_ts - ts) / (86400e6 * 7.0))) OVER (PARTITION BY action_id)",
    "position": "CASE WHEN n = 1 THEN 1.0 WHEN n = 2 THEN 0.5 WHEN i IN (1, n) THEN 0.4 ELSE 0.2 / (n - 2) END",
}

for _model, _credit in CREDIT_SQL.items():

    @workload(f"attr_{_model}", f"{PATHS_SQL} SELECT action_id, touch_id, channel, round(CAST({_credit} AS DOUBLE), 6) AS credit FROM t")
    def _attr(spark, sf_dir, model=_model):
        return attribution.apply(paths(spark, sf_dir), model).withColumn("credit", F.round("credit", 6))


@workload("attr_channel_report", f"{PATHS_SQL}, c AS (" + " UNION ALL ".join(f"SELECT '{m}' AS model, channel, CAST({c} AS DOUBLE) AS credit FROM t" for m, c in CREDIT_SQL.items()) + ") SELECT model, channel, round(sum(credit), 4) AS credit FROM c GROUP BY ALL")
def attr_channel_report(spark, sf_dir):
    credits = attribution.apply_all(paths(spark, sf_dir), tuple(CREDIT_SQL))
    return attribution.report(credits, "model", "channel").select("model", "channel", F.round("credit", 4).alias("credit"))


@workload("attr_totals", f"""{PATHS_SQL} SELECT unnest(['first_touch', 'last_click', 'last_touch', 'linear', 'position', 'time_decay']) AS model,
  count(DISTINCT action_id) AS actions, CAST(count(DISTINCT action_id) AS DOUBLE) AS credit FROM t""")  # fmt: skip
def attr_totals(spark, sf_dir):
    """Each model hands out one credit an action: no more, no less."""
    credits = attribution.apply_all(paths(spark, sf_dir), tuple(CREDIT_SQL))
    return credits.groupBy("model").agg(F.countDistinct("action_id").alias("actions"), F.round(F.sum("credit"), 6).alias("credit"))


def _sequences(spark, sf_dir):
    good = tables.good_events(spark, sf_dir, located=False)
    return attribution.sequences(good.where("event_type = 'purchase'"), good.where("event_type IN ('view', 'click')"), BY_USER)


@workload("attr_markov")
def attr_markov(spark, sf_dir):
    return attribution.markov(_sequences(spark, sf_dir))


@workload("attr_shapley", f"""{WITH}, good2 AS (SELECT *, k // 10 AS a FROM good),
  last AS (SELECT user_id, a, max(ts) AS t FROM good2 WHERE event_type = 'purchase' GROUP BY ALL),
  s AS (SELECT l.user_id, l.a, g.channel, count(DISTINCT g.channel) OVER (PARTITION BY l.user_id, l.a) AS n FROM last l JOIN good2 g ON g.user_id = l.user_id AND g.a = l.a AND g.event_type IN ('view', 'click') AND g.ts < l.t)
  SELECT channel, round(sum(1.0 / n), 6)::DOUBLE AS credit FROM (SELECT DISTINCT user_id, a, channel, n FROM s) GROUP BY 1""")  # fmt: skip
def attr_shapley(spark, sf_dir):
    return attribution.shapley(_sequences(spark, sf_dir)).withColumn("credit", F.round("credit", 6))


CONFORM = f"WITH {TAXONOMY_SQL}, {ASSIGNMENTS_SQL}"


@workload("tax_conform", f"{CONFORM} SELECT asg.* FROM asg WHERE (taxonomy_id, category_id) IN (SELECT (taxonomy_id, category_id) FROM tx)")
def tax_conform(spark, sf_dir):
    return taxonomy.conform(tables.assignments(spark, sf_dir), tables.taxonomy(spark, sf_dir))[0].select("provider_id", "provider_user_id", "taxonomy_id", "category_id", "as_of")


@workload("tax_reject", f"{CONFORM} SELECT asg.* FROM asg WHERE (taxonomy_id, category_id) NOT IN (SELECT (taxonomy_id, category_id) FROM tx)")
def tax_reject(spark, sf_dir):
    return taxonomy.conform(tables.assignments(spark, sf_dir), tables.taxonomy(spark, sf_dir))[1].select("provider_id", "provider_user_id", "taxonomy_id", "category_id", "as_of")


@workload("tax_rollup", f"""{CONFORM}, ok AS (SELECT asg.* FROM asg JOIN tx USING (taxonomy_id, category_id)),
  up AS (SELECT category_id AS c, provider_user_id FROM ok UNION ALL SELECT split_part(category_id, '/', 1), provider_user_id FROM ok UNION ALL SELECT 'root', provider_user_id FROM ok)
  SELECT 2 AS taxonomy_id, c AS category_id, count(DISTINCT provider_user_id) AS users FROM up GROUP BY 2""")  # fmt: skip
def tax_rollup(spark, sf_dir):
    nodes = materialize(tables.taxonomy(spark, sf_dir))  # for conformance and closure
    ok, _ = taxonomy.conform(tables.assignments(spark, sf_dir), nodes)
    return taxonomy.rollup(ok, taxonomy.closure(nodes))


@workload("tax_problems", """SELECT * FROM (VALUES (1, 'a', 'repeated id'), (1, 'x', 'missing parent'), (1, 'r1', 'several roots'), (1, 'c', 'cycle'), (1, 'd',
  'cycle'), (2, NULL, 'no root'), (2, 'e', 'cycle'), (2, 'f', 'cycle')) t(taxonomy_id, category_id, problem)""")  # fmt: skip
def tax_problems(spark, sf_dir):
    """Violations in a tree that has every kind of them."""
    bad = [(1, "r1", None), (1, "r2", None), (1, "a", "r1"), (1, "a", "r2"), (1, "x", "nowhere"), (1, "c", "d"), (1, "d", "c"), (2, "e", "f"), (2, "f", "e")]
    return taxonomy.validate(spark.createDataFrame([(t, c, c, p) for t, c, p in bad], "taxonomy_id int, category_id string, category_name string, parent_category_id string"))


@workload("tax_match", f"""WITH {ASSIGNMENTS_SQL}, r AS (SELECT DISTINCT split_part(category_id, '/', 1) AS kind, provider_id, provider_user_id AS u FROM asg),
  a AS (SELECT DISTINCT kind AS id, lower(kind) AS name, u FROM r WHERE provider_id < 7),
  b AS (SELECT DISTINCT 'p2:' || kind AS id, lower(substr(kind, 2, 1) || substr(kind, 2)) AS name, u FROM r WHERE provider_id >= 3),
  p AS (SELECT DISTINCT a.id AS left_id, b.id AS right_id FROM (SELECT DISTINCT id, name FROM a) a, (SELECT DISTINCT id, name FROM b) b WHERE levenshtein(a.name, b.name) <= 2),
  n AS (SELECT left_id, right_id, (SELECT count(*) FROM a WHERE id = left_id) AS x, (SELECT count(*) FROM b WHERE id = right_id) AS y, (SELECT count(*) FROM a JOIN b USING (u) WHERE a.id = left_id AND b.id = right_id) AS z FROM p)
  SELECT left_id, right_id, round(z / (x + y - z), 6) AS score FROM n WHERE z / (x + y - z) >= 0.3""")  # fmt: skip
def tax_match(spark, sf_dir):
    """Goods as two groups of providers name them, one with another first letter: equal categories by like names and like users."""
    rows = tables.assignments(spark, sf_dir).select("provider_id", F.split("category_id", "/")[0].alias("kind"), "provider_user_id")
    a = rows.where("provider_id < 7").select(F.col("kind").alias("category_id"), F.col("kind").alias("category_name"), "provider_user_id")
    other = F.concat(F.col("kind").substr(2, 1), F.expr("substr(kind, 2)"))
    b = rows.where("provider_id >= 3").select(F.concat(F.lit("p2:"), "kind").alias("category_id"), other.alias("category_name"), "provider_user_id")
    return taxonomy.match(a, b, 0.3).withColumn("score", F.round("score", 6))


@workload("provider_coverage", f"""{CONFORM}, ok AS (SELECT asg.* FROM asg JOIN tx USING (taxonomy_id, category_id))
  SELECT category_id, provider_id, count(DISTINCT provider_user_id) AS users FROM ok GROUP BY ALL UNION ALL SELECT category_id, NULL, count(DISTINCT provider_user_id) FROM ok GROUP BY ALL""")  # fmt: skip
def provider_coverage(spark, sf_dir):
    ok, _ = taxonomy.conform(tables.assignments(spark, sf_dir), tables.taxonomy(spark, sf_dir))
    return taxonomy.coverage(ok)


@workload("provider_merge", f"""{CONFORM} SELECT DISTINCT provider_user_id, taxonomy_id, category_id, true AS derived FROM asg WHERE provider_id IN (1, 2, 3)""")
def provider_merge(spark, sf_dir):
    return taxonomy.merge_providers(taxonomy.select_providers(tables.assignments(spark, sf_dir), [1, 2, 3]))


VOTES = {"earliest": "SELECT provider_user_id, arg_min(user_id, (matched_at, partner_id)) AS user_id FROM mp GROUP BY 1", "latest": "SELECT provider_user_id, arg_max(user_id, (matched_at, -partner_id)) AS user_id FROM mp GROUP BY 1"}
WEIGHTS = {1: 2.0, 2: 2.0, 3: 2.0, 4: 9.0, 5: 1.0}
for _how, _vote in (("majority", "count(*)"), ("weighted", "sum(CASE WHEN partner_id = 4 THEN 9.0 WHEN partner_id = 5 THEN 1.0 ELSE 2.0 END)")):
    VOTES[_how] = f"SELECT provider_user_id, arg_max(user_id, (v, -user_id)) AS user_id FROM (SELECT provider_user_id, user_id, {_vote} AS v FROM mp GROUP BY 1, 2) GROUP BY 1"

for _how, _sql in VOTES.items():

    @workload(f"resolve_{_how}", f"WITH {MAPPINGS_SQL} {_sql}")
    def _resolve(spark, sf_dir, how=_how):
        return linkage.resolve(tables.mappings(spark, sf_dir), how, WEIGHTS)


@workload("link_quality", f"WITH {MAPPINGS_SQL}, r AS (" + " UNION ALL ".join(f"SELECT '{h}' AS strategy, * FROM ({s})" for h, s in VOTES.items()) + ") SELECT strategy, count(*) AS linked, count(*) FILTER (user_id = (provider_user_id - 3) // 7) AS correct FROM r GROUP BY 1")
def link_quality(spark, sf_dir):
    mapping = tables.mappings(spark, sf_dir)
    truth = mapping.select("provider_user_id", "truth").distinct()
    parts = [linkage.quality(linkage.resolve(mapping, h, WEIGHTS), truth).select(F.lit(h).alias("strategy"), "linked", "correct") for h in VOTES]
    return reduce(DataFrame.unionAll, parts)


@workload("map_conflicts", f"""WITH {MAPPINGS_SQL} SELECT provider_user_id, count(DISTINCT user_id) AS candidates FROM mp GROUP BY 1 HAVING count(DISTINCT user_id) > 1""")
def map_conflicts(spark, sf_dir):
    return linkage.conflicts(tables.mappings(spark, sf_dir))


@workload("map_households", f"""WITH {MAPPINGS_SQL} SELECT partner_id, user_id, count(DISTINCT provider_user_id) AS ids FROM mp GROUP BY ALL
  HAVING count(DISTINCT provider_user_id) > 1""")  # fmt: skip
def map_households(spark, sf_dir):
    return linkage.households(tables.mappings(spark, sf_dir))


@workload("link_rows", f"WITH {MAPPINGS_SQL}, {ASSIGNMENTS_SQL} SELECT asg.*, user_id FROM asg JOIN ({VOTES['majority']}) USING (provider_user_id)")
def link_rows(spark, sf_dir):
    return linkage.link(tables.assignments(spark, sf_dir), linkage.resolve(tables.mappings(spark, sf_dir), "majority"))[0]


@workload("link_unmatched", f"""WITH {MAPPINGS_SQL}, {ASSIGNMENTS_SQL} SELECT asg.* FROM asg WHERE provider_user_id NOT IN (SELECT provider_user_id FROM mp
  WHERE partner_id = 5)""")  # fmt: skip
def link_unmatched(spark, sf_dir):
    """Through one partner alone, which doesn't know everybody."""
    mapping = tables.mappings(spark, sf_dir).where("partner_id = 5")
    return linkage.link(tables.assignments(spark, sf_dir), linkage.resolve(mapping, "earliest"))[1]


@workload("cookie_sync", f"""{WITH}, r AS (SELECT event_id AS request_id, user_id, CAST(event_id % 3 + 1 AS INTEGER) AS partner_id, ts, CASE WHEN user_id % 3 = 0 THEN 'k' || user_id END AS partner_cookie FROM ev WHERE event_type = 'view')
  SELECT partner_id, coalesce(arg_min(partner_cookie, (ts, request_id)), 'c' || partner_id || '-' || user_id) AS partner_cookie, user_id, min(ts) AS synced_at FROM r GROUP BY partner_id, user_id""")  # fmt: skip
def cookie_sync(spark, sf_dir):
    v = tables.events(spark, sf_dir, located=False).where("event_type = 'view'")
    known = F.when(F.col("user_id") % 3 == 0, F.concat(F.lit("k"), F.col("user_id").cast("string")))
    return linkage.cookie_sync(v.select(F.col("event_id").alias("request_id"), "user_id", (F.col("event_id") % 3 + 1).cast("int").alias("partner_id"), "ts", known.alias("partner_cookie")))


EMAIL = r"[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\.[A-Za-z]{2,}"


@workload("pii_match", f"""WITH e AS (SELECT doc_id, unnest(regexp_extract_all(text, '{EMAIL}')) AS email FROM documents)
  SELECT doc_id, sha256('pepper' || lower(trim(email))) AS token FROM e WHERE length(email) % 2 = 0""")  # fmt: skip
def pii_match(spark, sf_dir):
    """All addresses in documents against a list of every address of even length, in capitals: tokens meet, addresses don't."""
    found = _found(spark, sf_dir, EMAIL, "email")
    other = found.where(F.length("email") % 2 == 0).select(F.upper("email").alias("email"))
    return linkage.pii_match(found, other, "email", "pepper")


def _found(spark, sf_dir, pattern, name):
    """(doc_id, name) of all that a pattern finds in documents."""
    every = F.regexp_extract_all("text", F.lit(pattern), F.lit(0))
    return tables.table(spark, sf_dir, "documents").select("doc_id", F.explode(every).alias(name))


PHONE = r"[+]1 [(][0-9]{3}[)] [0-9]{3}-[0-9]{4}"


@workload("pii_match_phone", f"""WITH e AS (SELECT doc_id, unnest(regexp_extract_all(text, '{PHONE}')) AS phone FROM documents)
  SELECT doc_id, sha256('pepper' || regexp_replace(phone, '[^0-9]', '', 'g')) AS token FROM e WHERE phone LIKE '%0' OR phone LIKE '%4'""")  # fmt: skip
def pii_match_phone(spark, sf_dir):
    """Telephone numbers against a list that writes them with dots and no brackets."""
    found = _found(spark, sf_dir, PHONE, "phone")
    listed = found.where("phone LIKE '%0' OR phone LIKE '%4'").select(F.regexp_replace(F.regexp_replace("phone", "[+()]", ""), "[ -]", ".").alias("phone"))
    return linkage.pii_match(found, listed, "phone", "pepper", "phone")


@workload("pii_match_address", """SELECT c_custkey, sha256('pepper' || lower(c_custkey || ' ' || replace(c_mktsegment, '_', ' ') || ' st ' || replace(n_name, '_',
  ' '))) AS token FROM customer JOIN nation ON n_nationkey = c_nationkey WHERE c_custkey % 3 = 0""")  # fmt: skip
def pii_match_address(spark, sf_dir):
    """Postal addresses, made of the customers' data: one side in capitals with commas, the other with the street spelt out."""
    c = tables.table(spark, sf_dir, "customer").join(tables.table(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    key = F.col("c_custkey").cast("string")
    ours = c.select("c_custkey", F.concat(key, F.lit("  "), "c_mktsegment", F.lit(" Street, "), "n_name").alias("address"))
    theirs = c.where("c_custkey % 3 = 0").select(F.upper(F.concat(key, F.lit(" "), "c_mktsegment", F.lit(" ST. -- "), "n_name")).alias("address"))
    return linkage.pii_match(ours, theirs, "address", "pepper", "address")


@workload("bloom_match")
def bloom_match(spark, sf_dir):
    """Names of customers against copies with a letter doubled: found by encodings alone."""
    c = tables.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("id"), F.concat_ws(" ", F.sha1(F.col("c_custkey").cast("string")).substr(1, 12), "c_mktsegment").alias("name"))
    other = c.where("id % 10 = 0").withColumn("name", F.concat(F.col("name").substr(1, 3), F.col("name").substr(3, 100)))
    return linkage.bloom_match(c, other, "name")


@workload("enrich_geo", f"{WITH} SELECT user_id, country, n_nationkey * 1.5 AS fact FROM geo JOIN nation ON n_name = country")
def enrich_geo(spark, sf_dir):
    facts = tables.table(spark, sf_dir, "nation").select(F.col("n_name").alias("country"), (F.col("n_nationkey") * 1.5).alias("fact"))
    return linkage.enrich_by_key(tables.geography(spark, sf_dir).select("user_id", "country"), facts, "country").select("user_id", "country", "fact")


@workload("enrich_range", "SELECT c_custkey AS user_id, CAST(c_custkey // 37 AS INTEGER) AS block FROM customer")
def enrich_range(spark, sf_dir):
    """Users in blocks of addresses [low, high): a range join as an equi-join on slots."""
    users = tables.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"))
    blocks = users.select(F.expr("int(user_id div 37)").alias("block")).distinct().select("block", (F.col("block") * 37).cast("bigint").alias("low"), ((F.col("block") + 1) * 37).cast("bigint").alias("high"))
    return linkage.enrich_by_range(users, blocks, "user_id", "low", "high", 64).select("user_id", "block")
