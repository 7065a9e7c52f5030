"""Streaming workloads: the events as time-ordered files, replayed until they end."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from audience.functions.lists import compile_list, nested_count, nested_has
from audience.functions.segments import All, Any, Leaf, Not
from audience.operators import quality, reconcile, ring, runtime
from audience.sources.shared import scratch, temporary
from audience.sources.tables import mappings, table
from audience.streaming import online
from audience.workloads import activation
from audience.workloads.activation import PATH_SQL
from audience.workloads.register import workload

FILES = 4
_logs: dict[tuple, str] = {}


def _times(e):
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    return (us, *e.agg(F.min(us), F.max(us)).first())


def slots(e: DataFrame) -> DataFrame:
    """Events with the number of the file, by time, that delivers them."""
    us, first, last = _times(e)
    return e.withColumn("slot", F.least(F.floor((us - first) * FILES / (last - first + 1)), F.lit(FILES - 1)))


SLOTS_SQL = f"sl AS (SELECT *, least(floor((epoch_us(ts) - (SELECT min(epoch_us(ts)) FROM events)) * {FILES} / ((SELECT max(epoch_us(ts)) - min(epoch_us(ts)) FROM events) + 1)), {FILES - 1}) AS slot FROM events)"


def event_log(spark, sf_dir, again: bool = False, end: bool = True) -> str:
    """Events in four files by time; again: each file once more, after the next one.

    end: a sentinel far later comes last, that lets watermarks pass all events. A file is one micro-batch's input.
    """
    key = (spark.sparkContext.applicationId, sf_dir, again, end)
    if key not in _logs:
        path, e = scratch(spark), slots(table(spark, sf_dir, "events").select(*online.EVENT.names))
        order = [x for k in range(FILES) for x in ((k, k - 1) if again and k else (k,))] + ([FILES - 1] if again else [])
        for k in order:
            e.where(F.col("slot") == k).drop("slot").coalesce(1).write.mode("append").parquet(path)
        if end:
            last = _times(e)[2]
            for k in range(2):
                at = F.timestamp_micros(F.lit(last + (90 + 30 * k) * 86_400_000_000)).cast("timestamp_ntz")
                row = spark.createDataFrame([(-1 - k, "end", 0.0, "{}")], "event_id bigint, event_type string, value double, props string")
                row.select("event_id", at.alias("ts"), F.lit(-1).cast("bigint").alias("user_id"), "event_type", "value", "props").coalesce(1).write.mode("append").parquet(path)
        temporary(spark, path)
        _logs[key] = path
    return _logs[key]


def stream(spark, sf_dir) -> DataFrame:
    return online.read_events(spark, event_log(spark, sf_dir))


REAL = "user_id >= 0"


@workload("stream_tumbling", "SELECT time_bucket(INTERVAL 1 DAY, ts) AS window_start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    out = online.collected(online.tumbling(stream(spark, sf_dir)))
    return out.where("event_type <> 'end'").select("window_start", "event_type", "n")


@workload("stream_sliding", """SELECT window_start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 12 HOUR, ts),
  time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS window_start FROM events) GROUP BY ALL""")  # fmt: skip
def stream_sliding(spark, sf_dir):
    out = online.collected(online.tumbling(stream(spark, sf_dir), slide="12 hours"))
    return out.where("event_type <> 'end'").select("window_start", "event_type", "n")


@workload("stream_session", """WITH g AS (SELECT user_id, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM events)
  SELECT user_id, count(*) FILTER (gap IS NULL OR gap >= INTERVAL 30 MINUTE) AS sessions FROM g GROUP BY 1""")  # fmt: skip
def stream_session(spark, sf_dir):
    return online.collected(online.sessions(stream(spark, sf_dir))).where(REAL).groupBy("user_id").agg(F.count("*").alias("sessions"))


@workload("st_dedup", "SELECT event_id FROM events")
def st_dedup(spark, sf_dir):
    """Every event twice in the stream, once in the result."""
    s = stream(spark, sf_dir)
    return online.collected(quality.dedup_stream(s.union(s), ["event_id"], delay="1 hour")).where(REAL).select("event_id")


@workload("st_join", """WITH e AS (SELECT *, CAST(json_extract_string(props, '$.k') AS INTEGER) // 10 AS a FROM events)
  SELECT c.event_id AS click_id, v.event_id AS impression_id FROM (SELECT * FROM e WHERE event_type = 'click') c LEFT JOIN (SELECT * FROM e WHERE event_type = 'view') v
  ON v.user_id = c.user_id AND v.a = c.a AND v.ts < c.ts AND v.ts >= c.ts - INTERVAL 1 DAY""")  # fmt: skip
def st_join(spark, sf_dir):
    s = stream(spark, sf_dir).withColumn("advertiser_id", F.coalesce(F.expr("int(get_json_object(props, '$.k')) div 10"), F.lit(-1)))
    kinds = lambda *k: s.where(F.col("event_type").isin(*k)).select("event_id", "user_id", "advertiser_id", "ts")
    out = online.collected(reconcile.stream_join(kinds("click", "end"), kinds("view", "end")))
    return out.where(REAL).select("click_id", "impression_id")


@workload("st_static_join", "SELECT event_id, c_mktsegment AS segment FROM events JOIN customer ON c_custkey = user_id")
def st_static_join(spark, sf_dir):
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return online.collected(stream(spark, sf_dir).join(c, "user_id").select("event_id", "segment")).drop("batch")


@workload("st_late", """SELECT 'on time' AS kind, count(*) AS rows FROM events WHERE ts >= TIMESTAMP '2024-01-02' UNION ALL SELECT 'late', count(*) FROM events
  WHERE ts < TIMESTAMP '2024-01-02'""")  # fmt: skip
def st_late(spark, sf_dir):
    """Rows on time and late, when one more file comes last with events of the first day, after a restart."""
    path, main, late, state = (scratch(spark) for _ in range(4))
    e = table(spark, sf_dir, "events").select(*online.EVENT.names)
    put = lambda p: lambda b, i: b.write.mode("overwrite").parquet(f"{p}/batch={i:06d}")
    for part in (e.where("ts >= TIMESTAMP_NTZ '2024-01-02'"), e.where("ts < TIMESTAMP_NTZ '2024-01-02'")):
        part.coalesce(1).write.mode("append").parquet(path)
        online.late_rows(online.read_events(spark, path), 86_400, put(main), put(late), state)
    one = lambda p, n: spark.read.parquet(p).agg(F.count("*").alias("rows")).select(F.lit(n).alias("kind"), "rows")
    return one(main, "on time").unionAll(one(late, "late"))


def last_rows(out: DataFrame) -> DataFrame:
    """The last state of each user."""
    columns = [c for c in out.columns if c not in ("user_id", "batch")]
    return out.where(REAL).groupBy("user_id").agg(F.max_by(F.struct(*columns), "batch").alias("x")).select("user_id", "x.*")


@workload("st_state", """SELECT user_id, least(count(*), 10) AS events, arg_max(event_id, (ts, event_id)) AS newest, count(*) AS counted FROM events GROUP BY 1""")
def st_state(spark, sf_dir):
    """Profiles after the whole stream, each event delivered twice in a batch and both once more in a later batch."""
    s = online.read_events(spark, event_log(spark, sf_dir, again=True))
    last = last_rows(online.collected(online.update_profiles(s.union(s), delay_days=40), mode="update"))
    return last.select("user_id", F.size("after").cast("bigint").alias("events"), F.col("after")[0]["event_id"].alias("newest"), "counted")


def _clicks(n):
    return Leaf(f"{n} clicks", lambda: compile_list(nested_count("clicks")) >= n)


STREAMED = {
    0: _clicks(3),
    1: All((Leaf("views", lambda: compile_list(nested_count("impressions")) >= 2), Not(Leaf("signed up", lambda: compile_list(nested_has("actions", kind="signup")))))),
    2: Any((_clicks(5), Leaf("bought", lambda: compile_list(nested_has("actions", kind="purchase"))))),
}


@workload("st_segments", """WITH u AS (SELECT user_id, count(*) FILTER (event_type = 'click') AS c, count(*) FILTER (event_type = 'view') AS v, count(*) FILTER (event_type = 'signup') AS s, count(*) FILTER (event_type = 'purchase') AS p FROM events GROUP BY 1)
  SELECT user_id, 0 AS segment_id FROM u WHERE c >= 3 UNION ALL SELECT user_id, 1 FROM u WHERE v >= 2 AND s = 0 UNION ALL SELECT user_id, 2 FROM u WHERE c >= 5 OR p > 0""")  # fmt: skip
def st_segments(spark, sf_dir):
    """Who is in a segment after all that entered and left while the stream ran."""
    changes = online.membership_changes(online.update_profiles(stream(spark, sf_dir), cap=100_000), STREAMED)
    out = online.collected(changes, mode="update").where(REAL)
    net = out.groupBy("user_id", "segment_id").agg(F.sum(F.when(F.col("change") == "enter", 1).otherwise(-1)).alias("n"))
    return net.where("n = 1").select("user_id", "segment_id")


@workload("st_segments_changes", f"""WITH {SLOTS_SQL}, k AS (SELECT unnest(range({FILES})) AS batch), u AS (SELECT user_id, batch, count(*) FILTER (event_type = 'view') AS v, count(*) FILTER (event_type = 'signup') AS s FROM sl, k WHERE slot <= batch GROUP BY ALL),
  m AS (SELECT user_id, batch, v >= 2 AND s = 0 AS inside FROM u), c AS (SELECT user_id, batch, inside, coalesce(lag(inside) OVER (PARTITION BY user_id ORDER BY batch), false) AS was FROM m)
  SELECT user_id, CAST(batch AS INTEGER) AS batch, CASE WHEN inside THEN 'enter' ELSE 'leave' END AS change FROM c WHERE inside <> was""")  # fmt: skip
def st_segments_changes(spark, sf_dir):
    """Each micro-batch's changes of one segment with a NOT: users enter by views and leave when they sign up."""
    changes = online.membership_changes(online.update_profiles(stream(spark, sf_dir), cap=100_000), {1: STREAMED[1]})
    return online.collected(changes, mode="update").where(REAL).select("user_id", "batch", "change")


@workload("st_timer", """WITH m AS (SELECT user_id, max(ts) AS t FROM events GROUP BY 1) SELECT user_id, count(*) AS events FROM events JOIN m USING (user_id)
  WHERE epoch_us(ts) > epoch_us(t) - 7 * 86400000000 GROUP BY 1""")  # fmt: skip
def st_timer(spark, sf_dir):
    """Events older than a week before a user's newest expire from the profile."""
    out = online.collected(online.update_profiles(stream(spark, sf_dir), cap=100_000, days=7), mode="update").where("change = 'updated'")
    return last_rows(out).select("user_id", F.size("after").cast("bigint").alias("events"))


@workload("st_idle", """SELECT user_id, max(ts) AS last_seen FROM events GROUP BY 1 HAVING epoch_ms(max(ts)) + 7 * 86400000 < (SELECT epoch_ms(max(ts))
  FROM events) - 2 * 86400000""")  # fmt: skip
def st_idle(spark, sf_dir):
    """Users of whom nothing came for a week, by the clock of the stream (two days late): timers clear their profiles."""
    log = event_log(spark, sf_dir, end=False)
    out = online.collected(online.update_profiles(online.read_events(spark, log), days=7, delay_days=2), mode="update")
    gone = last_rows(out).where("change = 'expired'")
    return gone.select("user_id", F.timestamp_micros(F.col("before")[0]["us"]).cast("timestamp_ntz").alias("last_seen"))


@workload("st_offline", """SELECT user_id, count(*) AS events, any_value(n) AS categories FROM events JOIN (SELECT o_custkey AS user_id, count(DISTINCT (l_suppkey % 3, l_returnflag)) AS n FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1) USING (user_id) GROUP BY 1""")
def st_offline(spark, sf_dir):
    """Providers' data come to the runtime profiles over the bus that brings the events."""
    path = scratch(spark)
    rows = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey"))
    rows = rows.select(F.lit("2024-01-01").cast("timestamp").alias("ts"), F.col("o_custkey").alias("user_id"), (F.col("l_suppkey") % 3).cast("int").alias("provider_id"), F.col("l_returnflag").alias("category_id")).distinct()
    rows.write.parquet(path)  # one batch takes all files, however many tasks write them
    assigned = spark.readStream.schema(rows.schema).parquet(path)
    last = last_rows(online.collected(online.update_profiles(stream(spark, sf_dir), assigned=assigned), mode="update"))
    return last.where("counted > 0 AND size(categories) > 0").select("user_id", F.col("counted").alias("events"), F.size("categories").cast("bigint").alias("categories"))


@workload("st_fan_out", "SELECT event_type, count(*) AS runtime_rows, count(*) AS batch_rows FROM events GROUP BY 1")
def st_fan_out(spark, sf_dir):
    """The same events at both stores."""
    a, b = scratch(spark), scratch(spark)
    online.fan_out(stream(spark, sf_dir), lambda x, i: x.write.mode("overwrite").parquet(f"{a}/batch={i:06d}"), b)
    count = lambda p, n: spark.read.parquet(p).where(REAL).groupBy("event_type").agg(F.count("*").alias(n))
    return count(a, "runtime_rows").join(count(b, "batch_rows"), "event_type")


def site_logs(spark, sf_dir) -> dict[str, str]:
    """Logs of two sites: each has two thirds of the events, so some are in both, and every file is there twice."""
    out = {}
    for name, miss in (("east", 0), ("west", 1)):
        out[name] = scratch(spark)
        e = slots(table(spark, sf_dir, "events").where(F.col("event_id") % 3 != miss).select(*online.EVENT.names))
        for k in (0, 1, 0, 2, 1, 3, 2, 3):
            e.where(F.col("slot") == k).drop("slot").coalesce(1).write.mode("append").parquet(out[name])
    return out


def _sites(spark, sf_dir) -> dict[str, str]:
    key = (spark.sparkContext.applicationId, sf_dir, "sites")
    if key not in _logs:
        _logs[key] = online.replicate(spark, site_logs(spark, sf_dir), scratch(spark), "60 days")
    return _logs[key]


@workload("bus_converged", "SELECT user_id FROM events WHERE false")
def bus_converged(spark, sf_dir):
    """Users whose profiles differ between two sites after replication: none."""
    profile = lambda p: spark.read.parquet(p).groupBy("user_id").agg(F.array_sort(F.collect_list("event_id")).alias("events"))
    folders = _sites(spark, sf_dir)
    return runtime.diff(profile(folders["east"]), profile(folders["west"]))


@workload("bus_delivered", """SELECT site, user_id, count(*) AS events, count(DISTINCT event_id) AS ids FROM events, (SELECT unnest(['east', 'west']) AS site)
  GROUP BY ALL""")  # fmt: skip
def bus_delivered(spark, sf_dir):
    """What each site has of each user: every event of either log, once."""
    one = lambda site, p: spark.read.parquet(p).groupBy("user_id").agg(F.lit(site).alias("site"), F.count("*").alias("events"), F.countDistinct("event_id").alias("ids"))
    return reduce(DataFrame.unionByName, (one(s, p) for s, p in _sites(spark, sf_dir).items()))


@workload("bus_plan", "SELECT c_custkey AS user_id, site, 2 AS copies FROM customer, (SELECT unnest(['east', 'west']) AS site)")
def bus_plan(spark, sf_dir):
    """Copies of each profile at each site: on two nodes, which differ."""
    ids = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"))
    rings = {s: ring.build([f"{s}{k}" for k in range(4)]) for s in ("east", "west")}
    return online.plan_replicas(ids, rings, 2).groupBy("user_id", "site").agg(F.countDistinct("node").cast("int").alias("copies"))


@workload("st_definitions", f"""WITH {SLOTS_SQL} SELECT event_id, CASE WHEN slot = 0 THEN 'first' ELSE 'second' END AS definition FROM sl
  WHERE event_type = 'click' OR (event_type = 'view' AND slot > 0)""")  # fmt: skip
def st_definitions(spark, sf_dir):
    """Definitions that change while a stream runs: a batch takes those that were published last."""
    folder, out = scratch(spark), scratch(spark)
    defs = lambda v, *kinds: spark.createDataFrame([(k, v) for k in kinds], "event_type string, definition string")
    online.sync_definitions(spark, defs("first", "click"), folder)

    def sink(batch, i):
        batch.select("event_id", "definition").write.mode("overwrite").parquet(f"{out}/batch={i:06d}")
        if i == 0:
            online.sync_definitions(spark, defs("second", "click", "view"), folder)

    online.with_definitions(stream(spark, sf_dir), folder, "event_type", sink)
    return spark.read.parquet(out).select("event_id", "definition")


@workload("st_requests", """SELECT event_id AS request_id, user_id, url FROM events JOIN pages ON page_id = event_id % (SELECT count(*) FROM pages)
  WHERE event_type = 'view'""")  # fmt: skip
def st_requests(spark, sf_dir):
    """Requests seen by the buyer enter the same pipe: views with their page's address."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    seen = stream(spark, sf_dir).withColumn("page_id", F.col("event_id") % pages.count())
    return online.collected(online.bid_requests(seen, pages).select("request_id", "user_id", "url")).select("request_id", "user_id", "url")


@workload("st_sites", "SELECT CAST(event_id % 2 AS INTEGER) AS site_id, count(*) AS n FROM events GROUP BY 1")
def st_sites(spark, sf_dir):
    s = stream(spark, sf_dir)
    both = online.merge_sites([s.where("event_id % 2 = 0"), s.where("event_id % 2 = 1").drop("value")])
    return online.collected(both.select("event_id", "site_id", "user_id")).where(REAL).groupBy("site_id").agg(F.count("*").alias("n"))


@workload("activate_export", """WITH mp AS (SELECT u * 7 + 3 AS partner_user_id, CASE WHEN (u * 2) % 11 = 0 THEN (u + 1) % n ELSE u END AS user_id FROM (SELECT c_custkey AS u, (SELECT count(*) FROM customer) AS n FROM customer))
  SELECT partner_user_id, 4 AS segment_id FROM mp WHERE user_id IN (SELECT user_id FROM events WHERE event_type <> 'error') AND user_id NOT IN (SELECT user_id FROM events WHERE event_type = 'signup')""")  # fmt: skip
def activate_export(spark, sf_dir):
    """Members of a segment under a partner's ids, as the partner reads them."""
    path = scratch(spark)
    online.export(activation.members(spark, sf_dir).where("segment_id = 4"), mappings(spark, sf_dir), 1, path)
    return spark.read.schema("partner_user_id bigint, segment_id int").json(path)


@workload("st_bid_path", PATH_SQL)
def st_bid_path(spark, sf_dir):
    """The whole path from request to price on a stream of requests, a micro-batch at a time."""
    path, answers = scratch(spark), activation.desk(spark, sf_dir)
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    seen = stream(spark, sf_dir).withColumn("page_id", F.col("event_id") % pages.count())
    put = lambda b, i: answers.answer(b).write.mode("overwrite").parquet(f"{path}/batch={i:06d}")
    online.run_to_end(online.bid_requests(seen, pages), put)
    return activation.answered(spark.read.parquet(path))
