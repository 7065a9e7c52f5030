"""Streams: ingest, windows, duplicates, joins, runtime profiles kept up to date, replication, activation."""

from __future__ import annotations

import sys
from functools import reduce

from pyspark import cloudpickle
from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.query import StreamingQuery
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from audience.functions import segments
from audience.operators import ring
from audience.operators.store import latest, publish
from audience.sources.shared import exists, scratch, ship_code, temporary

EVENT = T.StructType([
    T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()),
    T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType()),
])


def read_events(spark: SparkSession, path: str, streaming: bool = True, files_per_batch: int = 1, schema: T.StructType = EVENT) -> DataFrame:
    """Events of a folder, as a stream or a batch. Time becomes a zoned timestamp (UTC), as watermarks need."""
    reader = spark.readStream.option("maxFilesPerTrigger", files_per_batch) if streaming else spark.read
    return reader.schema(schema).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def merge_sites(sites: list[DataFrame]) -> DataFrame:
    """Streams of several data centres as one, each row with its site; missing columns are null."""
    out = sites[0].withColumn("site_id", F.lit(0))
    for k, s in enumerate(sites[1:], 1):
        out = out.unionByName(s.withColumn("site_id", F.lit(k)), allowMissingColumns=True)
    return out


def bid_requests(events: DataFrame, pages: DataFrame) -> DataFrame:
    """Requests seen by the buyer: views, with the page and its address."""
    return events.where("event_type = 'view'").join(pages, "page_id").select(F.col("event_id").alias("request_id"), "user_id", "page_id", "url", "ts")


def run_to_end(df: DataFrame, sink, mode: str = "append", checkpoint: str | None = None) -> StreamingQuery:
    """Feed all that is there to sink(batch, id) and stop. A batch that is repeated has the same id."""
    spark = df.sparkSession
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint or scratch(spark)).trigger(availableNow=True)
    q = writer.foreachBatch(sink).start()
    q.awaitTermination()
    return q


def collected(df: DataFrame, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """All that a stream gives, as a batch: each micro-batch is written under its id, so repeats overwrite."""
    spark, path = df.sparkSession, scratch(df.sparkSession)
    run_to_end(df, lambda batch, i: batch.write.mode("overwrite").parquet(f"{path}/batch={i:06d}"), mode, checkpoint)
    spark.createDataFrame([], df.schema).write.mode("overwrite").parquet(f"{path}/batch=999999")
    temporary(spark, path)
    return spark.read.schema(T.StructType([*df.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(path)


def fan_out(stream: DataFrame, runtime_sink, batch_dir: str, checkpoint: str | None = None) -> StreamingQuery:
    """Each event at once to the runtime side and, in the same scan, appended for the analytical store by batch id."""

    def both(batch: DataFrame, i: int) -> None:
        batch.persist()
        runtime_sink(batch, i)
        batch.write.mode("overwrite").parquet(f"{batch_dir}/batch={i:06d}")
        batch.unpersist()

    return run_to_end(stream, both, checkpoint=checkpoint)


def tumbling(stream: DataFrame, width: str = "1 day", delay: str = "1 day", slide: str | None = None, by: tuple[str, ...] = ("event_type",)) -> DataFrame:
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return stream.withWatermark("ts", delay).groupBy(w.alias("w"), *by).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), F.col("w.end").cast("timestamp_ntz").alias("window_end"), *by, "n")


def sessions(stream: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    w = stream.withWatermark("ts", delay).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return w.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("window_start"), F.col("w.end").cast("timestamp_ntz").alias("window_end"), "n")


DAY_US = 86_400_000_000


class Profile(StatefulProcessor):
    """Runtime profiles: recent events up to a cap, counters by campaign and day, categories from offline data, expiry.

    An event counts once however often it is delivered: its id is kept until the watermark has passed its time, and
    what comes later than that is dropped before it gets here. So nothing in the state grows without end: recent
    events by cap and days, ids by the watermark's delay, counters by counter_days; a timer clears what is due, also
    of users of whom nothing more comes. Output: a row for each profile that changed, with its events before and after.

    A profile is one value, read and written once a batch: each call to the store is a message between processes.
    """

    STATE = (
        "recent array<struct<us:bigint,event_id:bigint,event_type:string,campaign_id:int>>, seen array<struct<event_id:bigint,us:bigint>>, "
        "counters array<struct<campaign_id:int,day:int,n:bigint>>, categories array<struct<provider_id:int,category_id:string,us:bigint>>, total bigint, due bigint"
    )

    def __init__(self, cap: int, days: int | None, counter_days: int, horizon_us: int):
        self.cap, self.days, self.counter_days, self.horizon_us = cap, days, counter_days, horizon_us

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.profile = handle.getValueState("profile", self.STATE)

    def _load(self) -> None:
        recent, seen, counters, categories, self.total, self.due = self.profile.get() or ((), (), (), (), 0, 0)
        self.recent, self.seen = [tuple(r) for r in recent], dict(map(tuple, seen))
        self.counters, self.categories = {(c, day): n for c, day, n in counters}, {(p, c): us for p, c, us in categories}

    def _store(self) -> None:
        flat = lambda x: [(*k, v) for k, v in x.items()]
        self.profile.update((self.recent, list(self.seen.items()), flat(self.counters), flat(self.categories), self.total, self.due))

    def handleInputRows(self, key, rows, timerValues):
        self._load()
        before = list(self.recent)
        for r in rows:
            if r.event_type == ASSIGNED:
                self.categories[r.provider_id, r.category_id] = r.us
            elif r.event_id not in self.seen:
                self.seen[r.event_id] = r.us
                self.total += 1
                self.recent.append((r.us, r.event_id, r.event_type, r.campaign_id))
                at = (r.campaign_id, r.us // DAY_US)
                self.counters[at] = self.counters.get(at, 0) + 1
        if self.recent:
            self.recent.sort(reverse=True)
            self.recent = self._kept(self.recent, self.recent[0][0])
            self._wait(self.recent[0][0])
        self._clear(timerValues)
        self._store()
        yield self._row(key, before, "updated")

    def _kept(self, recent, now):
        if self.days is not None:
            recent = [r for r in recent if r[0] > now - self.days * DAY_US]
        return recent[: self.cap]

    def _wait(self, newest) -> None:
        """One timer, for when the newest event's id needs no keeping and, where events expire, it is too old."""
        due = (newest + max(self.horizon_us, (self.days or 0) * DAY_US)) // 1000 + 1
        if due != self.due:
            if self.due:
                self.handle.deleteTimer(self.due)
            self.handle.registerTimer(due)
            self.due = due

    def _clear(self, timerValues) -> int:
        """Ids and counters that the watermark has passed; after a batch's rows, as later ones are dropped from the next batch on."""
        mark = timerValues.getCurrentWatermarkInMs() * 1000
        self.seen = {k: us for k, us in self.seen.items() if us >= mark}
        self.counters = {k: n for k, n in self.counters.items() if k[1] >= mark // DAY_US - self.counter_days}
        return mark

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):
        self._load()
        before, mark, self.due = list(self.recent), self._clear(timerValues), 0
        if self.days is not None:
            self.recent = self._kept(before, mark)
            if self.recent:
                self._wait(self.recent[0][0])
        self._store()
        if self.days is not None:
            yield self._row(key, before, "updated" if self.recent else "expired")

    def _row(self, key, before, change):
        rows = lambda x: [dict(zip(("us", "event_id", "event_type", "campaign_id"), r)) for r in x]
        categories = [{"provider_id": p, "category_id": c} for p, c in self.categories]
        return Row(user_id=key[0], before=rows(before), after=rows(self.recent), categories=categories, counted=self.total, change=change)

    def close(self) -> None:
        pass


#: Kind of a row that brings a category of a user from offline data, not an event.
ASSIGNED = "assigned"
_EVENTS = "array<struct<us:bigint,event_id:bigint,event_type:string,campaign_id:int>>"


def update_profiles(stream: DataFrame, cap: int = 10, days: int | None = None, counter_days: int = 400, delay_days: int = 16, assigned: DataFrame | None = None) -> DataFrame:
    """Profiles kept at the server: only new events travel, by user, into state (RocksDB).

    assigned: offline data replicated over the same bus (ts of delivery, user_id, provider_id, category_id). delay_days:
    how late an event may come; until then it is known again.
    """
    spark = stream.sparkSession
    ship_code(spark)
    cloudpickle.register_pickle_by_value(sys.modules[__name__])  # the processor's first process doesn't get shipped code
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    campaign = F.coalesce(F.get_json_object("props", "$.k").cast("int"), F.lit(-1))
    rows = stream.select("ts", "user_id", "event_id", "event_type", campaign.alias("campaign_id"), F.lit(0).alias("provider_id"), F.lit("").alias("category_id"))
    if assigned is not None:
        none = F.lit(0).cast("bigint")
        rows = rows.unionByName(assigned.select("ts", "user_id", none.alias("event_id"), F.lit(ASSIGNED).alias("event_type"), F.lit(-1).alias("campaign_id"), "provider_id", "category_id"))
    rows = rows.withWatermark("ts", f"{delay_days} days").withColumn("us", F.unix_micros("ts"))
    return rows.groupBy("user_id").transformWithState(
        statefulProcessor=Profile(cap, days, counter_days, delay_days * DAY_US),
        outputStructType=f"user_id bigint, before {_EVENTS}, after {_EVENTS}, categories array<struct<provider_id:int,category_id:string>>, counted bigint, change string",
        outputMode="Update", timeMode="EventTime",
    )


def tables_of(events: str) -> dict:
    """The nested tables of a profile, out of one list of recent events."""
    ts = lambda x: F.timestamp_micros(x["us"]).cast("timestamp_ntz")
    of = lambda *kinds: F.filter(events, lambda x: x["event_type"].isin(*kinds))
    row = lambda x: F.struct(ts(x).alias("ts"), x["event_id"].alias("event_id"), x["campaign_id"].alias("campaign_id"), x["event_type"].alias("kind"))
    return {"impressions": F.transform(of("view"), row), "clicks": F.transform(of("click"), row), "actions": F.transform(of("purchase", "signup"), row)}


def membership_changes(updates: DataFrame, defs: dict[int, object]) -> DataFrame:
    """(user_id, segment_id, change) of every profile update: segment expressions on what was and on what is.

    updates come from update_profiles; expressions may ask for impressions, clicks, actions and categories.
    """
    was = updates.withColumns(tables_of("before")).withColumn("_was", F.when(F.size("before") > 0, segments.member_ids(defs)).otherwise(F.array().cast("array<int>")))
    now = was.withColumns(tables_of("after")).withColumn("_is", F.when(F.size("after") > 0, segments.member_ids(defs)).otherwise(F.array().cast("array<int>")))
    tag = lambda ids, change: F.transform(ids, lambda i: F.struct(i.alias("segment_id"), F.lit(change).alias("change")))
    return now.select("user_id", F.inline(F.concat(tag(F.array_except("_is", "_was"), "enter"), tag(F.array_except("_was", "_is"), "leave"))))


def replicate(spark: SparkSession, logs: dict[str, str], state: str, delay: str = "30 days") -> dict[str, str]:
    """Deliver the event logs of all sites to every site: a query each; returns the sites' folders.

    An event is written once at a site, however often and in however many logs and batches it comes within the delay.
    """
    out = {}
    for site in logs:
        target = f"{state}/{site}"
        every = reduce(DataFrame.unionByName, (read_events(spark, path) for path in logs.values()))
        once = every.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])
        run_to_end(once, lambda b, i, target=target: b.write.mode("overwrite").parquet(f"{target}/batch={i:06d}"), checkpoint=f"{state}/checkpoint-{site}")
        out[site] = target
    return out


def plan_replicas(ids: DataFrame, rings: dict[str, list], local_r: int) -> DataFrame:
    """(user_id, site, node, replica): a copy of each profile on local_r different nodes of every site; rings: site -> its ring."""
    parts = [ring.locate(ids, r, local_r).withColumn("site", F.lit(site)) for site, r in rings.items()]
    return reduce(DataFrame.unionByName, parts).select("user_id", "site", "node", "replica")


def late_rows(stream: DataFrame, delay_seconds: int, sink, late_sink, state: str) -> StreamingQuery:
    """Rows older than the newest time so far less the delay go to late_sink; the mark moves after each batch.

    Marks are written by batch, so a query that is started again goes on with them, and a repeated batch has its own.
    """
    spark, schema = stream.sparkSession, "batch bigint, us bigint"

    def split(batch: DataFrame, i: int) -> None:
        us = F.unix_micros("ts")
        known = spark.read.schema(schema).json(f"{state}/marks").where(F.col("batch") < i).agg(F.max("us")).first()[0] if exists(spark, f"{state}/marks") else None
        limit = F.lit(known - delay_seconds * 1_000_000 if known is not None else -(2**62))
        sink(batch.where(us >= limit), i)
        late_sink(batch.where(us < limit), i)
        newest = batch.agg(F.max(us)).first()[0]
        mark = max((x for x in (newest, known) if x is not None), default=None)
        spark.createDataFrame([(i, mark)], schema).coalesce(1).write.mode("overwrite").json(f"{state}/marks/id={i}")

    return run_to_end(stream, split, checkpoint=f"{state}/checkpoint")


def export(members: DataFrame, mapping: DataFrame, partner: int, path: str) -> None:
    """Memberships for one partner, under that partner's ids."""
    ids = mapping.where(F.col("partner_id") == partner).select("user_id", "provider_user_id")
    members.join(ids, "user_id").select(F.col("provider_user_id").alias("partner_user_id"), "segment_id").write.mode("overwrite").json(path)


def sync_definitions(spark: SparkSession, defs: DataFrame, folder: str) -> None:
    """Campaign and segment definitions for the buying side: a version of a small table."""
    publish(defs.coalesce(1), folder)


def with_definitions(stream: DataFrame, folder: str, on: str, sink) -> StreamingQuery:
    """Each micro-batch joined with the definitions that are the latest when it starts."""
    spark = stream.sparkSession
    return run_to_end(stream, lambda batch, i: sink(batch.join(latest(spark, folder), on), i))
