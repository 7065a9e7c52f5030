"""Runtime profiles in batch: small, recent first; policies on events; versions of replicas merged."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from audience.operators.store import Store


def derive(profiles: DataFrame, cap: int = 10, horizon_days: int | None = None, ts: str = "ts") -> DataFrame:
    """Each nested table newest first, at most `cap` rows, none older than the horizon before the profile's last event."""
    out = profiles
    for f in profiles.schema:
        if isinstance(f.dataType, T.ArrayType) and ts in f.dataType.elementType.names:
            rows = F.col(f.name)
            if horizon_days is not None:
                rows = F.filter(rows, lambda x: x[ts] >= F.col("last_ts") - F.expr(f"INTERVAL {horizon_days} DAY"))
            newest = F.array_sort(rows, lambda a, b: F.when(a[ts] > b[ts], -1).when(a[ts] < b[ts], 1).when(a["event_id"] > b["event_id"], -1).when(a["event_id"] < b["event_id"], 1).otherwise(0))
            out = out.withColumn(f.name, F.slice(newest, 1, cap))
    return out


def cap_policy(events: DataFrame, cap: int, per: list[str] | None = None) -> DataFrame:
    """The newest `cap` events of each user (and kind)."""
    w = Window.partitionBy("user_id", *(per or [])).orderBy(F.desc("ts"), F.desc("event_id"))
    return events.withColumn("rn", F.row_number().over(w)).where(F.col("rn") <= cap)


def pre_aggregate(events: DataFrame, keys: list[str]) -> DataFrame:
    """Counters instead of raw events: by user, keys and day."""
    return events.groupBy("user_id", *keys, F.to_date("ts").alias("day")).agg(F.count("*").alias("n"))


def expire(events: DataFrame, now: str, days: int) -> DataFrame:
    return events.where(F.col("ts") >= F.lit(now).cast("timestamp_ntz") - F.expr(f"INTERVAL {days} DAY"))


#: Keys that are looked up as literals at most (buckets and row groups without them are skipped); more are joined.
MOST_LITERALS = 1000


class Layered:
    """A store with profiles put over it: a reader sees each key's last version. A put writes what is put and no more.

    After `most` puts the layers are written as one store. All layers are bucketed alike, so reading needs no exchange.
    """

    def __init__(self, base: Store, layers: tuple[Store, ...] = (), most: int = 4):
        self.base, self.layers, self.most = base, layers, most
        self.key, self.spark, self.schema, self.buckets = base.key, base.spark, base.schema, base.buckets

    def frame(self, leaves: set[str] | None = None) -> DataFrame:
        out = self.base.frame(leaves)
        for layer in self.layers:
            out = out.join(layer.frame(set()), self.key, "left_anti").unionByName(layer.frame(leaves))
        return out

    def put(self, profiles: DataFrame) -> Layered:
        layer = Store.of(profiles.select(*self.schema.names), self.key, self.buckets)
        out = Layered(self.base, (*self.layers, layer), self.most)
        return out if len(out.layers) <= self.most else Layered(Store.of(out.frame(), self.key, self.buckets), (), self.most)


def get(store: Store | Layered, ids: DataFrame, leaves: set[str] | None = None) -> DataFrame:
    """Profiles of some keys: by literals, as far as they are few, else by a join."""
    few = [r[0] for r in ids.select(store.key).distinct().limit(MOST_LITERALS + 1).collect()]
    if len(few) <= MOST_LITERALS:
        return store.frame(leaves).where(F.col(store.key).isin(few)) if few else store.frame(leaves).limit(0)
    return store.frame(leaves).join(ids.select(store.key), store.key, "left_semi")


def put(store: Store | Layered, profiles: DataFrame) -> Layered:
    """The store with the given profiles in place of those of the same keys."""
    return (store if isinstance(store, Layered) else Layered(store)).put(profiles)


def server_update(current: DataFrame, events: DataFrame, cap: int) -> DataFrame:
    """(user_id, events): recent lists with new events taken in where they lie; only new events travel."""
    new = events.groupBy("user_id").agg(F.collect_list(F.struct("ts", "event_id", "event_type")).alias("new"))
    both = current.join(new, "user_id", "full_outer")
    empty = F.array().cast(current.schema["events"].dataType)
    every = F.array_distinct(F.concat(F.coalesce("events", empty), F.coalesce("new", empty)))
    return both.select("user_id", F.slice(F.sort_array(every, asc=False), 1, cap).alias("events"))


def update_bytes(current: DataFrame, events: DataFrame) -> DataFrame:
    """Bytes that travel: server side, the new events; client side, the whole profile of each event, there and back."""
    size = F.length(F.to_json(F.struct("events")))
    profile = current.select("user_id", size.alias("bytes"))
    event = F.length(F.to_json(F.struct("ts", "event_id", "event_type")))
    each = events.select("user_id", event.alias("e")).join(profile, "user_id", "left")
    return each.agg(F.sum("e").alias("server_bytes"), F.sum(F.coalesce("bytes", F.lit(0)) * 2 + F.col("e")).alias("client_bytes"))


def reconcile_versions(replicas: DataFrame) -> DataFrame:
    """(user_id, version, segment, events): one profile out of several versions: all events once, newest scalars."""
    return replicas.groupBy("user_id").agg(F.max("version").alias("version"), F.max_by("segment", "version").alias("segment"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("events")))).alias("events"))


def diff(a: DataFrame, b: DataFrame, key: str = "user_id") -> DataFrame:
    """Keys whose profiles differ between two sites; empty when they have converged."""
    digest = lambda df, n: df.select(key, F.xxhash64(F.to_json(F.struct(*sorted(c for c in df.columns if c != key)))).alias(n))
    return digest(a, "x").join(digest(b, "y"), key, "full_outer").where("NOT (x <=> y)").select(key)
