"""Credit of an action for the touches before it: rule-based models, data-driven ones, and providers of attributes."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MODELS = ("last_touch", "last_click", "first_touch", "linear", "time_decay", "position")


def weights(model: str, touches: Column, action_ts: Column, half_life_days: float = 7.0) -> Column:
    """An array of credits, one a touch in time order, that add up to 1."""
    n = F.size(touches)
    one_at = lambda at: F.transform(touches, lambda x, i: F.when(i == at, 1.0).otherwise(0.0))
    if model == "last_touch":
        return one_at(n - 1)
    if model == "first_touch":
        return one_at(F.lit(0))
    if model == "linear":
        return F.transform(touches, lambda x: 1.0 / n)
    if model == "last_click":
        clicks = F.transform(touches, lambda x, i: F.when(x["event_type"] == "click", i))
        return one_at(F.coalesce(F.array_max(clicks), n - 1))
    if model == "time_decay":
        age = lambda x: (F.unix_micros(action_ts.cast("timestamp")) - F.unix_micros(x["t"].cast("timestamp"))) / F.lit(86_400e6 * half_life_days)
        raw = F.transform(touches, lambda x: F.pow(F.lit(2.0), -age(x)))
        return F.transform(raw, lambda w: w / F.aggregate(raw, F.lit(0.0), lambda a, b: a + b))
    if model == "position":
        middle = F.lit(0.2) / (n - 2)
        return F.transform(touches, lambda x, i: F.when(n == 1, 1.0).when(n == 2, 0.5).when((i == 0) | (i == n - 1), 0.4).otherwise(middle))
    raise ValueError(model)


def apply(paths: DataFrame, model, half_life_days: float = 7.0) -> DataFrame:
    """(action_id, touch_id, channel, credit) for every touch of every path.

    paths: action_id, action_ts, touches (t, event_id, channel, event_type) in time order. model: a name, or a
    function of (touches, action_ts) columns that gives the array of credits.
    """
    credits = model(F.col("touches"), F.col("action_ts")) if callable(model) else weights(model, F.col("touches"), F.col("action_ts"), half_life_days)
    rows = paths.where(F.size("touches") > 0).select("action_id", F.inline(F.arrays_zip(F.col("touches").alias("touch"), credits.alias("credit"))))
    return rows.select("action_id", F.col("touch.event_id").alias("touch_id"), F.col("touch.channel").alias("channel"), "credit")


def apply_all(paths: DataFrame, models=MODELS, half_life_days: float = 7.0) -> DataFrame:
    """(action_id, touch_id, channel, model, credit): all models from one pass over the paths."""
    all_ = [weights(m, F.col("touches"), F.col("action_ts"), half_life_days).alias(m) for m in models]
    rows = paths.where(F.size("touches") > 0).select("action_id", F.inline(F.arrays_zip(F.col("touches").alias("touch"), *all_)))
    each = F.inline(F.array(*(F.struct(F.lit(m).alias("model"), F.col(m).cast("double").alias("credit")) for m in models)))
    return rows.select("action_id", F.col("touch.event_id").alias("touch_id"), F.col("touch.channel").alias("channel"), each)


def report(credits: DataFrame, *by: str) -> DataFrame:
    return credits.groupBy(*(by or ("channel",))).agg(F.sum("credit").alias("credit"))


def sequences(actions: DataFrame, touches: DataFrame, keys: list[str]) -> DataFrame:
    """(steps, converted): the channels of each user and advertiser in order, up to an action or without one."""
    marked = touches.select(*keys, "ts", F.lit(1).alias("side"), "channel").unionAll(actions.select(*keys, "ts", F.lit(0).alias("side"), F.lit(None).cast("string").alias("channel")))
    per_key = marked.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("ts", "side", "channel"))).alias("s"))
    last = F.array_max(F.transform("s", lambda x, i: F.when(x["side"] == 0, i)))
    cut = F.when(last.isNull(), F.col("s")).otherwise(F.slice("s", F.lit(1), F.greatest(last, F.lit(1))))
    steps = F.transform(F.filter(cut, lambda x: x["side"] == 1), lambda x: x["channel"])
    return per_key.select(steps.alias("steps"), last.isNotNull().alias("converted")).where(F.size("steps") > 0)


def transitions(paths: DataFrame) -> DataFrame:
    """(a, b, n): steps from one channel to the next, from the start, and to conversion or to nothing."""
    full = F.concat(F.array(F.lit("(start)")), F.col("steps"), F.array(F.when(F.col("converted"), "(conversion)").otherwise("(null)")))
    pairs = paths.select(F.inline(F.arrays_zip(F.slice(full, F.lit(1), F.size(full) - 1).alias("a"), F.slice(full, F.lit(2), F.size(full) - 1).alias("b"))))
    return pairs.groupBy("a", "b").agg(F.count("*").alias("n"))


def markov(paths: DataFrame) -> DataFrame:
    """(channel, credit): shares of all conversions by how much the chance to convert falls without the channel.

    The transition table has (channels + 3)^2 rows at most; the linear system of that size is solved on the driver.
    """
    spark = paths.sparkSession
    counted = transitions(paths).collect()
    conversions = paths.where("converted").count()
    names = sorted({r.a for r in counted} | {r.b for r in counted} | {"(start)", "(conversion)", "(null)"})
    at = {n: k for k, n in enumerate(names)}
    p = np.zeros((len(names), len(names)))
    for r in counted:
        p[at[r.a], at[r.b]] = r.n
    p /= np.maximum(p.sum(axis=1, keepdims=True), 1)

    def chance(without=None):
        q = p.copy()
        if without is not None:
            q[:, at["(null)"]] += q[:, at[without]]
            q[:, at[without]] = 0
        inner = [k for k, n in enumerate(names) if n not in ("(conversion)", "(null)") and n != without]
        a = np.eye(len(inner)) - q[np.ix_(inner, inner)]
        return float(np.linalg.solve(a, q[inner, at["(conversion)"]])[inner.index(at["(start)"])])

    channels = [n for n in names if not n.startswith("(")]
    whole = chance()
    effects = {c: 1 - chance(c) / whole if whole else 0.0 for c in channels}
    total = sum(effects.values()) or 1.0
    return spark.createDataFrame([(c, e / total * conversions) for c, e in effects.items()], "channel string, credit double")


def shapley(paths: DataFrame) -> DataFrame:
    """(channel, credit): Shapley values of channel sets, whose worth is the conversions of paths within the set.

    Such a worth is a sum over the paths' own sets, each of which counts wherever it is included; its share in the
    value of a channel is then one over the set's size, so no subsets need to be listed.
    """
    sets = paths.where("converted").select(F.array_distinct("steps").alias("s"))
    shares = sets.select(F.explode("s").alias("channel"), (1.0 / F.size("s")).alias("share"))
    return shares.groupBy("channel").agg(F.sum("share").alias("credit"))


def revenue(wins: DataFrame) -> DataFrame:
    """(provider_id, revenue): each win's price shared by its credits; wins has price and credits (provider_id, credit)."""
    return wins.select("price", F.inline("credits")).groupBy("provider_id").agg(F.sum(F.col("price") * F.col("credit")).alias("revenue"))
