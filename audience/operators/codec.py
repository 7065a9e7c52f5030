"""Columns of nested tables as header and payload: positions and counts per level, and the values in one run."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def sub_headers(profiles: DataFrame, outer: str, inner: str, shards: int, key: str = "user_id") -> DataFrame:
    """(shard, level, idx, start, cnt) of a column two lists deep, whose values are numbered through a shard.

    Level 1 has an entry a user, level 2 one an outer record; start is the number of values before it. An entry
    without values has the current position and count 0. Running sums are over one shard, in user order.
    """
    shard = F.pmod(F.col(key), F.lit(shards)).cast("int").alias("shard")
    sizes = F.transform(outer, lambda x: F.size(x[inner]))
    users = profiles.select(shard, F.col(key), F.aggregate(sizes, F.lit(0), lambda a, n: a + n).cast("bigint").alias("cnt"))
    records = profiles.select(shard, F.col(key), F.posexplode(sizes).alias("pos", "n")).select("shard", key, "pos", F.col("n").cast("bigint").alias("cnt"))

    def entries(rows, level, order):
        w = Window.partitionBy("shard").orderBy(*order)
        before = F.coalesce(F.sum("cnt").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        return rows.select("shard", F.lit(level).alias("level"), (F.row_number().over(w) - 1).cast("bigint").alias("idx"), before.alias("start"), "cnt")

    return entries(users, 1, [key]).unionAll(entries(records, 2, [key, "pos"]))


def encode(profiles: DataFrame, outer: str, inner: str, leaf: str, shards: int, key: str = "user_id", chunk_values: int = 1 << 16) -> DataFrame:
    """Rows (shard, chunk, users, level2, payload): headers and values of about chunk_values values each, whole users.

    users has an entry a user: its key, start and cnt in the payload, and first and children in level2, which has
    (start, cnt) an outer record. Decoding needs no separators; children tells empty lists apart, which positions
    alone can't. A shard is numbered by user, cut into chunks, and each chunk is gathered by itself.
    """
    rows = profiles.select(
        F.pmod(F.col(key), F.lit(shards)).cast("int").alias("shard"), F.col(key),
        F.transform(outer, lambda x: F.transform(x[inner], lambda y: y[leaf])).alias("lists"),
    )
    rows = rows.withColumn("cnt", F.aggregate("lists", F.lit(0), lambda a, x: a + F.size(x)))
    before = lambda c, *by: F.coalesce(F.sum(c).over(Window.partitionBy(*by).orderBy(key).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rows = rows.withColumn("chunk", F.floor(before("cnt", "shard") / chunk_values).cast("int"))
    rows = rows.withColumns({"start": before("cnt", "shard", "chunk"), "first": before(F.size("lists"), "shard", "chunk"), "children": F.size("lists")})
    entry = F.struct(key, "start", "cnt", "first", "children")
    users = rows.groupBy("shard", "chunk").agg(F.array_sort(F.collect_list(entry)).alias("users"), F.array_sort(F.collect_list(F.struct(key, "lists"))).alias("rows"))
    lists = F.flatten(F.transform("rows", lambda r: r["lists"]))
    flat = users.select("shard", "chunk", "users", lists.alias("lists"))
    counts = flat.select("shard", "chunk", F.posexplode(F.transform("lists", lambda x: F.size(x))).alias("i", "cnt"))
    starts = F.coalesce(F.sum("cnt").over(Window.partitionBy("shard", "chunk").orderBy("i").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    level2 = counts.withColumn("start", starts).groupBy("shard", "chunk").agg(F.array_sort(F.collect_list(F.struct("i", "start", "cnt"))).alias("e"))
    level2 = level2.select("shard", "chunk", F.transform("e", lambda x: F.struct(x["start"].cast("int").alias("start"), x["cnt"].alias("cnt"))).alias("level2"))
    empty = F.array().cast(level2.schema["level2"].dataType)
    whole = flat.select("shard", "chunk", "users", F.flatten("lists").alias("payload")).join(level2, ["shard", "chunk"], "left")
    return whole.select("shard", "chunk", "users", F.coalesce("level2", empty).alias("level2"), "payload")


def decode(encoded: DataFrame, key: str = "user_id") -> DataFrame:
    """(user, lists): the nested lists, cut out of the payload by the deepest header and grouped by the next."""
    cut = lambda e: F.when(e["cnt"] > 0, F.slice("payload", e["start"] + 1, e["cnt"])).otherwise(F.slice("payload", F.lit(1), F.lit(0)))
    entries = lambda u: F.when(u["children"] > 0, F.slice("level2", (u["first"] + 1).cast("int"), u["children"])).otherwise(F.slice("level2", F.lit(1), F.lit(0)))
    return encoded.select(F.inline(F.transform("users", lambda u: F.struct(u[key].alias(key), F.transform(entries(u), cut).alias("lists")))))
