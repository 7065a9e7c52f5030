"""Connected components of an edge table by alternating star contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from audience.llm.common import forget, materialize


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0))).first())


def connected_components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(u, v) pairs of orderable nodes -> one row (node, root) for every node that isn't its component's smallest.

    Every round hangs neighbours under the smallest node in reach, first from above and then from below, so
    the number of rounds grows with the logarithm of a component's width. A hub's rows are reduced before
    they are shuffled (minimum) and joined by an ordinary join, which adaptive execution can split; no group
    is collected. An empty table gives an empty result; loops and repeats are harmless.
    """
    spark = edges.sparkSession
    now = materialize(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    mark = _mark(now)
    for _ in range(rounds):
        if mark[0] == 0:
            break
        both = now.union(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v")))
        new = materialize(small.where("u <> v").distinct())
        was, mark = mark, _mark(new)
        forget(spark, now)
        now = new
        if mark == was:
            break
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root"))
