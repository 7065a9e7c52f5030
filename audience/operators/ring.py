"""Placement of keys on nodes: consistent hashing with virtual nodes and replicas, and the modulo rule beside it."""

from __future__ import annotations

import hashlib
from bisect import bisect_left

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from audience.sources.shared import ship_code


def position(text: str) -> int:
    return int.from_bytes(hashlib.blake2b(text.encode(), digest_size=8).digest(), "big")


def build(nodes: list[str], vnodes: int = 64) -> list[tuple[int, str]]:
    """Sorted (position, node): nodes * vnodes entries."""
    return sorted((position(f"{n}#{k}"), n) for n in nodes for k in range(vnodes))


def owners(key, ring: list[tuple[int, str]], replicas: int) -> list[str]:
    """The first distinct nodes at or after the key's position, round the ring."""
    at, out = bisect_left(ring, (position(f"key:{key}"), "")), []
    for k in range(len(ring)):
        node = ring[(at + k) % len(ring)][1]
        if node not in out:
            out.append(node)
            if len(out) == replicas:
                break
    return out


def locate(ids: DataFrame, ring: list[tuple[int, str]], replicas: int = 1, key: str = "user_id") -> DataFrame:
    """(key, replica, node): the ring goes to all tasks; its size is nodes times virtual nodes."""
    ship_code(ids.sparkSession)

    @F.pandas_udf("array<string>")
    def place(keys):
        return keys.map(lambda x: owners(x, ring, replicas))

    return ids.select(key, F.posexplode(place(F.col(key))).alias("replica", "node"))


def moved(before: DataFrame, after: DataFrame, key: str = "user_id") -> DataFrame:
    """(keys, moved): first replicas that a change of nodes puts elsewhere; one row."""
    a, b = before.where("replica = 0").select(key, F.col("node").alias("was")), after.where("replica = 0").select(key, "node")
    return a.join(b, key).agg(F.count("*").alias("keys"), F.count_if(F.col("was") != F.col("node")).alias("moved"))


def moved_by_modulo(ids: DataFrame, n: int, m: int, key: str = "user_id") -> DataFrame:
    return ids.agg(F.count("*").alias("keys"), F.count_if(F.pmod(F.col(key), F.lit(n)) != F.pmod(F.col(key), F.lit(m))).alias("moved"))


def failover(placement: DataFrame, dead: list[str], key: str = "user_id") -> DataFrame:
    """Who serves each key when some nodes are down: the first of its replicas that lives."""
    return placement.where(~F.col("node").isin(*dead)).groupBy(key).agg(F.min_by("node", "replica").alias("node"))
