"""Segments as expressions over profiles: attribute tests, AND, OR, NOT; membership, and credit of data providers."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from audience.functions.lists import ListFn, compile_list


@dataclass(frozen=True)
class Leaf:
    """A test of one attribute; provider: whose data it uses (None: the buyer's own)."""

    name: str
    test: object  # a function of no arguments that gives the condition
    provider: int | None = None


@dataclass(frozen=True)
class All:
    parts: tuple


@dataclass(frozen=True)
class Any:
    parts: tuple


@dataclass(frozen=True)
class Not:
    part: object


def column(node) -> Column:
    """The condition of a segment; a test on a missing attribute is false."""
    if isinstance(node, Leaf):
        return F.coalesce(node.test(), F.lit(False))
    if isinstance(node, Not):
        return ~column(node.part)
    out = F.lit(isinstance(node, All))
    for p in node.parts:
        out = out & column(p) if isinstance(node, All) else out | column(p)
    return out


def leaves(node, positive: bool = True) -> list[Leaf]:
    """Leaves that stand for something; those under an odd number of NOTs don't."""
    if isinstance(node, Leaf):
        return [node] if positive else []
    if isinstance(node, Not):
        return leaves(node.part, not positive)
    return [x for p in node.parts for x in leaves(p, positive)]


def evaluate(profiles: DataFrame, defs: dict[int, object], key: str = "user_id") -> DataFrame:
    """(user, segment_id) of every membership: one projection, no join. Tests that segments share are made once."""
    shared: dict[Leaf, str] = {}
    for node in defs.values():
        for leaf in _all_leaves(node):
            shared.setdefault(leaf, f"_t{len(shared)}")
    df = profiles.select(key, *(F.coalesce(leaf.test(), F.lit(False)).alias(name) for leaf, name in shared.items()))
    named = {i: _renamed(node, shared) for i, node in defs.items()}
    return df.select(key, F.explode(member_ids(named)).alias("segment_id"))


def member_ids(defs: dict[int, object]) -> Column:
    """The ids of the segments that a profile is in, as an array."""
    return F.filter(F.array(*(F.when(column(n), F.lit(i)) for i, n in defs.items())), lambda x: x.isNotNull())


def _all_leaves(node) -> list[Leaf]:
    if isinstance(node, Leaf):
        return [node]
    return _all_leaves(node.part) if isinstance(node, Not) else [x for p in node.parts for x in _all_leaves(p)]


def _renamed(node, names):
    if isinstance(node, Leaf):
        return Leaf(node.name, lambda n=names[node]: F.col(n), node.provider)
    if isinstance(node, Not):
        return Not(_renamed(node.part, names))
    return type(node)(tuple(_renamed(p, names) for p in node.parts))


def provider_credit(node) -> dict[int, float]:
    """Shares of the providers in a segment that all its attributes must meet: attributes of each over attributes of all."""
    ids = [x.provider for x in leaves(node) if x.provider is not None]
    return {p: ids.count(p) / len(ids) for p in sorted(set(ids))}


def satisfied_credit(node) -> Column:
    """The same for a user and any expression: only leaves that are true, in branches that are true, count."""

    def hits(n, positive=True):
        if isinstance(n, Leaf):
            if n.provider is None or not positive:
                return []
            return [(n.provider, column(n))]
        if isinstance(n, Not):
            return hits(n.part, not positive)
        own = column(n)
        return [(p, c & own) if isinstance(n, Any) else (p, c) for part in n.parts for p, c in hits(part, positive)]

    found = hits(node)
    if not found:
        return F.array().cast("array<struct<provider_id:int,credit:double>>")
    true = F.filter(F.array(*(F.when(c, F.lit(p)) for p, c in found)), lambda x: x.isNotNull())
    return F.transform(F.array_sort(F.array_distinct(true)), lambda p: F.struct(p.cast("int").alias("provider_id"), (F.size(F.filter(true, lambda x: x == p)) / F.size(true)).alias("credit")))


def frequency(path: str, now: str, days: int, ts: str = "ts", **filters) -> Column:
    """Events of a kind within the days before a moment."""
    start, end = F.lit(now).cast("timestamp_ntz") - F.expr(f"INTERVAL {days} DAY"), F.lit(now).cast("timestamp_ntz")
    fn = ListFn("count", path, None, tuple(filters.items()))
    return compile_list(fn, array=F.filter(path, lambda x: (x[ts] >= start) & (x[ts] < end)))


def recency(path: str, now: str, ts: str = "ts", **filters) -> Column:
    """Seconds from the last event of a kind to a moment; null without one."""
    last = compile_list(ListFn("max", path, ts, tuple(filters.items())))
    return F.unix_timestamp(F.lit(now).cast("timestamp_ntz").cast("timestamp")) - F.unix_timestamp(last.cast("timestamp"))


def changes(before: DataFrame, after: DataFrame, key: str = "user_id") -> DataFrame:
    """(user, segment_id, change): who entered and who left between two memberships."""
    a, b = before.withColumn("_was", F.lit(True)), after.withColumn("_is", F.lit(True))
    both = a.join(b, [key, "segment_id"], "full_outer")
    return both.where("_was IS NULL OR _is IS NULL").select(key, "segment_id", F.when(F.col("_is").isNull(), "leave").otherwise("enter").alias("change"))
