"""Materialized views: aggregate, vertical, horizontal (deep and shallow), combined; matching, choice, rewriting.

A view matches a query only if rewriting gives the very rows that the full store gives: the source, the queried
table, dates, conditions, list functions, users without rows, and what follows the aggregation all take part.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.ml.clustering import KMeans
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from audience.functions.lists import ListFn, outer
from audience.operators.store import Store, prune
from audience.plans.metrics import compression
from audience.plans.query import DAY, Measure, Query, conclude, describe, plain_measures, required_leaves, used_names
from audience.sources.shared import content_bytes, delete, exists, scratch, temporary


@dataclass(frozen=True)
class Metric:
    """A column of an aggregate view: which measure of which nested table it keeps (kind values: rows whose field isn't null)."""

    path: str
    kind: str
    of: str | None = None


#: How kept measures are put together to coarser groups.
AGAIN = {"count": "sum", "values": "sum", "sum": "sum", "min": "min", "max": "max"}


@dataclass
class AggregateView:
    """Flat: metrics of nested tables by dimensions, written in partitions of the day.

    source is the store that it sums up; metrics name columns. Dimensions are fields of the queried table or of the
    profile; `day` is the day of the event.
    """

    name: str
    store: Store
    dims: tuple[str, ...]
    metrics: dict[str, Metric]
    source: str
    day: str = "day"
    kind: int = 0

    def column(self, path: str, kind: str, of: str | None = None) -> str | None:
        return next((c for c, m in self.metrics.items() if m == Metric(path, kind, of)), None)

    def _dim(self, d) -> str | None:
        return self.day if d is DAY else d if isinstance(d, str) else None

    def needed(self, path: str, m: Measure) -> list[str | None]:
        """The columns that a measure is made of; None for one that the view hasn't."""
        if m.kind == "count":
            return [self.column(path, "values", m.of) if m.of else self.column(path, "count")]
        if m.kind == "avg":
            return [self.column(path, "sum", m.of), self.column(path, "values", m.of)]
        if m.kind == "count_distinct":
            return [m.of if m.of in self.dims else None]
        return [self.column(path, m.kind, m.of)]

    def matches(self, q: Query) -> bool:
        """Grouping, filters and dates within the dimensions, measures made of the metrics of the queried table.

        Distinct users are not additive: exact only where the user is a dimension; a sketch answers approx_distinct.
        """
        if q.store.path != self.source or q.store.where or not q.path or q.lists or q.empty or not q.measures or not self.column(q.path, "count"):
            return False
        if q.days and (self.day not in self.dims or q.time != "ts"):
            return False
        if not {self._dim(d) for d in q.dims.values()} <= set(self.dims):
            return False
        upper = {p.leaf for p in q.preds if p.level == 0}
        own = {p.leaf for p in q.preds if p.level}
        if not (upper | {x.rsplit(".", 1)[1] for x in own} <= set(self.dims) and all(x.rsplit(".", 1)[0] == q.path for x in own)):
            return False
        return all(c is not None for m in plain_measures(q).values() for c in self.needed(q.path, m))

    def bytes(self, q: Query) -> int:
        return self.store.bytes()

    def rewrite(self, q: Query) -> DataFrame:
        df = self.store.frame().where(F.col(self.column(q.path, "count")) > 0)
        if q.days:
            df = df.where(F.col(self.day).between(*(F.lit(d).cast("date") for d in q.days)))
        for p in q.preds:
            df = df.where(p.on(F.col(p.leaf.rsplit(".", 1)[-1])))
        dims = {a: self._dim(d) for a, d in q.dims.items()}
        return conclude(rollup(df, dims, {a: self._again(q.path, m) for a, m in plain_measures(q).items()}), q)

    def _again(self, path: str, m: Measure) -> Column:
        c = [F.col(x) for x in self.needed(path, m)]
        if m.kind == "count":
            return F.coalesce(F.sum(c[0]), F.lit(0))
        if m.kind == "avg":
            return F.try_divide(F.sum(c[0]), F.sum(c[1]))
        if m.kind == "count_distinct":
            return F.countDistinct(c[0])
        if m.kind == "approx_distinct":
            return F.hll_sketch_estimate(F.hll_union_agg(c[0]))
        return getattr(F, AGAIN[m.kind])(c[0])

    def rollup(self, *dims: str) -> DataFrame:
        """All metrics that add up, of all nested tables, by some of the dimensions."""
        return rollup(self.store.frame(), {d: d for d in dims}, {c: getattr(F, AGAIN[m.kind])(c) for c, m in self.metrics.items() if m.kind in AGAIN})


def rollup(df: DataFrame, dims: dict[str, str], measures: dict[str, Column]) -> DataFrame:
    """From finer groups to coarser ones: sums of sums and counts, minima of minima, unions of sketches."""
    return df.groupBy(*(F.col(d).alias(a) for a, d in dims.items())).agg(*(c.alias(a) for a, c in measures.items()))


def summed(rows: DataFrame, dims: tuple[str, ...], metrics: dict[str, Metric], kinds: dict[str, Column]) -> DataFrame:
    """The groups of flat rows; kinds tells which rows are of which nested table, fields have the nested tables' names."""
    out = []
    for c, m in metrics.items():
        own = F.when(kinds[m.path], F.lit(1) if m.of is None else F.col(m.of))
        made = {"count": F.count, "values": F.count, "sum": F.sum, "min": F.min, "max": F.max, "approx_distinct": F.hll_sketch_agg}[m.kind](own)
        out.append(made.alias(c))
    return rows.groupBy(*dims).agg(*out)


def build_aggregate(rows: DataFrame, dims: list[str], metrics: dict[str, Metric], kinds: dict[str, Column], source: Store, day: str = "day", name: str = "by_day") -> AggregateView:
    """Grouped rows, written by day so that a day's delta is a partition of its own."""
    df = summed(rows, tuple(dims), metrics, kinds)
    path = scratch(df.sparkSession)
    df.write.partitionBy(day).parquet(path)
    temporary(df.sparkSession, path)
    schema = T.StructType([f for f in df.schema if f.name != day] + [df.schema[day]])
    return AggregateView(name, Store(df.sparkSession, path, schema, key=dims[0]), tuple(dims), metrics, source.path, day)


def refresh(view: AggregateView, delta: DataFrame, kinds: dict[str, Column]) -> None:
    """Whole days of new rows: each one's groups take the place of what the view had of that day, so a retry changes nothing."""
    df = summed(delta, view.dims, view.metrics, kinds)
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(view.day).parquet(view.store.path)


def leaves_of(schema: T.StructType, at: str = "") -> set[str]:
    out = set()
    for f in schema.fields:
        inner = f.dataType.elementType if isinstance(f.dataType, T.ArrayType) else f.dataType
        out |= leaves_of(inner, f"{at}{f.name}.") if isinstance(inner, T.StructType) else {f"{at}{f.name}"}
    return out


def needs(q: Query) -> set[str] | None:
    """All leaves that a query refers to; None if a function of the row doesn't say what it reads."""
    if any(callable(d) and not getattr(d, "names", None) for d in q.dims.values()):
        return None
    return required_leaves(q, used_names(q)) | {q.store.key}


@dataclass
class PartitionView:
    """A nested view: the leaves it has, of the store that it is made from."""

    name: str
    store: Store
    source: str
    kind: int = 1

    def matches(self, q: Query) -> bool:
        want = needs(q) if q.store.path == self.source and not q.store.where else None
        return want is not None and want <= leaves_of(self.store.schema)

    def input(self, q: Query) -> Store:
        """What is read of the view to answer a query."""
        return self.store

    def bytes(self, q: Query) -> int:
        return self.input(q).bytes()

    def rewrite(self, q: Query) -> DataFrame:
        return replace(q, store=self.input(q)).frame()


@dataclass
class VerticalView(PartitionView):
    """Some leaves of all profiles: coarse, whole nested tables; fine, any leaves."""


def build_vertical(store: Store, leaves: set[str] | None = None, tables: list[str] | None = None, name: str = "vertical") -> VerticalView:
    """tables: whole top-level columns (coarse); leaves: any part of the schema (fine), read and written without a rebuild."""
    return VerticalView(name, Store.of(store.frame(set(tables or leaves)), store.key, store.buckets or None), store.path)


def advise_vertical(workload: list[tuple[frozenset, float]], sizes: dict[str, int], budget: int, coarse: bool = False) -> list[frozenset]:
    """Vertical views for (leaves, frequency) queries within a budget of bytes: greedily what saves most a byte.

    Candidates are the queries' leaf sets and unions of two; coarse takes whole top-level columns. Without a
    view, a query reads the whole store.
    """
    widen = (lambda s: frozenset(x for x in sizes if x.split(".")[0] in {y.split(".")[0] for y in s})) if coarse else (lambda s: frozenset(s))
    size = lambda s: sum(sizes.get(x, 0) for x in s)
    sets = [(widen(s), f) for s, f in workload]
    pool = {s for s, _ in sets} | {a | b for a, _ in sets for b, _ in sets}
    chosen: list[frozenset] = []
    cost = lambda s, views: min([size(v) for v in views if v >= s] + [size(sizes)])
    while True:
        now = sum(f * cost(s, chosen) for s, f in sets)
        room = budget - sum(map(size, chosen))
        options = [(now - sum(f * cost(s, [*chosen, c]) for s, f in sets), c) for c in pool if c not in chosen and size(c) <= room]
        options = [(saved / max(1, size(c)), -size(c), sorted(c), c) for saved, c in options if saved > 0]
        if not options:
            return chosen
        chosen.append(max(options)[-1])


def advised(store: Store, queries: list[tuple[Query, float]], budget: float, coarse: bool = False) -> list[VerticalView]:
    """The views that the advisor chooses for (query, frequency) pairs, built; budget: a share of the store's bytes."""
    sizes = {r.leaf: r.stored_bytes for r in compression(store).collect()}
    every = leaves_of(store.schema)
    wanted = [(frozenset(x for x in needs(q) or every if x in sizes), f) for q, f in queries]
    chosen = advise_vertical(wanted, sizes, int(budget * sum(sizes.values())), coarse)
    return [build_vertical(store, set(s), name=f"advised {k}") for k, s in enumerate(chosen)]


MONTHS = T.StructType([T.StructField("first_month", T.IntegerType()), T.StructField("last_month", T.IntegerType())])


def month(c) -> Column:
    return (F.year(c) * 12 + F.month(c) - 1).cast("int")


def overlapping(store: Store, q: Query) -> Store:
    """Without the folders whose users' life spans miss the query's dates.

    Only where such users can't be in the result: rows of a nested table are asked for, by the time from which life
    spans are, and users without rows don't count.
    """
    if not q.days or not q.path or q.empty or q.time != "ts":
        return store
    first, last = (int(d[:4]) * 12 + int(d[5:7]) - 1 for d in q.days)
    return store.part(f"first_month <= {last}", f"last_month >= {first}")


@dataclass
class DeepView(PartitionView):
    """Nested rows split by an inner attribute, a folder for each value; tables without it are in every part, a user in many."""

    attribute: str = ""
    split: frozenset[str] = field(default_factory=frozenset)

    def value(self, q: Query):
        """The one value of the attribute that the queried table's rows must have; None if the query doesn't say."""
        table = (q.path or "").split(".")[0]
        return next((p.value for p in q.preds if p.op == "=" and p.leaf == f"{table}.{self.attribute}"), None)

    def stays(self, f: ListFn, value) -> bool:
        """Whether all rows that a list function may count are in the part: its table isn't split, or it asks for the same value."""
        same = lambda v: v == value or isinstance(v, outer) and v.name == self.attribute
        return f.path.split(".")[0] not in self.split or any(n == self.attribute and same(v) for n, v in f.filters)

    def matches(self, q: Query) -> bool:
        """Users stand in several parts, so all that a query counts must be in one; users without a row there are in none."""
        value = self.value(q)
        inside = q.path is not None and q.path.split(".")[0] in self.split and value is not None and not q.empty
        return inside and all(self.stays(f, value) for f in q.lists.values()) and super().matches(q)

    def input(self, q: Query) -> Store:
        value = self.value(q)
        return self.store.part(f"part_key = '{value}'" if isinstance(value, str) else f"part_key = {value}")


def split_tables(schema: T.StructType, attribute: str) -> list[str]:
    return [f.name for f in schema if isinstance(f.dataType, T.ArrayType) and attribute in f.dataType.elementType.names]


def split(store: Store, attribute: str, leaves: set[str] | None = None) -> DataFrame:
    """A row per user and value of the attribute (part_key); each table that has it keeps that value's rows only."""
    df = store.frame(leaves)
    tables = split_tables(df.schema, attribute)
    values = F.array_distinct(F.concat(*(F.transform(t, lambda x: x[attribute]) for t in tables)))
    one = df.withColumn("part_key", F.explode(values)).where("part_key IS NOT NULL")
    for t in tables:
        one = one.withColumn(t, F.filter(t, lambda x: x[attribute] == F.col("part_key")))
    return one


def _write_parts(df: DataFrame, by: list[str], key: str) -> str:
    """Folders by value; rows are dealt so that large values get several files of even size and small ones share a task."""
    path = scratch(df.sparkSession)
    df.hint("rebalance", *(F.col(c) for c in by)).sortWithinPartitions(*by, key).write.partitionBy(*by).parquet(path)
    temporary(df.sparkSession, path)
    return path


def build_deep(store: Store, attribute: str, name: str = "deep", leaves: set[str] | None = None) -> DeepView:
    one = split(store, attribute, leaves)
    schema = T.StructType([f for f in one.schema if f.name != "part_key"])
    path = _write_parts(one, ["part_key"], store.key)
    inner = Store(store.spark, path, schema, store.key, parts=T.StructType([one.schema["part_key"]]))
    return DeepView(name, inner, store.path, attribute=attribute, split=frozenset(split_tables(schema, attribute)))


@dataclass
class ShallowView(PartitionView):
    """Each user in one part, by the months of first and last activity; parts that can't overlap a range are skipped."""

    kind: int = 2

    def prune(self, first: str, last: str) -> DataFrame:
        """Users active in a closed range of days: by part, then by row."""
        low, high = (int(d[:4]) * 12 + int(d[5:7]) - 1 for d in (first, last))
        df = self.store.part(f"first_month <= {high}", f"last_month >= {low}").frame()
        end = F.lit(last).cast("timestamp_ntz") + F.expr("INTERVAL 1 DAY")
        return df.where((F.col("first_ts") < end) & (F.col("last_ts") >= F.lit(first).cast("timestamp_ntz")))

    def input(self, q: Query) -> Store:
        return overlapping(self.store, q)


def build_shallow(store: Store, name: str = "shallow", method: str = "month", k: int = 4, leaves: set[str] | None = None) -> ShallowView:
    """month: a grid of first and last months; kmeans: clusters of alike life spans, each with its extent as months."""
    df = store.frame(None if leaves is None else leaves | {"first_ts", "last_ts"})
    if method == "month":
        df = df.withColumn("first_month", month("first_ts")).withColumn("last_month", month("last_ts"))
    else:
        seconds = lambda c: F.unix_timestamp(F.col(c).cast("timestamp")).cast("double")
        spans = VectorAssembler(inputCols=["_a", "_b"], outputCol="_v").transform(df.withColumn("_a", seconds("first_ts")).withColumn("_b", seconds("last_ts")))
        df = KMeans(k=k, seed=1, featuresCol="_v", predictionCol="_c").fit(spans.select("_v")).transform(spans)
        extent = df.groupBy("_c").agg(F.min(month("first_ts")).alias("first_month"), F.max(month("last_ts")).alias("last_month"))
        df = df.join(F.broadcast(extent), "_c").drop("_a", "_b", "_v", "_c")  # k rows
    schema = T.StructType([f for f in df.schema if f.name not in MONTHS.names])
    return ShallowView(name, Store(store.spark, _write_parts(df, MONTHS.names, store.key), schema, store.key, parts=MONTHS), store.path)


@dataclass
class CombinedView(DeepView):
    """Few leaves, of one value of the attribute, by life span."""

    def input(self, q: Query) -> Store:
        return overlapping(super().input(q), q)


def build_combined(store: Store, leaves: set[str], attribute: str, name: str = "combined") -> CombinedView:
    one = split(store, attribute, leaves | {"first_ts", "last_ts"})
    one = one.withColumn("first_month", month("first_ts")).withColumn("last_month", month("last_ts"))
    parts = T.StructType([one.schema["part_key"], *MONTHS])
    schema = prune(store.schema, leaves | {store.key})
    path = _write_parts(one.select(*schema.names, *parts.names), parts.names, store.key)
    return CombinedView(name, Store(store.spark, path, schema, store.key, parts=parts), store.path, attribute=attribute, split=frozenset(split_tables(schema, attribute)))


def match(q: Query, catalog: list) -> list:
    return [v for v in catalog if v.matches(q)]


def choose(q: Query, catalog: list):
    """Aggregate views first, then whatever has fewest bytes to read, then by name; None: the full store."""
    found = match(q, catalog)
    return min(found, key=lambda v: (v.kind != 0, v.bytes(q), v.name)) if found else None


def answer(q: Query, catalog: list) -> DataFrame:
    v = choose(q, catalog)
    return v.rewrite(q) if v else q.frame()


class ResultCache:
    """Small results by what was asked of which version of the store; kept in a folder, so the next session finds them.

    Results of more than `most_bytes` are not kept, and of those kept the `most` last used stay. A question with a
    function of the row that has no label can't be told from others and is never kept.
    """

    def __init__(self, spark, folder: str | None = None, most: int = 128, most_bytes: int = 64 << 20):
        self.spark, self.folder, self.most, self.most_bytes = spark, folder or scratch(spark), most, most_bytes
        self.used: list[str] = []
        self.hits = 0

    def get(self, q: Query) -> DataFrame:
        key = describe(q)
        if key is None:
            return q.frame()
        path, df = f"{self.folder}/{key}", q.frame()
        if exists(self.spark, f"{path}/_SUCCESS"):
            self.hits += 1
        else:
            df.write.mode("overwrite").parquet(path)
            if content_bytes(self.spark, path) > self.most_bytes:
                delete(self.spark, path)
                return df
        self.used = [*(k for k in self.used if k != key), key]
        for old in self.used[: -self.most]:
            delete(self.spark, f"{self.folder}/{old}")
        self.used = self.used[-self.most :]
        out = self.spark.read.schema(df.schema).parquet(path)
        return out.orderBy(*q.order) if q.order else out
