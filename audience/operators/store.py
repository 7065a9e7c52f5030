"""The nested profile store: one row per user, built, sharded, merged with a day's delta, and published."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from audience.sources.shared import content_bytes, exists, scratch, temporary


def build_profiles(users: DataFrame, entities: dict[str, tuple[DataFrame, str, list[str]]], key: str = "user_id", span: str | None = "ts", keep_idle: bool = False) -> DataFrame:
    """users with an array column per entity, rows in the given order.

    entities: name -> (rows, their key column, order columns). All rows go into one table tagged by entity, so
    there is a single exchange by user, not one join per entity. span names the time from which first_ts and
    last_ts come. Users without any row are left out unless keep_idle.
    """
    attributes = [c for c in users.columns if c != key]
    tagged = [users.select(key, F.struct(*attributes).alias("_attributes"))]
    for name, (rows, own_key, order) in entities.items():
        fields = [c for c in rows.columns if c != own_key]
        sort = F.struct(*(F.col(c).alias(f"o{k}") for k, c in enumerate(order)))
        time = [F.col(span).cast("timestamp_ntz").alias("_ts")] if span and span in rows.columns else []
        tagged.append(rows.select(F.col(own_key).alias(key), F.struct(sort.alias("o"), F.struct(*fields).alias("r")).alias(name), *time))
    both = tagged[0]
    for t in tagged[1:]:
        both = both.unionByName(t, allowMissingColumns=True)
    if "_ts" not in both.columns:
        both = both.withColumn("_ts", F.lit(None).cast("timestamp_ntz"))
    lists = [F.transform(F.array_sort(F.collect_list(name)), lambda x: x["r"]).alias(name) for name in entities]
    out = both.groupBy(key).agg(F.first("_attributes", ignorenulls=True).alias("_a"), F.min("_ts").alias("first_ts"), F.max("_ts").alias("last_ts"), *lists)
    if not keep_idle:
        used = F.lit(False)
        for name in entities:
            used = used | (F.size(name) > 0)
        out = out.where(used)
    spans = ["first_ts", "last_ts"] if span else []
    return out.where("_a IS NOT NULL").select(key, *(F.col(f"_a.{c}").alias(c) for c in attributes), *spans, *entities)


def nest(child: DataFrame, parent: DataFrame, key: str, name: str, parent_key: str) -> DataFrame:
    """parent with an array of its child rows, sorted by all their columns; childless parents have an empty one."""
    fields = [c for c in child.columns if c != key]
    lists = child.groupBy(F.col(key).alias(parent_key)).agg(F.array_sort(F.collect_list(F.struct(*fields))).alias(name))
    out = parent.join(lists, parent_key, "left")
    return out.withColumn(name, F.coalesce(name, F.array().cast(lists.schema[name].dataType)))


def flatten(profiles: DataFrame, path: str, keep: list[str], outer: bool = False) -> DataFrame:
    """The rows of a nested table with upper columns kept: the inverse of building; no shuffle."""
    explode = F.inline_outer if outer else F.inline
    at = profiles
    parts = path.split(".")
    for depth, part in enumerate(parts):
        columns = keep if depth == 0 else [c for c in at.columns if c != part]
        at = at.select(*columns, explode(F.col(part)))
    return at


def shard_of(key, n: int):
    return F.pmod(key, F.lit(n)).cast("int")


def write(profiles: DataFrame, table_name: str, shards: int, key: str = "user_id", options: dict[str, str] | None = None, columns: dict[str, dict[str, str]] | None = None) -> None:
    """A bucketed, sorted Parquet table with one file per bucket: equal shard rule wherever key and number are equal.

    columns: leaf (dotted) -> what holds for it alone, as dictionary or bloom ("true" or "false"): dictionaries are how
    Parquet makes a column small before the table's one codec (options: compression) is run over its pages.
    """
    writer = profiles.repartition(shards, key).write.format("parquet").mode("overwrite").bucketBy(shards, key).sortBy(key)
    names = {"dictionary": "parquet.enable.dictionary", "bloom": "parquet.bloom.filter.enabled"}
    own = {f"{names[k]}#{parquet_path(profiles.schema, leaf)}": v for leaf, x in (columns or {}).items() for k, v in x.items()}
    for name, value in {"compression": "zstd", **own, **(options or {})}.items():
        writer = writer.option(name, value)
    writer.saveAsTable(table_name)


def parquet_path(schema: T.StructType, leaf: str) -> str:
    """A dotted leaf as Parquet names it: with the two levels that a list has in between."""
    out, at = [], schema
    for name in leaf.split("."):
        kind = at[name].dataType
        out.append(name)
        while isinstance(kind, T.ArrayType):
            out += ["list", "element"]
            kind = kind.elementType
        at = kind
    return ".".join(out)


def check_compatible(a: Store, b: Store) -> None:
    """Merging needs the same shards, the same rule and the same columns on both sides."""
    if (a.buckets, a.key) != (b.buckets, b.key):
        raise ValueError(f"shards differ: {a.buckets} by {a.key} and {b.buckets} by {b.key}")
    if a.schema.simpleString() != b.schema.simpleString():
        raise ValueError("columns differ")


def merge(current: DataFrame, delta: DataFrame, key: str = "user_id", policy: str = "newer") -> DataFrame:
    """One store of both: users of either, nested tables concatenated, current first.

    Scalars: the delta's where it has one (policy newer) or the current's (older); first_ts and last_ts widen.
    Over two tables bucketed and sorted alike the join needs neither exchange nor sort.
    """
    a, b = current.alias("a"), delta.alias("b")
    joined = a.join(b, F.col(f"a.{key}") == F.col(f"b.{key}"), "full_outer")
    out = [F.coalesce(F.col(f"a.{key}"), F.col(f"b.{key}")).alias(key)]
    for f in current.schema:
        x, y = F.col(f"a.{f.name}"), F.col(f"b.{f.name}")
        if f.name == key:
            continue
        if isinstance(f.dataType, T.ArrayType):
            empty = F.array().cast(f.dataType)
            out.append(F.concat(F.coalesce(x, empty), F.coalesce(y, empty)).alias(f.name))
        elif f.name in ("first_ts", "last_ts"):
            out.append((F.least if f.name == "first_ts" else F.greatest)(x, y).alias(f.name))
        else:
            out.append(F.coalesce(*((y, x) if policy == "newer" else (x, y))).alias(f.name))
    return joined.select(*out)


def merge_by_group(current: DataFrame, delta: DataFrame, key: str = "user_id") -> DataFrame:
    """The same by grouping, for contrast: every list of both stores is shuffled."""
    tag = lambda df, n: df.withColumn("_age", F.lit(n))
    both = tag(current, 0).unionByName(tag(delta, 1))
    out = []
    for f in current.schema:
        if f.name == key:
            continue
        if isinstance(f.dataType, T.ArrayType):
            out.append(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("_age", F.col(f.name).alias("rows")))), lambda x: x["rows"])).alias(f.name))
        elif f.name in ("first_ts", "last_ts"):
            out.append((F.min if f.name == "first_ts" else F.max)(f.name).alias(f.name))
        else:
            out.append(F.max_by(f.name, F.when(F.col(f.name).isNotNull(), F.col("_age"))).alias(f.name))
    return both.groupBy(key).agg(*out).select(*current.columns)


def publish(df: DataFrame, folder: str) -> str:
    """Write a new version beside the old ones and then point to it; readers never see half a store.

    Versions are numbered, each one more than the last there is; of two writers at a time the later path counts.
    """
    spark = df.sparkSession
    path = f"{folder}/{scratch(spark).rsplit('-', 1)[1]}"
    df.write.parquet(path)
    last = _versions(spark, folder).agg(F.coalesce(F.max("version"), F.lit(0))).first()[0]
    entry = spark.createDataFrame([(last + 1, path)], "version bigint, path string")
    entry.coalesce(1).write.mode("append").json(f"{folder}/versions")
    return path


def _versions(spark: SparkSession, folder: str) -> DataFrame:
    schema = "version bigint, path string"
    return spark.read.schema(schema).json(f"{folder}/versions") if exists(spark, f"{folder}/versions") else spark.createDataFrame([], schema)


def latest(spark: SparkSession, folder: str) -> DataFrame:
    """The version that was published last."""
    return spark.read.parquet(_versions(spark, folder).orderBy(F.desc("version"), F.desc("path")).first().path)


def prune(schema: T.StructType, leaves: set[str], at: str = "") -> T.StructType:
    """The part of a nested schema that the dotted leaves name; a name with fields below it stands for all of them."""
    out = []
    for f in schema.fields:
        path = f"{at}{f.name}"
        inner = f.dataType.elementType if isinstance(f.dataType, T.ArrayType) else f.dataType
        if path in leaves:
            out.append(f)
        elif isinstance(inner, T.StructType) and any(x.startswith(f"{path}.") for x in leaves):
            small = prune(inner, leaves, f"{path}.")
            out.append(T.StructField(f.name, T.ArrayType(small) if isinstance(f.dataType, T.ArrayType) else small))
    return T.StructType(out)


class Store:
    """A written nested store; frame(leaves) reads no other columns, at any depth.

    buckets: the store is bucketed and sorted by its key in so many shards, and frames keep that partitioning, so
    whatever is done user by user needs no exchange. parts: columns that folders hold, first of all tests in `where`
    (SQL on them), which skip folders that can't match; frames don't have them.
    """

    def __init__(self, spark: SparkSession, path: str, schema: T.StructType, key: str = "user_id", buckets: int = 0, parts: T.StructType | None = None, where: tuple[str, ...] = ()):
        self.spark, self.path, self.schema, self.key = spark, path, schema, key
        self.buckets, self.parts, self.where = buckets, parts, where
        self._tables: dict[str, str] = {}

    @classmethod
    def of(cls, df: DataFrame, key: str = "user_id", shards: int | None = None, **options) -> Store:
        """df written as a bucketed store; shards as many as shuffle partitions unless given."""
        spark, path = df.sparkSession, scratch(df.sparkSession)
        shards = shards or int(spark.conf.get("spark.sql.shuffle.partitions"))
        out = cls(spark, path, df.schema, key, shards)
        name = out._name()
        write(df, name, shards, key, {"path": path, "compression": "snappy", **options})
        out._tables[df.schema.simpleString()] = name
        temporary(spark, path, name)
        return out

    @staticmethod
    def _name() -> str:
        return f"audience_{uuid.uuid4().hex}"

    def _table(self, schema: T.StructType) -> str:
        """A catalog entry with part of the schema over the same files: how a pruned frame keeps its buckets."""
        text = schema.simpleString()
        if text not in self._tables:
            name, columns = self._name(), ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema)
            self.spark.sql(f"CREATE TABLE {name} ({columns}) USING parquet CLUSTERED BY ({self.key}) SORTED BY ({self.key}) INTO {self.buckets} BUCKETS LOCATION '{self.path}'")
            temporary(self.spark, None, name)
            self._tables[text] = name
        return self._tables[text]

    def frame(self, leaves: set[str] | None = None) -> DataFrame:
        schema = self.schema if leaves is None else prune(self.schema, leaves | {self.key})
        if self.buckets:
            return self.spark.table(self._table(schema))
        df = self.spark.read.schema(T.StructType([*schema.fields, *(self.parts or [])])).parquet(self.path)
        for test in self.where:
            df = df.where(test)
        return df.select(*schema.names)

    def part(self, *where: str) -> Store:
        """The store's rows in the folders that the tests leave."""
        return Store(self.spark, self.path, self.schema, self.key, 0, self.parts, (*self.where, *where))

    def bytes(self) -> int:
        """Bytes of the files that a frame reads: of those folders only that the tests leave."""
        if not self.where:
            return content_bytes(self.spark, self.path)
        df = self.spark.read.schema(T.StructType([*self.schema.fields, *self.parts])).parquet(self.path)
        for test in self.where:
            df = df.where(test)
        sizes = df.select("_metadata.file_path", "_metadata.file_size").distinct()
        return sizes.agg(F.coalesce(F.sum("file_size"), F.lit(0))).first()[0]
