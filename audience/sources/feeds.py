"""Provider files of any of Spark's formats, with broken rows set apart; a provider's own protocol as a data source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from audience.sources.shared import materialize, ship_code

BROKEN = "_corrupt_record"


def read_provider(spark: SparkSession, path: str | list[str], fmt: str, schema: T.StructType, **options: str) -> tuple[DataFrame, DataFrame]:
    """(good rows, broken rows as text): csv, json and xml keep what can't be read; parquet and orc can't break.

    Several paths are one read, planned together, not a loop of jobs. Text formats are parsed once and written,
    since Spark doesn't answer queries on the broken rows alone from raw text.
    """
    if fmt in ("parquet", "orc"):
        df = spark.read.format(fmt).schema(schema).options(**options).load(path)
        return df, df.select(F.lit(None).cast("string").alias(BROKEN)).where("false")
    if fmt == "text":
        df = spark.read.text(path)
        return df, df.select(F.col("value").alias(BROKEN)).where("false")
    wide = T.StructType([*schema.fields, T.StructField(BROKEN, T.StringType())])
    df = materialize(spark.read.format(fmt).schema(wide).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", BROKEN).options(**options).load(path))
    return df.where(f"{BROKEN} IS NULL").drop(BROKEN), df.where(f"{BROKEN} IS NOT NULL").select(BROKEN)


def ingest_many(spark: SparkSession, jobs: list[tuple], provider_col: str = "provider_id") -> tuple[DataFrame, DataFrame]:
    """Feeds (provider_id, path, format, schema, rename: our name -> theirs) in one shape: good rows and broken ones of all."""
    good, bad = None, None
    for provider, path, fmt, schema, rename in jobs:
        rows, broken = read_provider(spark, path, fmt, schema)
        rows = rows.select(F.lit(provider).alias(provider_col), *(F.col(theirs).alias(ours) for ours, theirs in rename.items()))
        broken = broken.withColumn(provider_col, F.lit(provider))
        good, bad = (rows, broken) if good is None else (good.unionByName(rows, allowMissingColumns=True), bad.unionByName(broken))
    return good, bad


class _Part(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.rows, self.parts = int(options.get("rows", 100)), int(options.get("partitions", 4))
        self.provider = int(options.get("provider", 1))

    def partitions(self):
        step = -(-self.rows // self.parts)
        return [_Part(a, min(a + step, self.rows)) for a in range(0, self.rows, step)]

    def read(self, part):
        for k in range(part.first, part.last):
            yield self.provider, k * 7 + 3, f"kind-{k % 5}"


class ProviderFeed(DataSource):
    """A feed behind a protocol of its own, read in parallel slices; here the protocol just counts."""

    @classmethod
    def name(cls):
        return "provider_feed"

    def schema(self):
        return "provider_id int, provider_user_id bigint, category_id string"

    def reader(self, schema):
        return _Reader(self.options)


def register_feed(spark: SparkSession) -> None:
    ship_code(spark)
    spark.dataSource.register(ProviderFeed)
