"""Costs that don't depend on the machine: evaluations, emitted rows, scans, exchanges, bytes, balance."""

from __future__ import annotations

import re
import time

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"\bExchange (?:hash|range|single|round)", plan_text(df)))


def scans(df: DataFrame) -> int:
    return len(re.findall(r"FileScan", plan_text(df)))


def read_schema(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: (struct<.*>)", plan_text(df))


def partition_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PartitionFilters: \[([^\]]*)", plan_text(df))


def dependent_cost(profiles: DataFrame, path: str, key: str) -> DataFrame:
    """(strategy, cost): inner rows that the strategies touch, summed over profiles."""
    p = F.size(path).cast("bigint")
    distinct = F.size(F.array_distinct(F.transform(path, lambda x: x[key]))).cast("bigint")
    one = profiles.agg(F.sum(p * p).alias("nested_loop"), F.sum(distinct * p + p).alias("cached_loop"), F.sum(p + p).alias("hash_join"))
    return one.select(F.stack(F.lit(3), F.lit("nested_loop"), "nested_loop", F.lit("cached_loop"), "cached_loop", F.lit("hash_join"), "hash_join").alias("strategy", "cost"))


def counted(df: DataFrame, name: str) -> tuple[DataFrame, Observation]:
    """df that counts the rows which pass through, once an action has run."""
    seen = Observation(name)
    return df.observe(seen, F.count("*").alias("rows")), seen


def balance(df: DataFrame, by: str) -> DataFrame:
    """(parts, rows, largest over mean) of a placement; one row."""
    return df.groupBy(by).agg(F.count("*").alias("n")).agg(F.count("*").alias("parts"), F.sum("n").alias("rows"), (F.max("n") / F.avg("n")).alias("imbalance"))


def campaign(events: DataFrame, cost_per_view: float = 0.002) -> DataFrame:
    """Views, clicks, actions, click rate, conversion, revenue, spend, return by campaign."""
    is_action = F.col("event_type").isin("purchase", "signup")
    out = events.groupBy("campaign_id").agg(F.count_if(F.col("event_type") == "view").alias("views"), F.count_if(F.col("event_type") == "click").alias("clicks"), F.count_if(is_action).alias("actions"), F.coalesce(F.sum(F.when(is_action, F.col("value"))), F.lit(0.0)).alias("revenue"))
    spend = F.col("views") * F.lit(cost_per_view)
    return out.select("*", F.try_divide(F.col("clicks").cast("double"), F.col("views")).alias("ctr"), F.try_divide(F.col("actions").cast("double"), F.col("clicks")).alias("conversion"), F.try_divide(F.col("revenue") - spend, spend).alias("roi"))


def view_ratio(view_bytes: int, store_bytes: int) -> float:
    return view_bytes / max(1, store_bytes)


def compression(store, most_files: int = 64) -> DataFrame:
    """(leaf, raw_bytes, stored_bytes, ratio): what the columns of a store take before and after its codec, from footers.

    Only footers are read, a few kilobytes a file; of a store with more files, those of `most_files` of them.
    """
    jvm, conf = store.spark._jvm, store.spark._jsc.hadoopConfiguration()
    folder = jvm.org.apache.hadoop.fs.Path(store.path)
    files = folder.getFileSystem(conf).listFiles(folder, True)
    raw, stored, read = {}, {}, 0
    while files.hasNext() and read < most_files:
        status = files.next()
        if not status.getPath().getName().endswith(".parquet"):
            continue
        read += 1
        reader = jvm.org.apache.parquet.hadoop.ParquetFileReader.open(jvm.org.apache.parquet.hadoop.util.HadoopInputFile.fromStatus(status, conf))
        for block in reader.getFooter().getBlocks():
            for c in block.getColumns():
                leaf = c.getPath().toDotString().replace(".list.element", "")
                raw[leaf] = raw.get(leaf, 0) + c.getTotalUncompressedSize()
                stored[leaf] = stored.get(leaf, 0) + c.getTotalSize()
        reader.close()
    rows = [(leaf, raw[leaf], stored[leaf], raw[leaf] / max(1, stored[leaf])) for leaf in sorted(raw)]
    return store.spark.createDataFrame(rows, "leaf string, raw_bytes bigint, stored_bytes bigint, ratio double")


def pruned(df: DataFrame, folder: str) -> tuple[int, int]:
    """(folders that a plan skips, folders there are) of a partitioned path: its partition filters are applied, no data is read."""
    spark = df.sparkSession
    every = spark.read.parquet(folder).select(F.regexp_replace("_metadata.file_path", "/[^/]*$", "").alias("folder")).distinct().count()
    read = len({f.rsplit("/", 1)[0] for f in _selected_files(df)})
    return every - read, every


def _selected_files(df: DataFrame) -> list[str]:
    """The files that a plan's scan is left with after its partition filters."""
    scans_ = df._jdf.queryExecution().sparkPlan().collectLeaves()
    out = []
    for k in range(scans_.size()):
        leaf = scans_.apply(k)
        if "FileScan" in leaf.toString():
            parts = leaf.relation().location().listFiles(leaf.partitionFilters(), leaf.dataFilters())
            for i in range(parts.size()):
                files = parts.apply(i).files()
                out += [files.apply(j).getPath().toString() for j in range(files.size())]
    return out


def schema_width(df: DataFrame) -> int:
    return len(df.columns)


def time_query(make) -> float:
    """Seconds for a query without the cost of writing its rows."""
    began = time.time()
    make().write.format("noop").mode("overwrite").save()
    return time.time() - began


def stream_progress(query) -> dict:
    """Rows a second and batch times of a streaming query."""
    batches = [p for p in query.recentProgress if p["numInputRows"]]
    took = sorted(p["durationMs"]["triggerExecution"] for p in batches)
    rows = sum(p["numInputRows"] for p in batches)
    return {"rows": rows, "rows_per_s": rows / max(1e-3, sum(took) / 1e3), "p50_ms": took[len(took) // 2] if took else None, "p95_ms": took[int(0.95 * (len(took) - 1))] if took else None}
