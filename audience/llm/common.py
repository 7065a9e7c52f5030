"""What the training-data operators share: table access, bounded batches, column names."""

from __future__ import annotations

import contextlib
import ctypes
import gc
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from audience.sources.shared import forget, materialize, scratch, ship_code  # noqa: F401

#: Rows and bytes of one Arrow batch that goes to a Python worker; bounds memory when texts are long.
BATCH_ROWS, BATCH_BYTES = 2048, 24 << 20


def ship(spark: SparkSession) -> None:
    """Give executors this package, and bound the Arrow batches they exchange with Python."""
    ship_code(spark)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))


#: Of this process: by operator, what lets go of what the operator keeps from task to task.
_kept: dict[str, Callable[[], object]] = {}


def take_over(operator: str, let_go: Callable[[], object] | None = None) -> None:
    """Said by a task as it begins: what other operators keep in its worker process goes, and free memory to the system.

    Spark runs tasks of all queries in the same few workers, each of which would end with what every operator keeps.
    """
    others = [_kept.pop(k) for k in list(_kept) if k != operator]
    for drop in others:
        drop()
    if let_go:
        _kept[operator] = let_go
    if others:
        gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(AttributeError, OSError, TypeError):  # only glibc has it
        ctypes.CDLL(None).malloc_trim(0)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, read by Spark alone."""
    ship(spark)
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return spread(df) if name in ("documents", "pages") else df


def spread(df: DataFrame) -> DataFrame:
    """df, dealt anew where it has fewer partitions than there are cores: a small table in one file would keep one busy."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df


def batch(schema: pa.Schema, *columns) -> pa.RecordBatch:
    """A record batch of the schema from plain sequences or arrays."""
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, f.type) for c, f in zip(columns, schema)], schema=schema)


def free_name(df: DataFrame, wanted: str) -> str:
    """A column name that the frame doesn't have (names clash without regard to case)."""
    have = {c.lower() for c in df.columns}
    while wanted.lower() in have:
        wanted = f"_{wanted}"
    return wanted
