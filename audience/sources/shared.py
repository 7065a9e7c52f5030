"""The folder that driver and executors share, and code shipping."""

from __future__ import annotations

import atexit
import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_shipped: set[str] = set()


def ship_code(spark: SparkSession) -> None:
    """Give executors this package, once a session."""
    sc = spark.sparkContext
    if sc.applicationId not in _shipped:
        root = Path(__file__).resolve().parents[1]
        target = os.path.join(tempfile.mkdtemp(), f"{root.name}_code.zip")
        with zipfile.ZipFile(target, "w") as out:
            for path in sorted(root.rglob("*.py")):
                out.write(path, path.relative_to(root.parent))
        sc.addPyFile(target)
        _shipped.add(sc.applicationId)


def scratch(spark: SparkSession) -> str:
    """A new path below the folder that the cluster shares (spark.checkpoint.dir).

    Where the session names none: a temporary folder if master and executors are one machine, else the home folder of
    the default file system, which must not be a machine's own.
    """
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base and spark.sparkContext.master.startswith("local"):
        base = "file:///tmp/checkpoints"
    if not base:
        home = spark._jvm.org.apache.hadoop.fs.FileSystem.get(spark._jsc.hadoopConfiguration()).getHomeDirectory().toString()
        if home.startswith("file:"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = f"{home}/checkpoints"
    return f"{base}/audience-{uuid.uuid4().hex}"


def _path(spark: SparkSession, path: str):
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark._jsc.hadoopConfiguration()), target


def exists(spark: SparkSession, path: str) -> bool:
    fs, target = _path(spark, path)
    return fs.exists(target)


def content_bytes(spark: SparkSession, path: str) -> int:
    fs, target = _path(spark, path)
    return fs.getContentSummary(target).getLength()


def delete(spark: SparkSession, path: str) -> None:
    fs, target = _path(spark, path)
    fs.delete(target, True)


_tables: list[tuple[SparkSession, str]] = []


def temporary(spark: SparkSession, path: str | None, table: str | None = None) -> None:
    """A written path goes when the driver ends, and so does a catalog entry."""
    if path:
        fs, target = _path(spark, path)
        fs.deleteOnExit(target)
    if table:
        if not _tables:
            atexit.register(_drop_tables)  # after the gateway's own, so before it
        _tables.append((spark, table))


def _drop_tables() -> None:
    for spark, name in _tables:
        try:
            spark.sql(f"DROP TABLE IF EXISTS {name}")
        except Exception:  # the session has ended, and its catalog with it
            return


def materialize(df: DataFrame) -> DataFrame:
    """Write a frame to the shared folder and read it again: lineage is cut, and lost executors cost nothing."""
    spark, path = df.sparkSession, scratch(df.sparkSession)
    df.write.parquet(path)
    temporary(spark, path)
    return spark.read.schema(df.schema).parquet(path)


def forget(spark: SparkSession, df: DataFrame) -> None:
    """Delete what materialize() wrote for a frame that nothing reads any more."""
    for path in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if "/audience-" in path:
            delete(spark, path)
