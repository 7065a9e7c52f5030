"""Analytics by name: what a console calls, and how users plug in functions of their own."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def catalog() -> list[str]:
    from audience.workloads.registry import QUERIES

    return sorted(QUERIES)


def run(spark: SparkSession, name: str, sf_dir: str, **params) -> DataFrame:
    """The named analysis; params: order_by (names), limit, where (SQL condition on its result)."""
    from audience.workloads.registry import QUERIES

    if name not in QUERIES:
        raise KeyError(f"no analysis {name!r}")
    out = QUERIES[name](spark, sf_dir)
    out = out.where(params["where"]) if "where" in params else out
    out = out.orderBy(*params["order_by"]) if "order_by" in params else out
    return out.limit(params["limit"]) if "limit" in params else out


def register_function(spark: SparkSession, name: str, fn: Callable | str, returns: str = "double", kind: str = "python", arguments: str = "") -> None:
    """A user's function under a name for SQL: kind sql (fn is an expression), python (row by row) or pandas (batches)."""
    if kind == "sql":
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {returns} RETURN {fn}")
    else:
        spark.udf.register(name, F.pandas_udf(fn, returns) if kind == "pandas" else F.udf(fn, returns))
