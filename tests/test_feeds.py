import pandas as pd
from pyspark.sql import types as T

from audience.plans import service
from audience.sources import feeds, tables
from audience.sources.shared import scratch


def test_formats(spark):
    schema = T.StructType([T.StructField("u", T.LongType()), T.StructField("c", T.StringType())])
    rows = spark.createDataFrame([(1, "a"), (2, "b")], schema)
    for fmt in ("csv", "json", "parquet", "orc", "xml"):
        path = scratch(spark)
        (rows.write.option("rowTag", "ROW") if fmt == "xml" else rows.write).format(fmt).save(path)
        options = {"rowTag": "ROW"} if fmt == "xml" else {}
        good, bad = feeds.read_provider(spark, path, fmt, schema, **options)
        assert sorted(map(tuple, good.collect())) == [(1, "a"), (2, "b")] and bad.count() == 0
    path = scratch(spark)
    spark.createDataFrame([("1,a",), ("x,b",), ("3,c",)], "value string").write.text(path)
    good, bad = feeds.ingest_many(spark, [(5, path, "csv", schema, {"provider_user_id": "u", "category_id": "c"})])
    assert sorted(map(tuple, good.collect())) == [(5, 1, "a"), (5, 3, "c")] and [r[0] for r in bad.collect()] == ["x,b"]


def test_own_source(spark):
    feeds.register_feed(spark)
    df = spark.read.format("provider_feed").option("rows", 10).option("partitions", 3).load()
    assert sorted(r.provider_user_id for r in df.collect()) == [k * 7 + 3 for k in range(10)]


def test_service(spark, sf):
    assert "hist_visits_ctr" in service.catalog()
    assert service.run(spark, "op_agg_hash", sf, where="n > 0", order_by=["n"], limit=2).count() == 2
    service.register_function(spark, "twice", "x * 2", arguments="x DOUBLE", kind="sql")
    service.register_function(spark, "plus", lambda v: v + 1.0)

    def half(v: pd.Series) -> pd.Series:
        return v / 2

    service.register_function(spark, "half", half, kind="pandas")
    tables.table(spark, sf, "customer").createOrReplaceTempView("c")
    row = spark.sql("SELECT twice(c_acctbal) AS a, plus(c_acctbal) AS b, half(c_acctbal) AS h, c_acctbal AS x FROM c").first()
    assert (row.a, row.b, row.h) == (row.x * 2, row.x + 1, row.x / 2)
