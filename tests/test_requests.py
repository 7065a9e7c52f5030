"""Requests whose pages share an address, or whose user nobody knows."""

import shutil
from pathlib import Path

import duckdb
import pytest
from pyspark.sql import functions as F

from audience.functions import scoring
from audience.operators import bidding
from audience.sources import tables
from audience.workloads import activation, streams  # noqa: F401
from audience.workloads.register import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def shared(spark, tmp_path_factory):
    """The smallest tables with a few addresses for all pages."""
    to = tmp_path_factory.mktemp("shared")
    for f in Path(SF).glob("*.parquet"):
        if f.stem != "pages":
            shutil.copyfile(f, to / f.name)
    pages = tables.table(spark, SF, "pages")
    pages.withColumn("url", F.concat(F.lit("https://a.test/en/"), (F.col("page_id") % 3).cast("string"))).write.parquet(f"{to}/pages.parquet")
    return str(to)


def equals_sql(spark, folder, name):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events".split():
        con.execute(f"CREATE VIEW {t} AS FROM '{folder}/{t}.parquet'")
    con.execute(f"CREATE VIEW pages AS FROM '{folder}/pages.parquet/*.parquet'")
    df = QUERIES[name](spark, folder)
    want = con.execute(f"SELECT {', '.join(df.columns)} FROM ({ORACLES[name]})").fetchall()
    assert want and sorted(map(tuple, df.collect()), key=repr) == sorted(want, key=repr)


def test_request_lookup_of_pages_with_one_address(spark, shared):
    equals_sql(spark, shared, "request_lookup")


def test_scored_bids_are_those_of_sql_to_the_last_bit(spark):
    """Every score and base bid there is: the bids themselves, which decide ties, and what they are rounded to."""
    grid = spark.range(300).select(F.col("id").alias("views"), F.explode(F.sequence(F.lit(0), F.lit(60))).alias("p_size"))
    grid = grid.select("*", F.explode(F.array(F.lit("impressions"), F.lit("clicks"), F.lit("actions"))).alias("goal"), F.explode(F.array(F.lit(1), F.lit(10))).alias("clicks"))
    bids = bidding.price(scoring.apply(grid.withColumn("base_bid", (F.col("p_size") + 1) / 10.0), activation.SPEC), score="score")
    got = activation.rounded(bids.select("views", "p_size", "goal", "clicks", "bid", F.col("bid").alias("price"), (0.75 * F.col("bid")).alias("share")), "price", "share")
    want = duckdb.sql(f"""WITH g AS (SELECT v AS views, CAST(p AS INTEGER) AS p_size, goal, c AS clicks, (CAST(p AS INTEGER) + 1) / 10.0 AS base_bid
      FROM range(300) a(v), range(61) b(p), (VALUES ('impressions'), ('clicks'), ('actions')) d(goal), (VALUES (1), (10)) e(c)),
      x AS (SELECT *, {activation.SCORE_SQL} * base_bid * CASE goal WHEN 'impressions' THEN 1.0 WHEN 'clicks' THEN 0.5 ELSE 0.25 END AS bid FROM g)
      SELECT views, p_size, goal, clicks, bid, CAST(round(bid, 4) AS DOUBLE), CAST(round(bid * 0.75, 4) AS DOUBLE) FROM x""").fetchall()
    assert len(want) == 300 * 61 * 6 and set(map(tuple, got.collect())) == set(want)


@pytest.mark.parametrize("name", ["bid_path", "st_bid_path"])
def test_paths_of_pages_with_one_address(spark, shared, name):
    equals_sql(spark, shared, name)
