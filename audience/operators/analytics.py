"""Reports and models on profiles: correlations, cross-channel cubes, channel mix, learning."""

from __future__ import annotations

from itertools import combinations

from pyspark.ml.classification import LogisticRegression, LogisticRegressionModel
from pyspark.ml.clustering import KMeans
from pyspark.ml.evaluation import BinaryClassificationEvaluator, ClusteringEvaluator
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.fpm import FPGrowth
from pyspark.ml.functions import array_to_vector, vector_to_array
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from audience.functions.lists import ListFn, compile_list
from audience.sources.shared import scratch


def weighted_corr(histogram: DataFrame, x: str, y: str, n: str) -> DataFrame:
    """Pearson's r of two variables from buckets with counts; buckets with a null don't count."""
    h = histogram.where(F.col(x).isNotNull() & F.col(y).isNotNull())
    s = h.agg(F.sum(n).alias("n"), *(F.sum(F.col(n) * e).alias(a) for a, e in (("x", F.col(x)), ("y", F.col(y)), ("xx", F.col(x) * F.col(x)), ("yy", F.col(y) * F.col(y)), ("xy", F.col(x) * F.col(y)))))
    return s.select(F.try_divide(F.col("n") * F.col("xy") - F.col("x") * F.col("y"), F.sqrt((F.col("n") * F.col("xx") - F.col("x") * F.col("x")) * (F.col("n") * F.col("yy") - F.col("y") * F.col("y")))).alias("r"))


def behaviour_corr(profiles: DataFrame, measures: dict[str, ListFn]) -> DataFrame:
    """(x, y, r) for all pairs of per-user measures: one projection, one aggregate."""
    df = profiles.select(*(compile_list(f).cast("double").alias(a) for a, f in measures.items()))
    pairs = list(combinations(sorted(measures), 2))
    one = df.agg(*(F.corr(a, b).alias(f"c{k}") for k, (a, b) in enumerate(pairs)))
    return one.select(F.inline(F.array(*(F.struct(F.lit(a).alias("x"), F.lit(b).alias("y"), F.col(f"c{k}").alias("r")) for k, (a, b) in enumerate(pairs)))))


def cross_channel(events: DataFrame, by: list[str]) -> DataFrame:
    """Impressions, clicks, actions, click rate, conversion and revenue with all subtotals."""
    is_action = F.col("event_type").isin("purchase", "signup")
    out = events.cube(*by).agg(
        F.count_if(F.col("event_type") == "view").alias("impressions"), F.count_if(F.col("event_type") == "click").alias("clicks"), F.count_if(is_action).alias("actions"),
        F.sum(F.when(is_action, F.col("value"))).alias("revenue"),
    )
    return out.withColumn("ctr", F.try_divide(F.col("clicks").cast("double"), F.col("impressions"))).withColumn("conversion", F.try_divide(F.col("actions").cast("double"), F.col("clicks")))


def channel_mix(profiles: DataFrame) -> DataFrame:
    """user_id, mix (channel -> impressions), sequence of channels over time; inside the profile, no shuffle."""
    names = F.array_sort(F.array_distinct(F.transform("impressions", lambda x: x["channel"])))
    mix = F.map_from_arrays(names, F.transform(names, lambda c: F.size(F.filter("impressions", lambda x: x["channel"] == c))))
    return profiles.select("user_id", mix.alias("mix"), F.array_join(F.transform("impressions", lambda x: x["channel"]), ">").alias("sequence"))


def kmeans(df: DataFrame, vector: str, k: int, seed: int = 1):
    """(model, rows with a column cluster)."""
    rows = df.withColumn("features", array_to_vector(F.col(vector).cast("array<double>")))
    model = KMeans(k=k, seed=seed).fit(rows)
    return model, model.transform(rows).withColumnRenamed("prediction", "cluster")


def logistic(df: DataFrame, features: list[str], label: str, **params):
    """(model, rows with a column p)."""
    rows = VectorAssembler(inputCols=features, outputCol="features", handleInvalid="skip").transform(df.withColumn("label", F.col(label).cast("double")))
    path = scratch(df.sparkSession)
    LogisticRegression(**params).fit(rows).write().save(path)
    model = LogisticRegressionModel.load(path)  # without the training summary, which drags the session along
    return model, model.transform(rows).withColumn("p", vector_to_array("probability")[1])


def rules(baskets: DataFrame, items: str, min_support: float, min_confidence: float) -> DataFrame:
    """Association rules: antecedent, consequent, confidence, lift, support."""
    return FPGrowth(itemsCol=items, minSupport=min_support, minConfidence=min_confidence).fit(baskets).associationRules


def pair_rules(rows: DataFrame, basket: str, item: str, min_baskets: int) -> DataFrame:
    """(lhs, rhs, support, confidence, lift) of pairs of items: frequent items only, joined within baskets."""
    pairs = rows.select(F.col(basket).alias("basket"), F.col(item).alias("item")).distinct()
    total = pairs.select("basket").distinct().count()
    single = pairs.groupBy("item").agg(F.count("*").alias("n"))
    frequent = pairs.join(single.where(F.col("n") >= min_baskets).select("item"), "item", "left_semi")
    both = frequent.withColumnRenamed("item", "lhs").join(frequent.withColumnRenamed("item", "rhs"), "basket").where("lhs <> rhs").groupBy("lhs", "rhs").agg(F.count("*").alias("n")).where(F.col("n") >= min_baskets)
    out = both.join(single.select(F.col("item").alias("lhs"), F.col("n").alias("l")), "lhs").join(single.select(F.col("item").alias("rhs"), F.col("n").alias("r")), "rhs")
    return out.select("lhs", "rhs", (F.col("n") / total).alias("support"), (F.col("n") / F.col("l")).alias("confidence"), (F.col("n") * total / (F.col("l") * F.col("r"))).alias("lift"))


def audience_model(profiles: DataFrame, measures: dict[str, ListFn], target: ListFn, **params):
    """Users who act, learned from the others' measures; (model, user_id and p for all users)."""
    df = profiles.select("user_id", *(compile_list(f).cast("double").alias(a) for a, f in measures.items()), compile_list(target).cast("double").alias("target"))
    model, scored = logistic(df, list(measures), "target", **params)
    return model, scored.select("user_id", "p", "target")


def evaluate(scored: DataFrame, kind: str) -> float:
    """Area under the curve of a classifier (columns label, p), or silhouette of a clustering (features, cluster)."""
    if kind == "classifier":
        return BinaryClassificationEvaluator(rawPredictionCol="p", labelCol="label").evaluate(scored)
    return ClusteringEvaluator(predictionCol="cluster").evaluate(scored)
