"""Category trees: validity, ancestors, conformance of assignments, roll-up, matching of two trees."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from audience.sources.shared import forget, materialize

KEY = ["taxonomy_id", "category_id"]


def closure(nodes: DataFrame) -> DataFrame:
    """(taxonomy_id, ancestor, descendant, depth), each node its own ancestor at depth 0.

    Known pairs are joined with themselves, so a step doubles the longest path and a tree of any depth takes its
    logarithm of steps; each step's pairs are written once. On a cycle a node is an ancestor of its own, at the
    cycle's length; of several paths the shortest counts.
    """
    spark = nodes.sparkSession
    itself = nodes.select("taxonomy_id", F.col("category_id").alias("ancestor"), F.col("category_id").alias("descendant"), F.lit(0).alias("depth")).distinct()
    up = nodes.where("parent_category_id IS NOT NULL").select("taxonomy_id", F.col("parent_category_id").alias("ancestor"), F.col("category_id").alias("descendant"), F.lit(1).alias("depth"))
    now, size = materialize(up.distinct()), -1
    while (found := now.count()) != size:
        size = found
        lower = now.select("taxonomy_id", F.col("ancestor").alias("middle"), "descendant", F.col("depth").alias("d1"))
        upper = now.select("taxonomy_id", "ancestor", F.col("descendant").alias("middle"), F.col("depth").alias("d2"))
        longer = lower.join(upper, ["taxonomy_id", "middle"]).select("taxonomy_id", "ancestor", "descendant", (F.col("d1") + F.col("d2")).alias("depth"))
        new = materialize(now.unionAll(longer).groupBy("taxonomy_id", "ancestor", "descendant").agg(F.min("depth").alias("depth")))
        forget(spark, now)
        now = new
    return itself.unionAll(now)


def closure_sql(view: str, max_depth: int = 100) -> str:
    """The same as a recursive query over a view of nodes, for trees of at most max_depth levels (a cycle needs such an end)."""
    return f"""
    WITH RECURSIVE up(taxonomy_id, ancestor, descendant, depth) AS (
      SELECT taxonomy_id, category_id, category_id, 0 FROM {view}
      UNION ALL
      SELECT u.taxonomy_id, n.parent_category_id, u.descendant, u.depth + 1
      FROM up u JOIN {view} n ON n.taxonomy_id = u.taxonomy_id AND n.category_id = u.ancestor
      WHERE n.parent_category_id IS NOT NULL AND u.depth < {max_depth})
    SELECT * FROM up"""


def validate(nodes: DataFrame) -> DataFrame:
    """(taxonomy_id, category_id, problem): repeated ids, missing parents, several roots, cycles."""
    repeated = nodes.groupBy(*KEY).count().where("count > 1").select(*KEY, F.lit("repeated id").alias("problem"))
    known = nodes.select("taxonomy_id", F.col("category_id").alias("parent_category_id")).distinct()
    orphan = nodes.where("parent_category_id IS NOT NULL").join(known, ["taxonomy_id", "parent_category_id"], "left_anti").select(*KEY, F.lit("missing parent").alias("problem"))
    roots = nodes.where("parent_category_id IS NULL").groupBy("taxonomy_id").agg(F.count("*").alias("n"), F.min("category_id").alias("category_id"))
    several = roots.where("n > 1").select(*KEY, F.lit("several roots").alias("problem"))
    rootless = nodes.select("taxonomy_id").distinct().join(roots, "taxonomy_id", "left_anti").select("taxonomy_id", F.lit(None).cast("string").alias("category_id"), F.lit("no root").alias("problem"))
    cycle = closure(nodes.dropDuplicates(KEY)).where("depth > 0 AND ancestor = descendant").select("taxonomy_id", F.col("descendant").alias("category_id"), F.lit("cycle").alias("problem")).distinct()
    return repeated.unionAll(orphan).unionAll(several).unionAll(rootless).unionAll(cycle)


def conform(assigned: DataFrame, nodes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(assignments to nodes of their tree, the others). Catalyst broadcasts the tree if it is small."""
    known = nodes.select(*KEY)
    return assigned.join(known, KEY, "left_semi"), assigned.join(known, KEY, "left_anti")


def rollup(assigned: DataFrame, closed: DataFrame) -> DataFrame:
    """Users of every category, those of its descendants included."""
    pairs = assigned.select("taxonomy_id", F.col("category_id").alias("descendant"), "provider_user_id").distinct()
    return pairs.join(closed.select("taxonomy_id", "ancestor", "descendant"), ["taxonomy_id", "descendant"]).groupBy("taxonomy_id", F.col("ancestor").alias("category_id")).agg(F.countDistinct("provider_user_id").alias("users"))


def select_providers(assigned: DataFrame, ids: list[int]) -> DataFrame:
    return assigned.where(F.col("provider_id").isin(*ids))


def merge_providers(assigned: DataFrame, equivalence: DataFrame | None = None) -> DataFrame:
    """A derived set of all providers, marked as such; equivalence (category_id, same_as) maps categories first."""
    if equivalence is not None:
        assigned = assigned.join(equivalence, "category_id", "left").withColumn("category_id", F.coalesce("same_as", "category_id"))
    return assigned.select("provider_user_id", "taxonomy_id", "category_id").distinct().withColumn("derived", F.lit(True))


def match(a: DataFrame, b: DataFrame, threshold: float = 0.5, most_edits: int = 2) -> DataFrame:
    """(left_id, right_id, score): categories of two assigned trees with like names and like users.

    a, b: (category_id, category_name, provider_user_id). A left name is cut into most_edits + 1 pieces; within the
    edits one of them stands in the right name whole, moved by most_edits at most, so names are compared where
    such a piece is equal. The score is the Jaccard index of the users.
    """
    names = lambda df, p: df.select(F.col("category_id").alias(f"{p}_id"), F.lower("category_name").alias(f"{p}_name")).distinct()
    n, e = most_edits + 1, most_edits
    piece = lambda name, size, shift: f"concat_ws('|', {size}, k, substring({name}, int({size} * k div {n}) + 1 + {shift}, int({size} * (k + 1) div {n}) - int({size} * k div {n})))"
    cut = F.expr(f"transform(sequence(0, {e}), k -> {piece('left_name', 'length(left_name)', '0')})")
    sizes = f"filter(sequence(length(right_name) - {e}, length(right_name) + {e}), size -> size >= 0)"
    moved = F.expr(f"flatten(flatten(transform({sizes}, size -> transform(sequence(0, {e}), k -> transform(filter(sequence(-{e}, {e}), d -> int(size * k div {n}) + d >= 0), d -> {piece('right_name', 'size', 'd')})))))")
    left, right = names(a, "left").withColumn("piece", F.explode(cut)), names(b, "right").withColumn("piece", F.explode(F.array_distinct(moved)))
    pairs = left.join(right, "piece").where(F.levenshtein("left_name", "right_name") <= most_edits).select("left_id", "right_id").distinct()
    users = lambda df, p: df.select(F.col("category_id").alias(f"{p}_id"), "provider_user_id").distinct()
    size = lambda df, p: users(df, p).groupBy(f"{p}_id").agg(F.count("*").alias(f"{p}_n"))
    both = pairs.join(users(a, "left"), "left_id").join(users(b, "right"), ["right_id", "provider_user_id"]).groupBy("left_id", "right_id").agg(F.count("*").alias("n"))
    scored = both.join(size(a, "left"), "left_id").join(size(b, "right"), "right_id")
    return scored.select("left_id", "right_id", (F.col("n") / (F.col("left_n") + F.col("right_n") - F.col("n"))).alias("score")).where(F.col("score") >= threshold)


def coverage(assigned: DataFrame) -> DataFrame:
    """Distinct users by category and provider, and of all providers together (provider_id null)."""
    per = assigned.groupBy("category_id", "provider_id").agg(F.countDistinct("provider_user_id").alias("users"))
    every = assigned.groupBy("category_id").agg(F.countDistinct("provider_user_id").alias("users"))
    return per.unionByName(every.withColumn("provider_id", F.lit(None).cast("int")))
