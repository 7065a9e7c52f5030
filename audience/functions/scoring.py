"""Models as columns: documents of the standard XML model language, or of a plain format, compiled to native expressions."""

from __future__ import annotations

import xml.etree.ElementTree as ET

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_TESTS = {"lessThan": "<", "lessOrEqual": "<=", "greaterThan": ">", "greaterOrEqual": ">=", "equal": "=", "notEqual": "<>"}


def _plain(tag: str) -> str:
    return tag.rsplit("}", 1)[-1]


def _find(node, name):
    return [x for x in node.iter() if _plain(x.tag) == name]


def from_xml(document: str) -> Column:
    """The score of a regression, tree or centre-based clustering model document; parsed on the driver."""
    root = ET.fromstring(document)
    if found := _find(root, "RegressionModel"):
        model = found[0]
        part = next(x for x in model if _plain(x.tag) == "RegressionTable")
        score = F.lit(float(part.get("intercept", 0)))
        for x in part:
            if _plain(x.tag) == "NumericPredictor":
                score = score + F.lit(float(x.get("coefficient"))) * F.pow(F.col(x.get("name")).cast("double"), F.lit(float(x.get("exponent", 1))))
            elif _plain(x.tag) == "CategoricalPredictor":
                score = score + F.when(F.col(x.get("name")) == x.get("value"), float(x.get("coefficient"))).otherwise(0.0)
        return 1 / (1 + F.exp(-score)) if model.get("normalizationMethod") == "logit" else score
    if found := _find(root, "TreeModel"):
        return _tree(next(x for x in found[0] if _plain(x.tag) == "Node"))
    if found := _find(root, "ClusteringModel"):
        fields = [x.get("field") for x in found[0] if _plain(x.tag) == "ClusteringField"]
        centres = [[float(v) for v in _find(c, "Array")[0].text.split()] for c in found[0] if _plain(c.tag) == "Cluster"]
        return nearest_centre(fields, centres)
    raise ValueError("no model of a known kind in the document")


def _tree(node) -> Column:
    default = F.lit(float(node.get("score"))) if node.get("score") is not None else F.lit(None).cast("double")
    out = default
    for child in reversed([x for x in node if _plain(x.tag) == "Node"]):
        test = next((x for x in child if _plain(x.tag) in ("SimplePredicate", "True")), None)
        condition = F.lit(True) if _plain(test.tag) == "True" else F.expr(f"`{test.get('field')}` {_TESTS[test.get('operator')]} {float(test.get('value'))}")
        out = F.when(condition, _tree(child)).otherwise(out)
    return out


def nearest_centre(fields: list[str], centres: list[list[float]]) -> Column:
    """Number of the nearest centre, the smaller at a tie."""
    distances = [sum((F.pow(F.col(f).cast("double") - v, F.lit(2.0)) for f, v in zip(fields, c)), F.lit(0.0)) for c in centres]
    return F.array_min(F.array(*(F.struct(d.alias("d"), F.lit(k).alias("k")) for k, d in enumerate(distances))))["k"].cast("double")


def from_spec(spec: dict) -> Column:
    """The same from {"kind": "linear" | "logistic", "intercept", "weights"} or {"kind": "tree", "field", "below", "left", "right"}."""
    if spec["kind"] == "tree":
        side = lambda x: from_spec(x) if isinstance(x, dict) else F.lit(float(x))
        return F.when(F.col(spec["field"]) < spec["below"], side(spec["left"])).otherwise(side(spec["right"]))
    score = F.lit(float(spec.get("intercept", 0.0)))
    for name, w in spec["weights"].items():
        score = score + F.lit(float(w)) * F.col(name).cast("double")
    return 1 / (1 + F.exp(-score)) if spec["kind"] == "logistic" else score


def apply(profiles: DataFrame, model: str | dict | Column, out: str = "score") -> DataFrame:
    c = from_xml(model) if isinstance(model, str) else from_spec(model) if isinstance(model, dict) else model
    return profiles.withColumn(out, c)


def bias(bids: DataFrame, score: str, factor: float, most: float = 3.0) -> DataFrame:
    """Bids raised for likely buyers: bid * (1 + factor * score), at most `most` times the bid.

    The factor is rounded to 12 decimals, so that what is left over of sums of binary fractions decides no tie and no rounding.
    """
    return bids.withColumn("bid", F.col("bid") * F.round(F.least(F.lit(1.0) + F.lit(factor) * F.coalesce(F.col(score), F.lit(0.0)), F.lit(most)), 12))
