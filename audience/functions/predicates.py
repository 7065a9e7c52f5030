"""Conjuncts, their levels in a nested store, and the order in which testing them costs least."""

from __future__ import annotations

from dataclasses import dataclass
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Cost of one test, against an equality.
COSTS = {"=": 1, "in": 2, "between": 2, ">=": 1, "<": 1, ">": 1, "<=": 1, "like": 5, "rlike": 20, "list": 10, "udf": 100}


@dataclass(frozen=True)
class Pred:
    """leaf op value; the dots of a leaf tell its level."""

    leaf: str
    op: str
    value: Any

    def __post_init__(self):
        if isinstance(self.value, list):
            object.__setattr__(self, "value", tuple(self.value))

    @property
    def level(self) -> int:
        return self.leaf.count(".")

    @property
    def cost(self) -> float:
        return COSTS[self.op]

    def on(self, column: Column) -> Column:
        v = self.value
        return {
            "=": lambda: column == v, "in": lambda: column.isin(*v), "between": lambda: column.between(*v), ">=": lambda: column >= v, "<": lambda: column < v,
            ">": lambda: column > v, "<=": lambda: column <= v, "like": lambda: column.like(v), "rlike": lambda: column.rlike(v),
        }[self.op]()


def estimate(df: DataFrame, tests: list[Column], fraction: float = 0.1, seed: int = 1) -> list[float]:
    """Pass rate of each test, from one aggregate over a sample; the rows themselves are all kept elsewhere."""
    row = df.sample(fraction=fraction, seed=seed).agg(*(F.avg(F.coalesce(t, F.lit(False)).cast("int")).alias(f"p{k}") for k, t in enumerate(tests))).first()
    return [0.5 if x is None else float(x) for x in row]


def rank(costs: list[float], rates: list[float]) -> list[int]:
    """Positions by rising cost / (1 - pass rate): least expected work if tests are independent; ties as written."""
    return sorted(range(len(costs)), key=lambda k: (costs[k] / (1 - rates[k]) if rates[k] < 1 else float("inf"), k))


def expected_work(costs: list[float], rates: list[float], order: list[int]) -> float:
    total, left = 0.0, 1.0
    for k in order:
        total += left * costs[k]
        left *= rates[k]
    return total


def reorder(preds: list[Pred], rates: list[float] | None = None) -> list[Pred]:
    """Conjuncts of one level in the order to test them; without rates, by cost alone."""
    return [preds[k] for k in rank([p.cost for p in preds], rates or [0.5] * len(preds))]


def evaluations(df: DataFrame, tests: list[Column]) -> DataFrame:
    """(position, evaluated): rows that reach each test when they are taken in the given order; one aggregate."""
    passed, columns = F.lit(True), []
    for k, t in enumerate(tests):
        columns.append(F.count_if(passed).alias(f"n{k}"))
        passed = passed & F.coalesce(t, F.lit(False))
    one = df.agg(*columns)
    return one.select(F.posexplode(F.array(*(F.col(f"n{k}") for k in range(len(tests))))).alias("position", "evaluated"))
