"""List functions: scalars from a nested table of one profile, with filters on its fields.

A filter is a field name with a value (equal), a list (any of) or outer(name): equal to a column of the outer
row. A null parameter matches nothing. Empty sums, minima, maxima and first values are null, as in SQL; counts are 0.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class outer:  # noqa: N801
    """A column of the outer row, in a filter."""

    name: str


@dataclass(frozen=True)
class ListFn:
    """kind: count, sum, min, max, has or first (in the table's order); filters: (field, value) pairs; dates: (field, first day, last day)."""

    kind: str
    path: str
    field: str | None = None
    filters: tuple = ()
    dates: tuple | None = None

    @property
    def outer_names(self) -> list[str]:
        return [v.name for _, v in self.filters if isinstance(v, outer)]

    @property
    def leaves(self) -> set[str]:
        fields = [f for f, _ in self.filters] + ([self.field] if self.field else []) + ([self.dates[0]] if self.dates else [])
        return {f"{self.path}.{f}" for f in fields or ["event_id"]}


def within(ts: Column, first: str, last: str) -> Column:
    """Days inclusive at both ends, as a half-open range of time."""
    return (ts >= F.lit(first).cast("timestamp_ntz")) & (ts < F.lit(last).cast("timestamp_ntz") + F.expr("INTERVAL 1 DAY"))


def matches(row: Column, filters, dates=None, outer_column=F.col) -> Column:
    """The condition that a row of the nested table meets the filters."""
    test = F.lit(True)
    for name, value in filters:
        if isinstance(value, outer):
            test = test & F.coalesce(row[name] == outer_column(value.name), F.lit(False))
        elif isinstance(value, (list, tuple)):
            test = test & row[name].isin(*value)
        else:
            test = test & (row[name] == value)
    return test & within(row[dates[0]], dates[1], dates[2]) if dates else test


def compile_list(fn: ListFn, outer_column=F.col, array: Column | None = None) -> Column:
    """A column over the profile's array; has ends at the first hit."""
    arr = F.col(fn.path) if array is None else array
    test = lambda x: matches(x, fn.filters, fn.dates, outer_column)
    if fn.kind == "has":
        return F.exists(arr, test)
    hits = F.filter(arr, test) if fn.filters or fn.dates else arr
    if fn.kind == "count":
        return F.size(hits).cast("bigint")
    values = F.transform(hits, lambda x: x[fn.field])
    if fn.kind == "first":
        return F.get(values, F.lit(0))
    if fn.kind == "sum":
        values = F.filter(values, lambda x: x.isNotNull())
        return F.when(F.size(values) > 0, F.aggregate(values, F.lit(0.0), lambda a, x: a + x))
    return {"min": F.array_min, "max": F.array_max}[fn.kind](values)


def _fn(kind):
    def make(path, field=None, dates=None, **filters) -> ListFn:
        return ListFn(kind, path, field, tuple((n, tuple(v) if isinstance(v, list) else v) for n, v in filters.items()), dates)

    return make


nested_count, nested_sum, nested_min, nested_max, nested_has, nested_first = map(_fn, ("count", "sum", "min", "max", "has", "first"))


def nested_agg(path: str, predicate, start: Column, fold, finish=None) -> Column:
    """Any fold over the rows that meet any predicate; still within one profile."""
    return F.aggregate(F.filter(path, predicate), start, fold, *([finish] if finish else []))


def nested_lookup(path: str, key: str, wanted: Column, field: str) -> Column:
    """The field of the first row whose key equals a value of the outer row: a join inside the profile."""
    return F.get(F.filter(path, lambda x: x[key] == wanted), F.lit(0))[field]
