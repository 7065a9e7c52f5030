"""Several queries over one store in one scan: common list functions once, rows tagged by query, one grouping."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from audience.functions.lists import ListFn, compile_list
from audience.plans.query import Measure, Query, in_order, key_of, open_rows, or_empty, parameter_map, required_leaves, table_fields, used_names


def common_functions(queries: dict[str, Query]) -> dict[ListFn, str]:
    """Each distinct list function of all queries, with the column that holds it."""
    out: dict[ListFn, str] = {}
    for q in queries.values():
        for f in q.functions.values():
            if not f.outer_names:
                out.setdefault(f, f"_f{len(out)}")
    return out


def check(queries: dict[str, Query]) -> None:
    """What one pass can't do: other distinct counts than of users, what follows an aggregation, users without rows, several stores."""
    for name, q in queries.items():
        if q.keep or q.order or q.most is not None or q.empty or not q.measures:
            raise ValueError(f"{name}: a batch gives groups only; no having, order, limit or empty rows")
        if any(m.kind == "approx_distinct" or m.kind == "count_distinct" and m.of != q.store.key for m in q.measures.values()):
            raise ValueError(f"{name}: distinct counts are of {q.store.key} only")
    if len({(q.store.path, q.store.where) for q in queries.values()}) > 1:
        raise ValueError("queries of a batch read one store")


def run(queries: dict[str, Query], shared: bool = True) -> DataFrame:
    """(query_id, d1, d2, ..., m1, m2, ...): the groups of all queries, dimensions as text, measures as double; null beyond a query's own.

    Shared: one scan of what any query needs; a profile's rows for all queries are opened together, tagged, and
    grouped by user first (no exchange on a bucketed store), then once over all. Not shared: one job each.
    """
    check(queries)
    n_dims, n_measures = (max(len(getattr(q, a)) for q in queries.values()) for a in ("dims", "measures"))
    if not shared:
        return reduce(DataFrame.unionAll, (_flat(name, q, n_dims, n_measures) for name, q in queries.items()))
    store = next(iter(queries.values())).store
    df = store.frame(set().union(*(required_leaves(q, used_names(q)) for q in queries.values())))
    functions = common_functions(queries)
    df = df.withColumns({name: compile_list(f) for f, name in functions.items()})
    tagged = []
    for k, (name, q) in enumerate(queries.items()):
        fields = table_fields(df.schema, q.path)
        inner = {n for level in fields if level for n in fields[level]}
        if q.path:
            rows = f"_rows{k}"
            df = df.withColumn(rows, open_rows(q, fields))
        maps = {}
        for a, f in q.functions.items():
            if f.outer_names:
                maps[a] = f"_map{k}_{a}"
                df = df.withColumn(maps[a], parameter_map(f, F.col(rows), inner))

        def value(x, q=q, inner=inner, maps=maps):
            def get(n: str) -> Column:
                if n in maps:
                    f = q.functions[n]
                    return or_empty(f, F.element_at(maps[n], key_of(f, lambda v: x[v] if v in inner else F.col(v))))
                if x is not None and n in inner:
                    return x[n]
                return F.col(functions.get(q.functions[n], n) if n in q.functions else n)

            return get

        def struct(get, q=q, name=name):
            dims = [(d(get) if callable(d) else get(d)).cast("string") for d in q.dims.values()]
            dims += [F.lit(None).cast("string")] * (n_dims - len(dims))
            slots = [_slot(m, get, q) for m in q.measures.values()]
            slots += [(F.lit(None).cast("double"),) * 2] * (n_measures - len(slots))
            parts = [F.lit(name).alias("query_id"), *(d.alias(f"d{i}") for i, d in enumerate(dims, 1))]
            return F.struct(*parts, *(c.alias(f"{n}{i}") for i, s in enumerate(slots, 1) for n, c in zip("xy", s)))

        if q.path:
            mine = F.transform(rows, lambda x: struct(value(x)))  # noqa: B023
        else:
            mine = F.array(struct(value(None)))
        low = F.lit(True)
        for p in in_order((p for p in q.preds if p.level == 0), q.rates):
            low = low & F.coalesce(p.on(F.col(p.leaf)), F.lit(False))
        tagged.append(F.when(low, mine).otherwise(F.slice(mine, F.lit(1), F.lit(0))))
    flat = df.select(store.key, F.inline(F.concat(*tagged)))
    by = ["query_id", *(f"d{i}" for i in range(1, n_dims + 1))]
    how = [(f"{n}{i}", fn) for i in range(1, n_measures + 1) for n in "xy" for fn in ("sum", "min", "max")]
    per_user = flat.groupBy(store.key, *by).agg(F.count("*").alias("n"), *(getattr(F, fn)(c).alias(f"{fn}_{c}") for c, fn in how))
    whole = per_user.groupBy(*by).agg(F.sum("n").alias("n"), F.count("*").alias("users"), *(getattr(F, fn)(f"{fn}_{c}").alias(f"{fn}_{c}") for c, fn in how))
    measures = []
    for i in range(1, n_measures + 1):
        out = F.lit(None).cast("double")
        for name, q in queries.items():
            if i <= len(q.measures):
                out = F.when(F.col("query_id") == name, _value(list(q.measures)[i - 1], q)).otherwise(out)
        measures.append(out.alias(f"m{i}"))
    return whole.select(*by, *measures)


def _slot(m: Measure, get, q: Query) -> tuple[Column, Column]:
    """What a row gives to a measure: two numbers, to be added up or compared."""
    none, one = F.lit(None).cast("double"), F.lit(1.0)
    if m.kind == "ratio":
        return (none, none) if m.of in q.measures else (get(m.of).cast("double"), get(m.by).cast("double"))
    if m.of is None or m.kind == "count_distinct":
        return one, none
    x = get(m.of)
    return (F.when(x.isNotNull(), one), none) if m.kind == "count" else (x.cast("double"), F.when(x.isNotNull(), one))


def _value(name: str, q: Query) -> Column:
    m, i = q.measures[name], list(q.measures).index(name) + 1
    if m.kind == "ratio":
        x, y = (_value(m.of, q), _value(m.by, q)) if m.of in q.measures else (F.col(f"sum_x{i}"), F.col(f"sum_y{i}"))
        return F.try_divide(x, y)
    if m.kind == "count":
        return F.coalesce(F.col(f"sum_x{i}"), F.lit(0.0))
    if m.kind == "count_distinct":
        return F.col("users").cast("double")
    if m.kind == "avg":
        return F.try_divide(F.col(f"sum_x{i}"), F.col(f"sum_y{i}"))
    return F.col(f"{m.kind}_x{i}")


def _flat(name: str, q: Query, n_dims: int, n_measures: int) -> DataFrame:
    null = lambda kind, n: [F.lit(None).cast(kind)] * n
    dims = [F.col(d).cast("string") for d in q.dims] + null("string", n_dims - len(q.dims))
    measures = [F.col(m).cast("double") for m in q.measures] + null("double", n_measures - len(q.measures))
    columns = [*(d.alias(f"d{i}") for i, d in enumerate(dims, 1)), *(m.alias(f"m{i}") for i, m in enumerate(measures, 1))]
    return q.frame().select(F.lit(name).alias("query_id"), *columns)
