"""Queries over nested stores: a specification, and its compilation to one DataFrame plan.

    query(store).over("impressions").where(Pred("country", "=", "NATION_1")).select(advertiser_id="advertiser_id").measure(n=count()).frame()

Names: columns of the profile by name, fields of the queried table and of those above it by name too, list
functions by the alias under which `let` declares them.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from audience.functions.lists import ListFn, compile_list, matches, outer, within
from audience.functions.predicates import Pred, estimate, reorder
from audience.operators.store import Store


@dataclass(frozen=True)
class Measure:
    """An aggregate of a name: count (of rows, or of values), count_distinct, approx_distinct, sum, min, max, avg; ratio of two other measures."""

    kind: str
    of: str | None = None
    by: str | None = None

    def column(self) -> Column:
        x = F.col(self.of) if self.of else F.lit(1)
        make = {
            "count": F.count, "count_distinct": F.countDistinct, "sum": F.sum, "min": F.min, "max": F.max, "avg": F.avg,
            "approx_distinct": lambda c: F.hll_sketch_estimate(F.hll_sketch_agg(c)),
        }
        return make[self.kind](x)


def count(of: str | None = None) -> Measure:
    return Measure("count", of)


count_distinct = lambda name: Measure("count_distinct", name)
ratio = lambda a, b: Measure("ratio", a, b)


@dataclass(frozen=True)
class Query:
    """What is asked; nothing runs before frame(), but for the sample that tuned() reads."""

    store: Store
    path: str | None = None
    preds: tuple[Pred, ...] = ()
    days: tuple[str, str] | None = None
    time: str = "ts"
    lists: dict[str, ListFn] = field(default_factory=dict)
    dims: dict[str, str | Callable] = field(default_factory=dict)
    measures: dict[str, Measure] = field(default_factory=dict)
    keep: str | None = None
    order: tuple[str, ...] = ()
    most: int | None = None
    empty: bool = False
    rates: tuple[tuple[Pred, float], ...] = ()

    def over(self, path: str) -> Query:
        return replace(self, path=path)

    def where(self, *preds: Pred) -> Query:
        return replace(self, preds=(*self.preds, *preds))

    def dates(self, first: str, last: str) -> Query:
        """Restricts event time, both days included, in the queried table and in list functions."""
        return replace(self, days=(first, last))

    def let(self, **lists: ListFn) -> Query:
        return replace(self, lists={**self.lists, **lists})

    def select(self, **dims) -> Query:
        """Outputs that aren't aggregates are what rows are grouped by: names, or functions of the row."""
        return replace(self, dims={**self.dims, **dims})

    def measure(self, **measures: Measure) -> Query:
        return replace(self, measures={**self.measures, **measures})

    def having(self, condition: str) -> Query:
        return replace(self, keep=condition)

    def order_by(self, *names: str) -> Query:
        return replace(self, order=names)

    def limit(self, n: int) -> Query:
        return replace(self, most=n)

    def keep_empty(self) -> Query:
        """Users stay who have no row of the queried table that meets dates and conditions on it: one row, its fields null."""
        return replace(self, empty=True)

    def tuned(self, fraction: float = 0.05, seed: int = 1) -> Query:
        """Conditions ordered by cost and by what share of rows pass them; shares are estimated on a sample of profiles, level by level."""
        out = []
        for level in sorted({p.level for p in self.preds}):
            preds = [p for p in self.preds if p.level == level]
            df = self.store.frame({p.leaf for p in preds})
            names = [F.col(p.leaf.rsplit(".", 1)[-1]) for p in preds]
            if level:
                df = unnest(df, preds[0].leaf.rsplit(".", 1)[0])
            out += zip(preds, estimate(df, [p.on(n) for p, n in zip(preds, names)], fraction, seed))
        return replace(self, rates=tuple(out))

    @property
    def functions(self) -> dict[str, ListFn]:
        """List functions under the query's dates."""
        return {a: replace(f, dates=(self.time, *self.days)) if self.days and not f.dates else f for a, f in self.lists.items()}

    def frame(self, strategy: str = "hash_join", mode: str = "lazy") -> DataFrame:
        return finish(rows(self, strategy, mode), self)


def query(store: Store) -> Query:
    return Query(store)


def describe(q: Query) -> str | None:
    """A text that is equal for equal questions, in this session and the next; None if a function of the row has no label."""
    dims = []
    for a, d in q.dims.items():
        if callable(d) and getattr(d, "label", None) is None:
            return None
        dims.append((a, "function", d.label, d.names) if callable(d) else (a, d))
    parts = (q.store.path, q.store.where, q.path, q.preds, q.days, q.time, tuple(q.lists.items()), tuple(dims), tuple(q.measures.items()), q.keep, q.order, q.most, q.empty)
    return hashlib.sha256(repr(parts).encode()).hexdigest()


def table_fields(schema: T.StructType, path: str | None) -> dict[str, list[str]]:
    """Names at every level: "" for the profile, then each table on the path."""
    out = {"": [f.name for f in schema.fields]}
    at, done = schema, ""
    for part in path.split(".") if path else []:
        at = at[part].dataType.elementType
        done = f"{done}.{part}" if done else part
        out[done] = [f.name for f in at.fields]
    return out


def required_leaves(q: Query, names: set[str]) -> set[str]:
    """Everything the query touches, as dotted leaves; the scan reads nothing else."""
    out = {p.leaf for p in q.preds}
    for f in q.functions.values():
        out |= f.leaves
    levels = table_fields(q.store.schema, q.path)
    for level, fields in levels.items():
        out |= {f"{level}.{n}" if level else n for n in fields if n in names and n not in [*levels, *(f.path for f in q.lists.values())]}
    if q.path and q.days:
        out.add(f"{q.path.split('.')[0]}.{q.time}")
    if q.path and not any(x.startswith(f"{q.path}.") for x in out):
        out.add(f"{q.path}.{levels[q.path][0]}")
    return out


def used_names(q: Query) -> set[str]:
    """Names that outputs, measures and dependent functions may mean; a function of the row may mean any."""
    if any(callable(d) for d in q.dims.values()):
        plain = {n for d in q.dims.values() if callable(d) for n in getattr(d, "names", ())}
    else:
        plain = set()
    plain |= {d for d in q.dims.values() if isinstance(d, str)} | {m.of for m in q.measures.values() if m.of}
    return plain | {n for f in q.lists.values() for n in f.outer_names}


def row(function: Callable, *names: str, label: str | None = None) -> Callable:
    """A dimension computed from named columns; a label tells it from others where results are kept."""
    function.names, function.label = names, label
    return function


#: The day of an event: a dimension that views by day know.
DAY = row(lambda c: F.to_date(c("ts")), "ts", label="day of ts")


def in_order(preds, rates=()) -> list[Pred]:
    known = dict(rates)
    preds = list(preds)
    return reorder(preds, [known.get(p, 0.5) for p in preds])


def unnest(df: DataFrame, path: str, mode: str = "lazy", preds: tuple[Pred, ...] = (), drop: frozenset = frozenset(), outer_rows: bool = False, rates=()) -> DataFrame:
    """One row per record of a nested table, upper columns kept.

    lazy: the conjuncts of a level are tested before the next is opened; eager (the baseline): all levels are opened
    first, and each test is made to depend on the row's number, so that the optimizer leaves it above the generators.
    """
    parts = path.split(".")
    by_level = {k: in_order([p for p in preds if p.level == k], rates) for k in range(len(parts) + 1)}
    test = lambda df, k, hold=lambda t: t: _where(df, [hold(p.on(F.col(p.leaf.rsplit(".", 1)[-1]))) for p in by_level[k]])
    at = test(df, 0) if mode == "lazy" else df
    for depth, part in enumerate(parts, 1):
        keep = [c for c in at.columns if c != part and c not in drop]
        at = at.select(*keep, (F.inline_outer if outer_rows else F.inline)(F.col(part)))
        if mode == "lazy":
            at = test(at, depth)
    if mode != "lazy":
        for k in range(len(parts) + 1):
            at = test(at, k, held)
    return at


def held(test: Column) -> Column:
    """The same test, as one that the optimizer can't move below a generator or split."""
    return F.when(F.monotonically_increasing_id() >= 0, test).otherwise(F.lit(False))


def _where(df: DataFrame, tests: list[Column]) -> DataFrame:
    for t in tests:
        df = df.where(t)
    return df


def open_rows(q: Query, fields: dict[str, list[str]]) -> Column:
    """The queried table's rows of a profile as an array of structs of all fields on the path, tested level by level.

    fields: names by level, as table_fields gives them. A name that is on two levels is the deeper one's.
    """
    parts = q.path.split(".")

    def tests(x, depth):
        test = F.lit(True)
        for p in in_order([p for p in q.preds if p.level == depth], q.rates):
            test = test & F.coalesce(p.on(x[p.leaf.rsplit(".", 1)[-1]]), F.lit(False))
        return test & within(x[q.time], *q.days) if q.days and depth == 1 else test

    out = F.filter(parts[0], lambda x: tests(x, 1))
    have = fields[parts[0]]
    for depth, part in enumerate(parts[1:], 2):
        below = fields[".".join(parts[:depth])]
        upper = [n for n in have if n != part and n not in below]

        def deeper(x, part=part, depth=depth, upper=upper, below=below):
            kept = F.filter(x[part], lambda y: tests(y, depth))
            return F.transform(kept, lambda y: F.struct(*(x[n].alias(n) for n in upper), *(y[n].alias(n) for n in below)))

        out = F.flatten(F.transform(out, lambda x: deeper(x)))  # noqa: B023
        have = upper + below
    return out


def rows(q: Query, strategy: str, mode: str) -> DataFrame:
    """The rows to be grouped: filtered, unnested, with list functions as columns."""
    names = used_names(q)
    df = q.store.frame(required_leaves(q, names))
    functions = q.functions
    depth_of = table_fields(df.schema, q.path)
    inner = [n for level, fields in depth_of.items() if level for n in fields]
    dependent = {a: f for a, f in functions.items() if any(n in inner for n in f.outer_names)}
    fixed = {a: f for a, f in functions.items() if a not in dependent}
    low = tuple(p for p in q.preds if p.level == 0)
    if mode == "lazy":
        df = _where(df, [p.on(F.col(p.leaf)) for p in in_order(low, q.rates)])
    # once a profile, whatever is unnested later; equal functions once
    made: dict[ListFn, str] = {}
    for a, f in fixed.items():
        df = df.withColumn(a, F.col(made[f]) if f in made else compile_list(f))
        made.setdefault(f, a)
    if not q.path:
        return df
    first = q.path.split(".")[0]
    if dependent or q.empty:
        return depend(df, dependent, strategy, q, depth_of)
    arrays = {f.name for f in df.schema if isinstance(f.dataType, T.ArrayType) and f.name != first}
    if mode == "eager":
        at = unnest(df.drop(*arrays), q.path, mode, (*low, *(p for p in q.preds if p.level > 0)))
        return at.where(held(within(F.col(q.time), *q.days))) if q.days else at
    if q.days:
        df = df.withColumn(first, F.filter(first, lambda x: within(x[q.time], *q.days)))
    return unnest(df.drop(*arrays), q.path, mode, tuple(p for p in q.preds if p.level > 0), rates=q.rates)


def depend(df: DataFrame, dependent: dict[str, ListFn], strategy: str, q: Query, depth_of: dict[str, list[str]]) -> DataFrame:
    """The outer rows with list functions that depend on them, and a row for users without any if the query keeps these.

    nested_loop: evaluated for every outer row, p*q. cached_loop: once for every distinct parameter of a profile,
    kept in a map, p_u*q + p. hash_join: one pass over a profile's outer and inner rows computes all parameters,
    p + q; both are opened together and meet by user and parameter, where a bucketed store has them already: there
    is no exchange. group_join (for contrast): inner rows are grouped apart and joined, which is planned as a shuffle.
    """
    fields = list(dict.fromkeys(n for level in depth_of for n in depth_of[level] if level and not any(x == f"{level}.{n}" for x in depth_of)))
    arrays = [f.name for f in df.schema if isinstance(f.dataType, T.ArrayType)]
    plain = [c for c in df.columns if c not in arrays]
    opened = open_rows(q, depth_of)
    if strategy == "hash_join" and dependent:
        return meet(df, dependent, q, opened, plain, fields)
    own = {a: f for a, f in dependent.items() if strategy != "group_join"}
    for a, f in own.items():
        if strategy == "cached_loop":
            df = df.withColumn(f"_map_{a}", parameter_map(f, opened, fields))
    hold = {f"_of_{f.path}": F.col(f.path) for f in own.values()} if strategy == "nested_loop" else {}
    maps = [f"_map_{a}" for a in own] if strategy == "cached_loop" else []
    at = df.select(*plain, *maps, *(c.alias(n) for n, c in hold.items()), (F.inline_outer if q.empty else F.inline)(opened))
    for a, f in own.items():
        if strategy == "cached_loop":
            at = at.withColumn(a, or_empty(f, F.element_at(f"_map_{a}", key_of(f, F.col)))).drop(f"_map_{a}")
        else:
            at = at.withColumn(a, compile_list(f, array=F.col(f"_of_{f.path}")))
    at = at.drop(*hold)
    for a, f in dependent.items():
        if strategy == "group_join":
            at = _join_grouped(at, df, a, f, q.store.key)
    return at


def key_of(f: ListFn, value: Callable) -> Column:
    """The parameters of a dependent function, as the struct that they are kept under."""
    return F.struct(*(value(v.name).alias(f"k{i}") for i, v in enumerate(v for _, v in f.filters if isinstance(v, outer))))


def parameter_map(f: ListFn, opened: Column, fields) -> Column:
    """The function for every distinct parameter of a profile's outer rows; fields: those that rows have, others are the profile's."""
    names = [n for n, v in f.filters if isinstance(v, outer)]
    rest = replace(f, filters=tuple((n, v) for n, v in f.filters if not isinstance(v, outer)))
    keys = F.array_distinct(F.transform(opened, lambda x: key_of(f, lambda v: x[v] if v in fields else F.col(v))))

    def one(k):
        same = lambda x: _all(F.coalesce(x[n] == k[f"k{i}"], F.lit(False)) for i, n in enumerate(names))
        return F.struct(k.alias("k"), compile_list(rest, array=F.filter(f.path, same)).alias("v"))

    return F.map_from_entries(F.transform(keys, one))


def _all(tests) -> Column:
    out = F.lit(True)
    for t in tests:
        out = out & t
    return out


def or_empty(f: ListFn, value: Column) -> Column:
    return F.coalesce(value, {"count": F.lit(0).cast("bigint"), "has": F.lit(False)}[f.kind]) if f.kind in ("count", "has") else value


def _join_grouped(at: DataFrame, df: DataFrame, alias: str, f: ListFn, key: str) -> DataFrame:
    params = [(n, v.name) for n, v in f.filters if isinstance(v, outer)]
    rest = tuple((n, v) for n, v in f.filters if not isinstance(v, outer))
    inner = df.select(key, F.posexplode(F.filter(f.path, lambda x: matches(x, rest, f.dates))).alias("_pos", "_r"))
    own = [F.col(key).alias("_key"), *(F.col(f"_r.{n}").alias(f"_k{i}") for i, (n, _) in enumerate(params))]
    value = F.col(f"_r.{f.field}") if f.field else F.lit(1)
    counted = inner.groupBy(*own).agg(aggregate(f, value, F.col("_pos"), F.lit(True)).alias(alias))
    on = _all([F.col(key) == F.col("_key"), *(F.col(o) == F.col(f"_k{i}") for i, (_, o) in enumerate(params))])
    out = at.join(counted, on, "left").drop("_key", *(f"_k{i}" for i in range(len(params))))
    return out.withColumn(alias, or_empty(f, F.col(alias)))


def aggregate(f: ListFn, value: Column, pos: Column, mine: Column, over=lambda c: c) -> Column:
    """A list function as an aggregate of the rows that are its own: of a value and its place in the table."""
    own = lambda c: F.when(mine, c)
    if f.kind == "first":
        return over(F.min(own(F.struct(pos.alias("pos"), value.alias("v")))))["v"]
    if f.kind == "sum":
        return over(F.sum(own(value.cast("double"))))
    return over({"count": F.count(own(F.lit(1))), "has": F.max(own(F.lit(True))), "min": F.min(own(value)), "max": F.max(own(value))}[f.kind])


def meet(df: DataFrame, dependent: dict[str, ListFn], q: Query, opened: Column, plain: list[str], fields: list[str]) -> DataFrame:
    """Outer rows (tag 0) and each function's inner rows (tag 1, 2, ...) of a profile, opened together and aggregated by user and parameter."""
    key = q.store.key
    at = df.select(*plain, *{f.path for f in dependent.values()}, opened.alias("_outer"))
    functions = list(dependent.items())
    span = (q.time, *q.days) if q.days else None
    untested = not any(p.level for p in q.preds)
    # a table that is asked about itself, by its own fields and nothing else, has its inner rows in the outer ones
    itself = {a for a, f in functions if untested and f.path == q.path and f.dates == span and all(isinstance(v, outer) and v.name == n for n, v in f.filters)}
    shape = at.schema["_outer"].dataType.elementType
    inner_shapes = [T.StructType([x for x in at.schema[f.path].dataType.elementType if x.name in _fields_of(f)]) for _, f in functions]
    null = lambda t: F.lit(None).cast(t)

    def tagged(tag, pos, outer_row=None, inner_row=None):
        inner = [(inner_row if tag == j else null(t)).alias(f"i{j}") for j, t in enumerate(inner_shapes, 1)]
        return F.struct(F.lit(tag).alias("tag"), pos.alias("pos"), (outer_row if tag == 0 else null(shape)).alias("o"), *inner)

    rest = lambda f: tuple((n, v) for n, v in f.filters if not isinstance(v, outer))
    parts = [F.transform("_outer", lambda x, i: tagged(0, i, x))]
    if q.empty:
        parts[0] = F.when(F.size("_outer") > 0, parts[0]).otherwise(F.array(tagged(0, F.lit(0), null(shape))))
    for j, (a, f) in enumerate(functions, 1):
        if a in itself:
            continue
        small = lambda x, t=inner_shapes[j - 1]: F.struct(*(x[n].alias(n) for n in t.names)).cast(t)
        kept = F.filter(f.path, lambda x: matches(x, rest(f), f.dates))  # noqa: B023
        parts.append(F.transform(kept, lambda x, i: tagged(j, i, None, small(x))))  # noqa: B023
    at = at.select(*plain, F.inline(F.concat(*parts)))
    groups: dict[tuple, list] = {}
    for j, (a, f) in enumerate(functions, 1):
        groups.setdefault(tuple(v.name for _, v in f.filters if isinstance(v, outer)), []).append((j, a, f))
    for g, (names, members) in enumerate(groups.items()):
        for i, name in enumerate(names):
            value = F.when(F.col("tag") == 0, F.col(f"o.{name}") if name in fields else F.col(name))
            for j, _, f in members:
                value = value.when(F.col("tag") == j, F.col(f"i{j}.{[n for n, v in f.filters if isinstance(v, outer)][i]}"))
            at = at.withColumn(f"_p{g}_{i}", value)
        params = [f"_p{g}_{i}" for i in range(len(names))]
        w, known = Window.partitionBy(key, *params), _all(F.col(p).isNotNull() for p in params)
        for j, a, f in members:
            mine = (F.col("tag") == 0) & F.col("o").isNotNull() if a in itself else F.col("tag") == j
            value = F.col(f"{'o' if a in itself else f'i{j}'}.{f.field}") if f.field else F.lit(1)
            total = aggregate(f, value, F.col("pos"), mine, lambda c, w=w: c.over(w))
            at = at.withColumn(a, or_empty(f, F.when(known, total)))
    return at.where("tag = 0").select(*plain, "o.*", *dependent)


def _fields_of(f: ListFn) -> set[str]:
    return {n for n, v in f.filters if isinstance(v, outer)} | ({f.field} if f.field else set())


def finish(df: DataFrame, q: Query) -> DataFrame:
    """Grouping by all dimensions, measures, having, order and limit."""
    dims = [(d(F.col) if callable(d) else F.col(d)).alias(a) for a, d in q.dims.items()]
    if not q.measures:
        return conclude(df.select(*dims), q)
    plain = plain_measures(q)
    need = [m.of for m in plain.values() if m.of]
    out = df.select(*dims, *(c for c in dict.fromkeys(need) if c not in q.dims)).groupBy(*q.dims)
    return conclude(out.agg(*(m.column().alias(a) for a, m in plain.items())), q)


def plain_measures(q: Query) -> dict[str, Measure]:
    """The measures to aggregate: a ratio of columns needs their sums, one of measures nothing more."""
    plain = {a: m for a, m in q.measures.items() if m.kind != "ratio"}
    for m in q.measures.values():
        if m.kind == "ratio" and m.of not in q.measures:
            plain |= {f"_sum_{n}": Measure("sum", n) for n in (m.of, m.by)}
    return plain


def conclude(out: DataFrame, q: Query) -> DataFrame:
    """What follows the aggregation: ratios, having, order and limit."""
    if q.measures:
        for a, m in q.measures.items():
            if m.kind == "ratio":
                x, y = (m.of, m.by) if m.of in q.measures else (f"_sum_{m.of}", f"_sum_{m.by}")
                out = out.withColumn(a, F.try_divide(F.col(x).cast("double"), F.col(y)))
        out = out.select(*q.dims, *q.measures)
    out = out.where(q.keep) if q.keep else out
    out = out.orderBy(*q.order) if q.order else out
    return out.limit(q.most) if q.most is not None else out


def explain_counts(q: Query) -> DataFrame:
    """(step, rows): what a query over a nested table costs in rows, whatever the machine; one pass over its leaves.

    Profiles read and left by their own conditions; rows of the queried table opened lazily and eagerly, and left by
    theirs; evaluations of independent list functions, and rows that dependent ones touch by each strategy.
    """
    df = q.store.frame(required_leaves(q, used_names(q)))
    fields = table_fields(df.schema, q.path)
    inner = {n for level in fields if level for n in fields[level]}
    low = _all(F.coalesce(p.on(F.col(p.leaf)), F.lit(False)) for p in q.preds if p.level == 0)
    first = q.path.split(".")[0]
    df = df.select("*", low.alias("_low"), open_rows(q, fields).alias("_rows"))
    size = lambda c: F.size(c).cast("bigint")
    total = lambda c: F.coalesce(F.sum(F.when(F.col("_low"), c)), F.lit(0)).cast("bigint")
    steps = {"profiles read": F.count("*"), "profiles left": F.count_if("_low"), "rows opened": total(size(first)), "rows opened eagerly": F.sum(size(first)), "rows left": total(size("_rows"))}
    dependent = [f for f in q.functions.values() if any(n in inner for n in f.outer_names)]
    steps["list functions once a profile"] = total(F.lit(len(set(q.functions.values()) - set(dependent))))
    cost = {"nested_loop": [], "cached_loop": [], "hash_join": []}
    for f in dependent:
        keys = size(F.array_distinct(F.transform("_rows", lambda x: key_of(f, lambda v: x[v] if v in inner else F.col(v)))))  # noqa: B023
        p, r = size("_rows"), size(f.path)
        for name, c in (("nested_loop", p * r), ("cached_loop", keys * r + p), ("hash_join", p + r)):
            cost[name].append(total(c))
    steps |= {f"dependent, {name}": sum(c[1:], c[0]) for name, c in cost.items() if c}
    one = df.agg(*(c.alias(f"c{k}") for k, c in enumerate(steps.values())))
    return one.select(F.inline(F.array(*(F.struct(F.lit(n).alias("step"), F.col(f"c{k}").alias("rows")) for k, n in enumerate(steps)))))


def register(store: Store, name: str) -> None:
    """Plain SQL over the store: a view of profiles, one of each nested table with the user's columns, and functions."""
    spark = store.spark
    df = store.frame()
    df.createOrReplaceTempView(name)
    plain = [f.name for f in store.schema if not isinstance(f.dataType, T.ArrayType)]
    for f in store.schema:
        if isinstance(f.dataType, T.ArrayType):
            df.select(*plain, F.posexplode(f.name).alias("pos", "r")).select(*plain, "pos", *(F.col(f"r.{x.name}").alias(x.name if x.name not in plain else f"{f.name}_{x.name}") for x in f.dataType.elementType)).createOrReplaceTempView(f"{name}_{f.name}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ctr(clicks BIGINT, views BIGINT) RETURNS DOUBLE RETURN try_divide(CAST(clicks AS DOUBLE), views)")
