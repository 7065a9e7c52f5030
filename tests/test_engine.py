"""Worked examples, goldens, plans and invariants."""

from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from audience.functions import attribution, predicates, segments
from audience.functions.lists import compile_list, nested_agg, nested_count, nested_has, nested_lookup, nested_max, nested_min, nested_sum, outer
from audience.functions.predicates import Pred
from audience.operators import analytics, baselines, bidding, codec, linkage, quality, reconcile, ring, runtime, store, taxonomy
from audience.plans import metrics, views
from audience.plans.query import DAY, Measure, count, count_distinct, query, unnest
from audience.sources import stores, tables
from audience.sources.shared import scratch
from audience.workloads import activation, analysis, integration

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def b(spark):
    return stores.behaviour(spark, SF)


def test_goldens(spark, b):
    hist = analysis.hist_visits_ctr(spark, SF).collect()
    assert len(hist) == 100 and sum(r.users for r in hist) == 150 and [r.users for r in hist if r.stock_ctr is None] == [1]
    reach = analysis.reach_by_frequency(spark, SF).collect()
    assert (len(reach), sum(r.users for r in reach), max(r.frequency for r in reach)) == (34, 175, 5)
    assert sum(r["value"] for r in activation.attr_frequency(spark, SF).collect()) == 490
    report = {(r.model, r.channel): r.credit for r in integration.attr_channel_report(spark, SF).collect()}
    assert [report["last_touch", c] for c in ("display", "mobile", "search", "social", "video")] == [136, 170, 173, 127, 163]
    assert report["linear", "display"] == pytest.approx(144.8333, abs=1e-3)
    quality_ = {r.strategy: r.correct for r in integration.link_quality(spark, SF).collect()}
    assert quality_ == {"earliest": 1217, "latest": 1154, "majority": 1363, "weighted": 750}


def test_header_and_payload_example(spark):
    """Two users with one and two impressions, two providers each; then an idle user and a childless impression."""
    rows = [(0, [[1, 2]]), (1, [[3, 4], [5, 6]])]
    make = lambda rows: spark.createDataFrame([(u, [([(p,) for p in x],) for x in xs]) for u, xs in rows], "user_id bigint, imp array<struct<att:array<struct<p:int>>>>")
    got = {(r.level, r.idx): (r.start, r.cnt) for r in codec.sub_headers(make(rows), "imp", "att", 1).collect()}
    assert got == {(1, 0): (0, 2), (1, 1): (2, 4), (2, 0): (0, 2), (2, 1): (2, 2), (2, 2): (4, 2)}
    one = codec.encode(make(rows), "imp", "att", "p", 1).first()
    assert one.payload == [1, 2, 3, 4, 5, 6]
    rows += [(2, []), (3, [[], [7]])]
    back = codec.decode(codec.encode(make(rows), "imp", "att", "p", 2))
    assert sorted((r.user_id, r.lists) for r in back.collect()) == rows


def test_list_functions_on_empty_and_null(spark):
    df = spark.createDataFrame([(1, []), (2, [("a", 2.0), ("b", None), (None, 5.0)])], "user_id int, t array<struct<k:string,v:double>>")
    c = lambda fn: [r[0] for r in df.orderBy("user_id").select(compile_list(fn)).collect()]
    assert c(nested_count("t")) == [0, 3] and c(nested_sum("t", "v")) == [None, 7.0] and c(nested_has("t", k="a")) == [False, True]
    assert c(nested_min("t", "v")) == [None, 2.0] and c(nested_max("t", "v", k=["a", "b"])) == [None, 2.0]
    total = nested_agg("t", lambda x: x["v"] > 1, F.lit(0.0), lambda a, x: a + x["v"])
    assert [r[0] for r in df.orderBy("user_id").select(total).collect()] == [0.0, 7.0]
    assert [r[0] for r in df.orderBy("user_id").select(nested_lookup("t", "k", F.lit("a"), "v")).collect()] == [None, 2.0]


def test_strategies_and_modes_agree(spark, b):
    q = analysis.reach(b)
    rows = [sorted(map(tuple, q.frame(s).collect())) for s in ("nested_loop", "cached_loop", "hash_join", "group_join")]
    assert rows[0] == rows[1] == rows[2] == rows[3] and rows[0]
    narrowed = q.where(Pred("impressions.channel", "=", "mobile"))
    assert sorted(map(tuple, narrowed.frame("hash_join").collect())) == sorted(map(tuple, narrowed.frame("nested_loop").collect()))
    for kind in ("nested_loop", "cached_loop", "group_join"):
        other = analysis.dep_functions(spark, SF, kind)
        assert sorted(map(tuple, other.collect())) == sorted(map(tuple, analysis.dep_functions(spark, SF).collect()))
    lazy, seen_lazy = metrics.counted(unnest(b.frame().where("country = 'NATION_19'"), "impressions"), "lazy")
    eager, seen_eager = metrics.counted(unnest(b.frame(), "impressions"), "eager")
    lazy.count(), eager.count()
    assert seen_lazy.get["rows"] < seen_eager.get["rows"] == 1982
    # the baseline opens all before it tests anything: its tests stay above the generator
    text = metrics.plan_text(analysis.eager_unnest(spark, SF))
    assert text.index("monotonically_increasing_id") < text.index("Generate") and "In(country" not in text
    text = metrics.plan_text(analysis.lazy_unnest(spark, SF))
    assert "monotonically" not in text and "In(country" in text


def test_plans(spark, b):
    q = analysis.reach(b, *analysis.COUNTRIES).frame()
    assert len(metrics.read_schema(q)) == 1 and "ad_type" not in metrics.read_schema(q)[0] and "clicks" not in metrics.read_schema(q)[0]
    text = metrics.plan_text(q)
    assert "Cartesian" not in text and "NestedLoop" not in text
    deep = stores.commerce(spark, SF).frame({"impressions.attributions.provider_id"})
    assert "credit" not in metrics.read_schema(deep)[0] and "provider_id" in metrics.read_schema(deep)[0]
    assert metrics.scans(analysis.multi_query_batch(spark, SF)) == 1
    for made in (analysis.reach(b).frame("hash_join"), analysis.dep_functions(spark, SF).groupBy("n_views").count(), analysis.multi_query_batch(spark, SF)):
        assert (metrics.exchanges(made), metrics.scans(made)) == (1, 1)
    assert metrics.scans(analysis.reach(b).frame("group_join")) == 2
    dated = analysis.view_shallow_dates(spark, SF)
    skipped, every = metrics.pruned(dated, analysis.shallow(spark, SF).store.path)
    assert 0 < skipped < every
    skipped, every = metrics.pruned(analysis.view_combined_dates(spark, SF), analysis.combined(spark, SF).store.path)
    assert 0 < skipped < every and every - skipped <= 3
    packed = {r.leaf: r for r in analysis.compression_ratio(spark, SF).collect()}
    assert packed["impressions.channel"].raw_bytes > 0 and any(r.ratio > 1.2 for r in packed.values())
    spark.conf.set("spark.sql.legacy.bucketedTableScan.outputOrdering", "true")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        x, y = (s.frame() for s in analysis.split_stores(spark, SF))
        assert metrics.exchanges(store.merge(x, y)) == 0
    finally:
        spark.conf.unset("spark.sql.legacy.bucketedTableScan.outputOrdering")
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_costs(spark, b):
    cost = {r.strategy: r.cost for r in analysis.dep_cost(spark, SF).collect()}
    assert cost["hash_join"] == 2 * 1982 < cost["cached_loop"] < cost["nested_loop"]
    evals = {}
    for r in analysis.predicate_evals(spark, SF).collect():
        evals.setdefault(r.kind, []).append(r.evaluated)
    weigh = lambda kind, preds: sum(n * p.cost for n, p in zip(sorted(evals[kind], reverse=True), preds))
    assert weigh("reordered", predicates.reorder(analysis.CONJUNCTS, [0.4, 0.5, 0.33])) < weigh("written", analysis.CONJUNCTS)
    rates = predicates.estimate(b.frame(), [F.col("country") == "NATION_19", F.lit(True)], 1.0)
    assert rates[1] == 1.0 and rates[0] < 0.2
    assert predicates.rank([20, 1, 1], [0.5, 1.0, 0.1]) == [2, 0, 1]


def test_views(spark, b):
    fine, coarse = analysis.fine(spark, SF), analysis.coarse(spark, SF)
    assert fine.store.bytes() < coarse.store.bytes() < b.bytes()
    assert metrics.view_ratio(fine.store.bytes(), b.bytes()) < 0.3
    q = analysis.reach(b, *analysis.COUNTRIES)
    assert views.choose(analysis.visits_and_ctr(b), [fine, coarse]) is None and views.choose(q, [coarse, fine]) is fine
    assert not analysis.deep(spark, SF).matches(q) and analysis.deep(spark, SF).matches(analysis.one_advertiser(b))
    pruned = analysis.view_lifespan(spark, SF)
    assert any("first_month" in f for f in metrics.partition_filters(pruned))
    cache = views.ResultCache(spark, most=1)
    assert sorted(map(tuple, cache.get(q).collect())) == sorted(map(tuple, cache.get(q).collect())) and cache.hits == 1
    again = views.ResultCache(spark, cache.folder)  # as after a restart
    assert again.get(analysis.reach(b, *analysis.COUNTRIES)).count() and again.hits == 1
    cache.get(analysis.reach(b, "NATION_1"))
    assert len(cache.used) == 1 and views.ResultCache(spark, cache.folder).get(q).count() and cache.hits == 1
    assert views.ResultCache(spark, most_bytes=0).get(q).count() == again.get(q).count()
    plain = analysis.visits_and_ctr(b)
    assert views.describe(plain) is None and views.describe(q.select(day=views.DAY)) != views.describe(q)
    fine_ones, coarse_ones = analysis.advised(spark, SF), analysis.advised(spark, SF, coarse=True)
    assert fine_ones and sum(v.store.bytes() for v in fine_ones) < 0.8 * b.bytes()
    assert views.choose(q, fine_ones).store.bytes() < min([v.store.bytes() for v in coarse_ones if v.matches(q)] + [b.bytes()])
    sizes = {"user_id": 5, "i.a": 10, "i.b": 100, "c.x": 50}
    chosen = views.advise_vertical([(frozenset({"i.a"}), 5.0), (frozenset({"c.x"}), 1.0)], sizes, 70)
    assert chosen == [frozenset({"i.a"}), frozenset({"c.x"})]
    assert views.advise_vertical([(frozenset({"i.a"}), 5.0)], sizes, 70, coarse=True) == []
    having = query(b).select(country="country").measure(n=count()).having("n > 7").order_by("n").limit(2).frame()
    assert having.count() <= 2


def random_query(rng, b):
    """Dates, conditions at every level, list functions over each table, distinct users, having, order and limit, at random."""
    path = rng.choice([None, "impressions", "clicks", "actions", "impressions.attributions"], p=[0.1, 0.4, 0.2, 0.2, 0.1])
    table = (path or "impressions").split(".")[0]
    q = query(b) if path is None else query(b).over(path)
    advertiser = int(rng.integers(0, 10))
    if path and rng.random() < 0.6:
        q = q.where(Pred(f"{table}.advertiser_id", "=", advertiser))
    if path and rng.random() < 0.2:
        q = q.where(Pred(f"{table}.campaign_id", ">=", 30))
    if path and rng.random() < 0.2:
        q = q.where(Pred(f"{table}.channel", "=", "mobile"))
    if rng.random() < 0.4:
        q = q.where(Pred("country", "in", analysis.COUNTRIES))
    if rng.random() < 0.4:
        first = int(rng.integers(1, 28))
        q = q.dates(f"2024-01-{first:02d}", f"2024-01-{int(rng.integers(first, 31)):02d}")
    lists = {}
    if path is None or rng.random() < 0.35:
        other = str(rng.choice(["impressions", "clicks", "actions"]))
        only = [{}, {"advertiser_id": advertiser}, {"advertiser_id": outer("advertiser_id")}][int(rng.integers(0, 3 if path else 2))]
        lists["f"] = [nested_count(other, **only), nested_has(other, channel="mobile", **only), nested_max(other, "ts", **only)][int(rng.integers(0, 3))]
    q = q.let(**lists)
    names = ["country", "segment"] + (["advertiser_id", "campaign_id"] if path else []) + (["channel"] if path and rng.random() < 0.2 else [])
    dims = {n: n for n in rng.choice(names, int(rng.integers(1, 3)), replace=False).tolist()}
    if path and rng.random() < 0.2 and "." not in path:
        dims["day"] = DAY
    q = q.select(**dims, **{n: n for n in lists})
    field = {"actions": "revenue", "impressions": "value"}.get(path)
    measures = {"n": count()}
    if rng.random() < 0.3:
        measures["users"] = count_distinct("user_id")
    if field:
        measures |= {str(k): Measure(str(k), field) for k in rng.choice(["sum", "min", "max", "avg"], int(rng.integers(0, 3)), replace=False)}
    q = q.measure(**measures)
    if rng.random() < 0.3:
        q = q.having("n > 1")
    if rng.random() < 0.2:
        q = q.order_by("n", *q.dims).limit(3)
    return q.keep_empty() if path and rng.random() < 0.05 else q


def test_views_give_what_the_store_gives(spark):
    """Whatever a view matches, it answers as the full store does."""
    small = "/root/testdata/sf0.001"
    b = stores.behaviour(spark, small)
    catalog = [f(spark, small) for f in (analysis.by_day, analysis.coarse, analysis.deep)]
    leaves = {"country", "segment", *(f"impressions.{n}" for n in ("advertiser_id", "campaign_id", "ts", "value"))}
    catalog += [views.build_vertical(b, leaves, name="fine"), views.build_combined(b, leaves, "advertiser_id"), views.build_shallow(b, "lives")]
    catalog.append(views.build_deep(b, "campaign_id", "by_campaign"))
    rng, used = np.random.default_rng(11), {}
    rounded = lambda df: sorted((tuple(round(v, 6) if isinstance(v, float) else v for v in r) for r in df.collect()), key=repr)
    for _ in range(60):
        q = random_query(rng, b)
        found = views.match(q, catalog)
        if found:
            want = rounded(q.frame())
            for v in found:
                assert rounded(v.rewrite(q)) == want, (v.name, q)
                used[v.name] = used.get(v.name, 0) + 1
    assert all(used.get(n, 0) >= 3 for n in ("by_day", "fine", "coarse", "deep", "combined", "lives")), used


def test_views_refuse(spark, b):
    """The cases in which a view has not all that a query counts."""
    by_day, deep, fine, life = (f(spark, SF) for f in (analysis.by_day, analysis.deep, analysis.fine, analysis.shallow))
    q = query(b).over("impressions").select(country="country").measure(n=count())
    three = q.where(Pred("impressions.advertiser_id", "=", 3))
    assert by_day.matches(q) and by_day.matches(q.dates("2024-01-01", "2024-01-02").having("n > 1").limit(2))
    for bad in (q.measure(users=count_distinct("user_id")), q.let(c=nested_count("clicks")), q.keep_empty(), q.select(ad_type="ad_type"), q.measure(s=Measure("sum", "k")), query(b).select(country="country").measure(n=count())):
        assert not by_day.matches(bad)
    assert by_day.matches(q.measure(c=count_distinct("campaign_id"))) and not by_day.matches(replace(q, store=stores.commerce(spark, SF)))
    assert deep.matches(three) and deep.matches(three.let(c=nested_count("clicks", advertiser_id=outer("advertiser_id"))))
    for bad in (q, three.let(c=nested_count("clicks")), three.keep_empty(), query(b).over("clicks").where(Pred("impressions.advertiser_id", "=", 3)).measure(n=count())):
        assert not deep.matches(bad)
    assert deep.rewrite(q.where(Pred("impressions.advertiser_id", "=", 999))).count() == 0
    assert not fine.matches(q.dates("2024-01-01", "2024-01-02")) and not life.matches(q)
    assert views.build_shallow(b, "s", leaves={"country"}).matches(q) is False


def test_merge_is_build(spark):
    users, good = tables.geography(spark, SF), tables.good_events(spark, SF)
    cut = F.col("ts") < F.lit("2024-01-30").cast("timestamp_ntz")
    build = lambda g: store.build_profiles(users, {"events": (g.select("user_id", "event_id", "ts"), "user_id", ["ts", "event_id"])})
    sort = lambda df: df.withColumn("events", F.array_sort("events"))
    merged, whole = store.merge(build(good.where(cut)), build(good.where(~cut))), build(good)
    assert sort(merged).exceptAll(sort(whole)).count() == 0 == sort(whole).exceptAll(sort(merged)).count()
    folder = scratch(spark)
    store.publish(users.limit(3), folder)
    store.publish(users.limit(5), folder)
    assert store.latest(spark, folder).count() == 5
    with pytest.raises(ValueError):
        store.check_compatible(store.Store.of(users, shards=2), store.Store.of(users, shards=4))


def test_attribution(spark):
    paths = spark.createDataFrame([(1, "2024-01-09", [("2024-01-01", 1, "tv", "view"), ("2024-01-05", 2, "web", "click"), ("2024-01-08", 3, "mobile", "view")])], "action_id int, action_ts string, touches array<struct<t:string,event_id:int,channel:string,event_type:string>>")
    paths = paths.select("action_id", F.col("action_ts").cast("timestamp_ntz").alias("action_ts"), F.transform("touches", lambda x: F.named_struct(F.lit("t"), x["t"].cast("timestamp_ntz"), F.lit("event_id"), x["event_id"], F.lit("channel"), x["channel"], F.lit("event_type"), x["event_type"])).alias("touches"))
    credit = lambda m: [r.credit for r in attribution.apply(paths, m).orderBy("touch_id").collect()]
    assert credit("last_touch") == [0, 0, 1] and credit("last_click") == [0, 1, 0] and credit("first_touch") == [1, 0, 0]
    assert credit("position") == pytest.approx([0.4, 0.2, 0.4]) and sum(credit("time_decay")) == pytest.approx(1) and credit("time_decay")[2] > credit("time_decay")[0]
    assert credit(lambda t, a: F.transform(t, lambda x, i: F.when(i == 1, 1.0).otherwise(0.0))) == [0, 1, 0]
    seq = spark.createDataFrame([(["a", "b"], True), (["a"], False), (["b"], True), (["c"], False)], "steps array<string>, converted boolean")
    for model in (attribution.markov, attribution.shapley):
        got = {r.channel: r.credit for r in model(seq).collect()}
        assert sum(got.values()) == pytest.approx(2) and got["b"] > got["a"] and got.get("c", 0) == pytest.approx(0)
    assert {r.provider_id: r.revenue for r in attribution.revenue(spark.createDataFrame([(2.0, [(1, 0.75), (2, 0.25)])], "price double, credits array<struct<provider_id:int,credit:double>>")).collect()} == {1: 1.5, 2: 0.5}


def test_segments_and_credit(spark):
    assert segments.provider_credit(activation.FOUR) == {1: 0.75, 2: 0.25}
    a, own = segments.Leaf("a", lambda: F.col("x") > 1, 7), segments.Leaf("o", lambda: F.col("x") > 5)
    df = spark.createDataFrame([(1, 2), (2, 9), (3, None)], "user_id int, x int")
    got = {(r.user_id, r.segment_id) for r in segments.evaluate(df, {0: segments.All((a, own)), 1: segments.Not(a), 2: segments.Any((a, own))}).collect()}
    assert got == {(2, 0), (3, 1), (1, 2), (2, 2)}
    credit = {r.user_id: r.c for r in df.select("user_id", segments.satisfied_credit(segments.All((a, segments.Not(own)))).alias("c")).collect()}
    assert credit[3] == [] and [tuple(x) for x in credit[1]] == [(7, 1.0)]


def test_auctions(spark):
    bids = spark.createDataFrame([(1, 0, 10, 2.0), (1, 0, 11, 2.0), (1, 1, 12, 1.5), (2, 1, 12, 0.7), (3, 2, 13, 0.001)], "request_id int, buyer_id int, campaign_id int, bid double")
    sold = {r.request_id: (r.buyer_id, r.campaign_id, r.price) for r in bidding.second_price(bidding.first_price(bids)).collect()}
    assert sold == {1: (0, 10, 1.5), 2: (1, 12, 0.01)}
    wins = activation.budget_pace(spark, SF)
    spent = wins.groupBy("campaign_id").agg(F.max("spent").alias("s")).join(tables.campaigns(spark, SF), "campaign_id")
    assert spent.where(F.col("s") > F.col("budget") / F.col("days") + 1e-6).count() == 0


def test_ring(spark):
    moved = {r.method: r.moved / r["keys"] for r in activation.ring_moved(spark, SF).collect()}
    assert moved["ring"] < 0.35 < 0.7 < moved["modulo"]
    places = ring.owners(5, ring.build(["a", "b", "c"]), 3)
    assert sorted(places) == ["a", "b", "c"]
    assert activation.ring_balance(spark, SF).first().imbalance < 1.6


def test_runtime(spark):
    old, new = activation._recent(spark, SF)
    r = runtime.update_bytes(old, new).first()
    assert r.client_bytes > 3 * r.server_bytes
    small = runtime.derive(stores.behaviour(spark, SF).frame(), cap=3, horizon_days=5)
    assert small.select(F.max(F.size("impressions"))).first()[0] <= 3


def test_models(spark):
    model, rows = analytics.kmeans(tables.table(spark, SF, "embeddings"), "embedding", 10)
    assert rows.select("cluster").distinct().count() == 10 and model.summary.trainingCost > 0 and -1 <= analytics.evaluate(rows, "cluster") <= 1
    d = tables.table(spark, SF, "documents").join(tables.table(spark, SF, "labels"), "doc_id").select("quality", (F.regexp_count("text", F.lit("[A-Z]")) / F.length("text")).alias("x"), (F.regexp_count("text", F.lit("[^\\w\\s.,]")) / F.length("text")).alias("y"))
    _, scored = analytics.logistic(d, ["x", "y"], "quality", maxIter=20)
    assert analytics.evaluate(scored, "classifier") > 0.8
    assert activation.assoc_rules(spark, SF).columns == ["antecedent", "consequent", "confidence", "lift", "support"]


def test_edge_cases(spark):
    e = spark.createDataFrame([(1, None, 5, "view", 1.0), (None, "2024-01-01", 6, "view", 1.0), (2, "2024-01-01", 7, "odd", 1.0), (2, "2024-01-01", 8, "click", -1.0), (2, "2024-01-02", 9, "click", 1.0)], "user_id bigint, t string, event_id bigint, event_type string, value double").withColumn("ts", F.col("t").cast("timestamp_ntz"))
    good, bad = quality.sanity(e, quality.event_rules())
    assert [r.event_id for r in good.collect()] == [9] and sorted(r.reason for r in bad.collect()) == ["missing time", "missing user", "unknown type", "value out of range"]
    a = e.where("event_id = 9").select("user_id", "ts", "event_id")
    assert reconcile.as_of(a, a, ["user_id"], "x").first().x is None  # equal times don't match
    assert linkage.conflicts(tables.mappings(spark, "/root/testdata/sf0.001").limit(0)).count() == 0
    assert taxonomy.validate(tables.taxonomy(spark, "/root/testdata/sf0.001")).count() == 0
    wide = baselines.global_schema([spark.range(1).toDF("a"), spark.range(1).toDF("b")])
    assert metrics.schema_width(wide) == 2
    path = scratch(spark)
    baselines.write_rows(stores.behaviour(spark, SF).frame(), path)
    size = lambda p: spark._jvm.org.apache.hadoop.fs.Path(p).getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(spark._jvm.org.apache.hadoop.fs.Path(p)).getLength()
    assert size(path) > stores.behaviour(spark, SF).bytes()
    direct = stores.behaviour(spark, SF).frame().select(compile_list(nested_count("clicks")).cast("double").alias("x"), compile_list(nested_count("impressions")).cast("double").alias("y"))
    hist = direct.groupBy("x", "y").agg(F.count("*").alias("n"))
    assert analytics.weighted_corr(hist, "x", "y", "n").first().r == pytest.approx(np.corrcoef(*zip(*direct.collect()))[0, 1])


def test_closure_of_any_depth_and_cycles(spark):
    chain = [(1, f"n{k}", f"n{k - 1}" if k else None) for k in range(40)]
    loop = [(2, "a", "b"), (2, "b", "c"), (2, "c", "a"), (2, "x", "a")]
    nodes = spark.createDataFrame(chain + loop, "taxonomy_id int, category_id string, parent_category_id string")
    got = {(r.taxonomy_id, r.ancestor, r.descendant): r.depth for r in taxonomy.closure(nodes).collect()}
    assert {k: v for k, v in got.items() if k[0] == 1} == {(1, f"n{i}", f"n{j}"): j - i for j in range(40) for i in range(j + 1)}
    assert got[2, "c", "x"] == 3 and [r.depth for r in taxonomy.closure(nodes).where("depth > 0 AND ancestor = descendant").collect()] == [3, 3, 3]
    assigned = spark.createDataFrame([(1, "n39", 7)], "taxonomy_id int, category_id string, provider_user_id int")
    assert taxonomy.rollup(assigned, taxonomy.closure(nodes)).count() == 40


def test_bloom_match_is_brute_force(spark, sf):
    c = tables.table(spark, sf, "customer").select(F.col("c_custkey").alias("id"), F.concat_ws(" ", F.sha1(F.col("c_custkey").cast("string")).substr(1, 9), "c_mktsegment").alias("name")).limit(150)
    other = c.withColumn("name", F.concat(F.col("name").substr(1, 4), F.col("name").substr(4, 100)))
    bits = lambda df: {r.id: set(r.b) for r in df.select("id", linkage._bits(F.col("name"), 2, 512, 3).alias("b")).collect()}
    x, y = bits(c), bits(other)
    want = {(i, j) for i in x for j in y if 2 * len(x[i] & y[j]) >= 0.8 * (len(x[i]) + len(y[j]))}
    assert {(r.left_id, r.right_id) for r in linkage.bloom_match(c, other, "name").collect()} == want and len(want) >= 150


def test_bloom_match_moves_rows_not_pairs(spark):
    """Strings with a long part in common: no step of the plan has a row a pair, and blocks of any size give the same."""
    names = spark.range(60).select("id", F.concat(F.substring(F.sha1(F.col("id").cast("string")), 1, 12), F.lit(" FURNITURE")).alias("name"))
    out = linkage.bloom_match(names, names, "name")
    assert " Join" not in out._jdf.queryExecution().optimizedPlan().toString()
    assert {(r.left_id, r.right_id) for r in out.collect()} >= {(k, k) for k in range(60)}
    few = names.unionAll(spark.createDataFrame([(None, "x"), (99, None)], "id bigint, name string"))
    assert sorted(map(tuple, linkage.bloom_match(few, few, "name", block=7).collect())) == sorted(map(tuple, out.collect()))

def test_shapley_is_its_definition(spark):
    from itertools import permutations

    rng = np.random.default_rng(2)
    paths = [([str(x) for x in rng.choice(list("abcd"), int(rng.integers(1, 6)))], bool(rng.random() < 0.7)) for _ in range(40)]
    worth = lambda s: sum(c and set(p) <= s for p, c in paths)
    want = dict.fromkeys("abcd", 0.0)
    for order in permutations("abcd"):
        for k, c in enumerate(order):
            want[c] += (worth({*order[:k], c}) - worth(set(order[:k]))) / 24
    got = {r.channel: r.credit for r in attribution.shapley(spark.createDataFrame(paths, "steps array<string>, converted boolean")).collect()}
    assert got == pytest.approx(want)


def test_put_writes_what_is_put(spark, b):
    few = b.frame().where("user_id < 20")
    over = runtime.put(b, few)
    assert over.layers[0].bytes() < b.bytes() / 2 and over.frame().count() == b.frame().count()
    found = runtime.get(b, few)
    assert "In(user_id" in metrics.plan_text(found) and found.count() == few.count()
    assert runtime.get(b, few.limit(0)).count() == 0
    for _ in range(5):
        over = runtime.put(over, few)
    assert len(over.layers) < 4 and over.frame().count() == b.frame().count()
    assert metrics.exchanges(runtime.put(b, few).frame()) <= 1


def test_chunks_of_a_shard(spark, b):
    rows = [(u, [[u * 10 + k] * (k % 3) for k in range(u % 5)]) for u in range(60)]
    df = spark.createDataFrame([(u, [([(p,) for p in x],) for x in xs]) for u, xs in rows], "user_id bigint, imp array<struct<att:array<struct<p:int>>>>")
    encoded = codec.encode(df, "imp", "att", "p", 3, chunk_values=5)
    assert encoded.count() > 9 and encoded.agg(F.max(F.size("payload"))).first()[0] < 5 + 4
    assert sorted((r.user_id, r.lists) for r in codec.decode(encoded).collect()) == rows


def test_queries_without_sql(spark, sf):
    """What SQL can't say, against plain versions of it."""
    from audience.workloads.registry import QUERIES

    e = tables.good_events(spark, sf, located=False).where("event_type = 'view'").select("campaign_id", F.to_date("ts").alias("day"), "ts", "event_id", "value").orderBy("ts", "event_id").collect()
    left, want = {}, set()
    for r in e:
        if r.value <= left.setdefault((r.campaign_id, r.day), 60.0):
            left[r.campaign_id, r.day] -= r.value
            want.add(r.event_id)
    assert {r.event_id for r in QUERIES["udf_group_map"](spark, sf).collect()} == want
    l, p = tables.table(spark, sf, "lineitem"), tables.table(spark, sf, "part")
    baskets = {}
    for r in l.join(p, F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", "p_type").collect():
        baskets.setdefault(r.l_orderkey, set()).add(r.p_type)
    support = lambda items: sum(items <= b for b in baskets.values()) / len(baskets)
    got = {(frozenset(r.antecedent), r.consequent[0]): (r.confidence, r.support) for r in QUERIES["assoc_rules"](spark, sf).collect()}
    kinds = sorted(set().union(*baskets.values()))
    for a in [frozenset([x]) for x in kinds] + [frozenset([x, y]) for x in kinds for y in kinds if x < y]:
        for c in kinds:
            if c not in a and support(a | {c}) >= 0.2 and support(a | {c}) / support(a) >= 0.5:
                assert got.pop((a, c)) == pytest.approx((support(a | {c}) / support(a), support(a | {c})))
    assert all(len(a) > 2 for a, _ in got)
    sampled = [sorted(map(tuple, QUERIES["op_sample"](spark, sf).collect())) for _ in range(2)]
    assert sampled[0] == sampled[1] and 0 < len(sampled[0])
    p = [r.p for r in QUERIES["audience_model"](spark, sf).collect()]
    assert all(0 <= x <= 1 for x in p) and len(p) == stores.behaviour(spark, sf).frame(set()).count()
    moved = {r.method: r.asDict() for r in QUERIES["ring_moved"](spark, sf).collect()}
    ids = [r[0] for r in tables.table(spark, sf, "customer").select("c_custkey").collect()]
    five, six = (ring.build([f"node{k}" for k in range(n)]) for n in (5, 6))
    assert moved["ring"]["moved"] == sum(ring.owners(i, five, 1) != ring.owners(i, six, 1) for i in ids) and moved["modulo"]["moved"] == sum(i % 5 != i % 6 for i in ids)
    old, new = activation._recent(spark, sf)
    size = {r.user_id: len(r.j) for r in old.select("user_id", F.to_json(F.struct("events")).alias("j")).collect()}
    each = [(r.user_id, len(r.j)) for r in new.select("user_id", F.to_json(F.struct("ts", "event_id", "event_type")).alias("j")).collect()]
    got = QUERIES["runtime_update_bytes"](spark, sf).first()
    assert got.server_bytes == sum(n for _, n in each) and got.client_bytes == sum(n + 2 * size.get(u, 0) for u, n in each)


def test_stream_progress(spark, sf):
    from audience.streaming import online
    from audience.workloads import streams

    done = online.run_to_end(streams.stream(spark, sf), lambda batch, i: batch.write.format("noop").mode("overwrite").save())
    seen = metrics.stream_progress(done)
    assert seen["rows"] == tables.table(spark, sf, "events").count() + 2 and seen["rows_per_s"] > 0 and 0 < seen["p50_ms"] <= seen["p95_ms"]


def test_codec_and_dictionary_by_column(spark, b):
    """A column without a dictionary, in a table of another codec."""
    name = "audience_by_column"
    rows = b.frame({"impressions.channel", "impressions.url"}).limit(200)
    path = scratch(spark)
    store.write(rows, name, 1, options={"path": path, "compression": "gzip"}, columns={"impressions.channel": {"dictionary": "false"}})
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    folder = jvm.org.apache.hadoop.fs.Path(path)
    files = [s.getPath() for s in folder.getFileSystem(conf).listStatus(folder) if s.getPath().getName().endswith(".parquet")]
    reader = jvm.org.apache.parquet.hadoop.ParquetFileReader.open(jvm.org.apache.parquet.hadoop.util.HadoopInputFile.fromPath(files[0], conf))
    columns = {c.getPath().toDotString(): c for c in reader.getFooter().getBlocks()[0].getColumns()}
    assert {c.getCodec().name() for c in columns.values()} == {"GZIP"}
    assert not columns["impressions.list.element.channel"].hasDictionaryPage() and columns["impressions.list.element.url"].hasDictionaryPage()
    reader.close()
    spark.sql(f"DROP TABLE {name}")
