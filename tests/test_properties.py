"""What must hold whatever the data: equal methods, invariances, plans, streams, the SQL surface."""

import dataclasses
import re

import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from varietywin.config import Closeness, Score, SearchSpec
from varietywin.functions import score
from varietywin.operators import cells, groups, kernels
from varietywin.plans import catalogue, measures, methods, unitsize, workloads
from varietywin.sources import sinks, views
from varietywin.streaming import live

SCHEMA = "id bigint, x bigint, y bigint, cat string"
POINTS = st.lists(st.tuples(st.integers(-12, 12), st.integers(-12, 12), st.sampled_from("ABC")), max_size=25)
FEW = settings(max_examples=4, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])


def frame(spark, points):
    return spark.createDataFrame([(i, *p) for i, p in enumerate(points, 1)], SCHEMA)


def keys(df):
    return sorted(tuple(r) for r in df.select("x_lo", "x_hi", "y_lo", "y_hi", "n_objects", "n_categories").collect())


@FEW
@given(points=POINTS, a=st.integers(1, 6), b=st.integers(1, 6), delta=st.integers(0, 4))
def test_methods_agree(spark, points, a, b, delta):
    poi, spec = frame(spark, points), SearchSpec(a, b, Closeness(delta), n_labels=3)
    want = keys(methods.brute_force(poi, spec))
    for name in ("late_filter", "early_filter", "striped", "tiled", "kernel"):
        assert keys(methods.METHODS[name](poi, spec)) == want, name


@pytest.mark.parametrize("scope,lone", [("each", "fail"), ("each", "pass"), ("each_required", "fail"), ("all_pairs", "fail")])
def test_scopes_agree(spark, sf, scope, lone):
    poi, spec = views.poi_customer(spark, sf), SearchSpec(2000, 2000, Closeness(700, scope, lone))
    want = keys(methods.brute_force(poi, spec))
    assert keys(methods.late_filter(poi, spec)) == keys(methods.striped(poi, spec)) == want


def test_sweep_finds_every_maximal_group(spark):
    for seed in range(20):
        points = [((seed * 7 + k * k * 13) % 23, (seed * 11 + k * 17) % 19) for k in range(14)]
        swept = kernels.as_swept([(i, *p) for i, p in enumerate(points, 1)], 6, 5)
        top = {g for g in swept if not any(g < other for other in swept)}
        import numpy as np

        x, y = np.array(points).T
        order = np.argsort(x, kind="stable")
        ids = np.arange(1, len(points) + 1)[order]
        found = kernels.sweep(x[order], y[order], np.zeros(len(ids), int), np.ones(len(ids), bool), 6, 5, None)
        assert {frozenset(ids[g].tolist()) for g in found} == top


def test_band_width_order_and_partitions_do_not_matter(spark, sf):
    poi, spec = views.poi_orders(spark, sf), SearchSpec(60, 80, Closeness(12))
    want = keys(methods.striped(poi, spec))
    assert keys(methods.striped(poi, spec, width=480)) == want
    assert keys(methods.striped(poi.repartition(5).orderBy("y"), spec)) == want


def test_moving_and_swapping_axes(spark, sf):
    poi, spec = views.poi_orders(spark, sf), SearchSpec(60, 80, Closeness(12))
    base = keys(methods.early_filter(poi, spec))
    moved = keys(methods.early_filter(poi.withColumn("x", F.col("x") - 5000).withColumn("y", F.col("y") + 77), spec))
    assert moved == [(a - 5000, b - 5000, c + 77, d + 77, n, m) for a, b, c, d, n, m in base]
    swapped = keys(methods.early_filter(poi.select("id", F.col("y").alias("x"), F.col("x").alias("y"), "cat"), dataclasses.replace(spec, a=80, b=60)))
    assert sorted((c, d, a, b, n, m) for a, b, c, d, n, m in swapped) == base


def test_larger_threshold_never_loses(spark, sf):
    poi = views.poi_orders(spark, sf)
    small, large = (set(keys(methods.early_filter(poi, SearchSpec(60, 80, Closeness(d))))) for d in (6, 20))
    assert small <= large


def test_comparator_is_no_worse(spark, sf):
    row = measures.gap(views.poi_orders(spark, sf), SearchSpec(60, 80, Closeness(12))).first()
    assert row.free_penalty <= row.penalty


def test_pruned_comparator_equals_unpruned(spark, sf):
    poi, spec = views.poi_city_clustered(spark, sf), workloads.spec_for("clustered")
    one, other = (methods.free_best(poi, spec, prune=p).select("x_lo", "y_lo", "n_categories").first() for p in (True, False))
    assert one == other


def test_label_cut_keeps_the_best(spark, sf):
    poi, spec = views.poi_orders(spark, sf), methods.prepared(views.poi_orders(spark, sf), SearchSpec(60, 80, Closeness(12)))
    found = methods.early_filter(poi, spec)
    best = [methods.top_regions(found, spec, 5, cut=cut).select("x_lo", "y_lo", "rank").collect() for cut in (False, True)]
    assert best[0] == best[1]


def test_early_tests_fewer_groups(spark, sf):
    poi, spec = views.poi_orders(spark, sf), SearchSpec(60, 80, Closeness(12))
    late, early = ({r.stage: r.n for r in measures.counters(poi, spec, m).collect()} for m in ("late_filter", "early_filter"))
    assert early["maximality_tests"] < late["maximality_tests"] and early["regions"] == late["regions"] == 13


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark, sf):
    """One shuffle of points, with the rule on and AQE on."""
    poi, spec = views.poi_orders(spark, sf), SearchSpec(60, 80, Closeness(12), n_labels=5)
    for method in ("striped", "tiled", "kernel"):
        best = methods.search(poi, spec, method, k=3)
        plan = _plan(best)
        assert "AdaptiveSparkPlan" in plan and "NestedLoop" not in plan and "Cartesian" not in plan
        assert len(re.findall(r"Exchange (hash|range)partitioning", plan)) == 1
        assert "REPARTITION_BY_NUM" in plan  # the number of partitions stays as asked for
        assert "ReadSchema: struct<o_orderkey:bigint,o_totalprice:double,o_orderdate:timestamp" in plan and "o_custkey" not in plan
        assert "TakeOrderedAndProject" in plan


def test_ranks_tell_tiny_spreads_apart(spark):
    rows = [(1, 0.0, 0.0, "A"), (2, 4e-7, 0.0, "B"), (3, 5.0, 0.0, "A"), (4, 5.0, 0.0, "B")]
    poi = spark.createDataFrame(rows, "id bigint, x double, y double, cat string")
    for method, how in (("late_filter", Score()), ("striped", Score(scale=1e-6))):
        for more in ({"k": 2}, {"k": None}, {"k": 2, "with_ties": True}):
            got = methods.search(poi, SearchSpec(1, 1, score=how), method, **more).orderBy("rank").collect()
            assert [(r.x_lo, r["rank"]) for r in got] == [(5.0, 1), (0.0, 2)], (method, how, more)


def test_form_decides_the_order(spark):
    """A form that puts distance first turns the order round."""
    poi = frame(spark, [(0, 0, "A"), (9, 0, "B"), (9, 9, "C"), (50, 0, "A"), (50, 1, "B")])
    near = Score(form=lambda n, g: g)
    for method in ("late_filter", "striped"):
        assert [methods.search(poi, SearchSpec(10, 10, score=how), method).first().x_lo for how in (Score(), near)] == [0, 50]
        assert [r.x_lo for r in methods.search(poi, SearchSpec(10, 10, score=near), method, k=None).orderBy("rank").collect()] == [50, 0]


def test_ranks_of_all_and_ties(spark, sf):
    poi, spec = views.poi_orders(spark, sf), SearchSpec(60, 80, Closeness(12))
    every = methods.search(poi, spec, k=None).orderBy("rank").collect()
    assert [r["rank"] for r in every] == list(range(1, 14))
    assert [(r.x_lo, r.y_lo) for r in methods.search(poi, spec, k=13).orderBy("rank").collect()] == [(r.x_lo, r.y_lo) for r in every]
    twice = poi.unionByName(poi.withColumn("x", F.col("x") + 100_000).withColumn("id", F.col("id") + 10**9))
    ties = methods.search(twice, spec, k=3, with_ties=True).collect()
    assert sorted(r["rank"] for r in ties) == [1, 1, 3, 3]


def test_salted_tiles_and_copies(spark, sf, monkeypatch):
    poi, spec = views.poi_orders(spark, sf), SearchSpec(60, 80, Closeness(12))
    copies = poi.where("id < 200").withColumn("_k", F.explode(F.sequence(F.lit(1), F.lit(4)))).withColumn("id", F.col("id") + F.col("_k").cast("long") * 10**9).drop("_k")
    more = poi.unionByName(copies)
    want = keys(methods.late_filter(more, spec))
    assert keys(methods.striped(more, spec)) == want
    monkeypatch.setattr(methods, "TILE_LOAD", 50.0)
    assert keys(methods.striped(more, spec)) == keys(methods.tiled(more, spec)) == want


def test_closed_axis(spark):
    """Windows reach across the seam, once each."""
    points = [(1, 179.0, 0.0, "A"), (2, -179.5, 0.5, "B"), (3, -178.0, 0.0, "A"), (4, 10.0, 0.0, "C")]
    poi = spark.createDataFrame(points, "id bigint, x double, y double, cat string")
    spec = SearchSpec(4.0, 2.0, wrap_x=(-180.0, 360.0))
    for method in ("late_filter", "striped"):
        got = methods.search(poi, spec, method, k=None).orderBy("rank").collect()
        assert [(r.x_lo, r.x_hi, r.n_objects) for r in got] == [(179.0, 182.0, 3), (10.0, 10.0, 1)]
    with pytest.raises(ValueError):
        SearchSpec(200.0, 2.0, wrap_x=(-180.0, 360.0)).validate()


def test_degrees_and_other_metrics(spark):
    points = [(k, (k * 37 % 100) / 10, (k * 53 % 90) / 10, "AB"[k % 2]) for k in range(60)]
    poi = spark.createDataFrame(points, "id bigint, x double, y double, cat string")
    for metric, delta in (("haversine", 150_000.0), ("manhattan", 1.6), ("chebyshev", 1.1)):
        spec = SearchSpec(1.5, 1.0, Closeness(delta), Score(metric=metric), n_labels=2)
        want = keys(methods.brute_force(poi, spec))
        assert want and keys(methods.striped(poi, spec)) == keys(methods.early_filter(poi, spec)) == want, metric
    assert not SearchSpec(3, 4, Closeness(7), Score(metric="manhattan")).active_rule and SearchSpec(3, 4, Closeness(6.9), Score(metric="manhattan")).active_rule
    assert not SearchSpec(3, 4, Closeness(4), Score(metric="chebyshev")).active_rule


def test_exists(spark, sf):
    poi = views.poi_orders(spark, sf)
    for delta in (0, 1, 12):
        spec = SearchSpec(60, 80, Closeness(delta))
        assert methods.exists(poi, spec) == (methods.late_filter(poi, spec).count() > 0)
    assert methods.exists(poi, SearchSpec(60, 80, Closeness(12, "each")))


def test_array_engine_agrees(spark, sf):
    poi, spec = views.poi_orders(spark, sf), SearchSpec(60, 80, Closeness(12))
    want = keys(methods.late_filter(poi, spec))
    assert keys(methods.striped(poi, spec, engine="array")) == keys(methods.tiled(poi, spec, engine="array")) == want


def test_banded_counters(spark, sf):
    poi, spec = views.poi_orders(spark, sf), SearchSpec(60, 80, Closeness(12))
    early, banded = ({r.stage: r.n for r in measures.counters(poi, spec, m).collect()} for m in ("early_filter", "striped"))
    assert banded["regions"] == early["regions"] == 13
    assert all(banded[c] <= early[c] for c in ("neighbour_pairs", "groups_formed", "maximality_tests"))


def test_search_each(spark, sf):
    poi, spec = views.poi_orders(spark, sf).withColumn("part", F.col("id") % 3), SearchSpec(100, 160, Closeness(25), n_labels=5)
    got = {r.part: (r.x_lo, r.y_lo, r.spread) for r in methods.search_each(poi, spec, "part").collect()}
    for part in range(3):
        one = methods.search(poi.where(F.col("part") == part), spec, "late_filter").first()
        assert got.get(part) == (one and (one.x_lo, one.y_lo, one.spread))


def test_large_windows_on_clusters_as_sql_says(spark, sf):
    import duckdb

    con = duckdb.connect()
    con.sql(f"CREATE VIEW lineitem AS SELECT * FROM '{sf}/lineitem.parquet'")
    ours = catalogue.queries()["quality_by_size_clustered"](spark, sf).collect()
    assert sorted(map(tuple, ours)) == sorted(con.sql(catalogue.CLUSTERED_SIZES_SQL).fetchall())


def test_unit_windows(spark, sf):
    rows = catalogue.queries()["unit_windows"](spark, sf).collect()
    assert {r.dataset for r in rows} == set(catalogue.SETS)
    assert all((r.free_categories, -r.free_spread) >= (r.n_categories or 0, -(r.spread or 1e18)) for r in rows)


def test_null_coordinates_and_labels_drop(spark):
    raw = spark.createDataFrame([(1, 1.0, 1.0, "A"), (2, None, 1.0, "A"), (3, float("nan"), 1.0, "B"), (4, 2.0, 2.0, None)], "i int, u double, v double, c string")
    assert views.as_poi(raw, F.col("u"), F.col("v"), F.col("c"), F.col("i")).count() == 1


def test_sources_and_sinks(spark, sf, tmp_path):
    poi = views.poi_orders(spark, sf)
    for fmt in ("csv", "json", "orc", "parquet"):
        sinks.write(poi, str(tmp_path / fmt), fmt)
        assert views.read_points(spark, str(tmp_path / fmt), fmt, "id bigint, x bigint, y bigint, cat string").exceptAll(poi).count() == 0
    sinks.write_tiled(poi, str(tmp_path / "tiled"), 60)
    area = (100, 400, 500, 900)
    assert sinks.read_tiled(spark, str(tmp_path / "tiled"), area, 60).count() == views.in_area(poi, area).count()


def test_unit_sizes():
    assert unitsize.expand(1.0, 2.0, 3.0, 3.0) == (4.0, 8.0, 2)
    with pytest.raises(ValueError):
        unitsize.expand(0, 1, 1, 1)


def test_generators_do_not_depend_on_partitions(spark):
    one = views.uniform(spark, 500, 100, 100, 3)
    assert one.exceptAll(views.uniform(spark, 500, 100, 100, 3).repartition(3)).count() == 0
    assert views.scaled_up(one, 3, 100).count() == 1500


def test_measures(spark, sf):
    poi, spec = views.poi_orders(spark, sf), SearchSpec(60, 80, Closeness(12))
    assert measures.timed(lambda: methods.striped(poi, spec), 2)["mean"] > 0
    assert 0 <= measures.phase_times(poi, spec, "early_filter", 1)["score_share"] <= 1
    runs = spark.createDataFrame([("c", "striped", 1.0), ("c", "late", 3.0)], "config string, method string, seconds double")
    assert {r.method: r.ratio for r in measures.speedup(runs).collect()} == {"striped": 1.0, "late": 3.0}


def test_workload_rows(spark, sf):
    rows = list(workloads.by_size(spark, sf, "customer", 1))
    assert len(rows) == len(workloads.MULTIPLES) * len(workloads.TIMED)
    assert workloads.table(spark, iter(rows)).count() == len(rows)


def test_custom_form(spark, sf):
    spec = SearchSpec(60, 80, Closeness(12), Score(form=lambda n, g: -n + g / (1 + g)))
    assert methods.search(views.poi_orders(spark, sf), spec, "early_filter").count() == 1


def _drain(query):
    query.processAllAvailable()
    query.stop()


def test_streamed_tiles_equal_batch(spark, sf, tmp_path):
    events = views.load(spark, sf, "events")
    events.repartitionByRange(4, "ts").sortWithinPartitions("ts").write.parquet(str(tmp_path / "in"))
    stream = live.read_events(spark, str(tmp_path / "in"), 10)
    _drain(live.tile_labels(stream, 5000, "1 day").writeStream.outputMode("complete").format("memory").queryName("tiles").start())
    want = live.tile_labels(spark.read.schema(live.EVENT_SCHEMA).parquet(str(tmp_path / "in")), 5000, "1 day")
    assert sorted(map(tuple, spark.table("tiles").collect())) == sorted(map(tuple, want.collect()))


def test_streamed_search_equals_batch_and_drops_late_rows(spark, sf, tmp_path):
    events = views.load(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    days = [r[0] for r in events.select(F.to_date("ts").alias("d")).distinct().orderBy("d").collect()]
    for k, day in enumerate(days[:4]):
        events.where(F.to_date("ts") == F.lit(day)).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    late = events.where(F.to_date("ts") == F.lit(days[0])).withColumn("event_id", F.col("event_id") + 10**6)
    late.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    spec, got = SearchSpec(600, 4000, Closeness(400), n_labels=5), {}

    def sink(regions, number):
        for r in regions.collect():
            got[r.start.date()] = (r.x_lo, r.y_lo, r.n_categories)

    _drain(live.windowed_search(live.read_events(spark, str(tmp_path / "in"), 1), spec, "1 day", "1 hour", sink).start())
    assert got
    for day, best in got.items():
        one = methods.search(views.events_as_poi(events.where(F.to_date("ts") == F.lit(day))), spec, "striped").first()
        assert best == (one.x_lo, one.y_lo, one.n_categories)


def test_streamed_masks_and_dedup(spark, sf, tmp_path):
    events = views.load(spark, sf, "events")
    events.unionByName(events).coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = live.read_events(spark, str(tmp_path / "in"))
    _drain(live.distinct_events(stream, "1 hour").writeStream.outputMode("append").format("memory").queryName("once").start())
    assert spark.table("once").count() == events.count()
    _drain(live.tile_masks(live.read_events(spark, str(tmp_path / "in")), 5000).writeStream.outputMode("update").format("memory").queryName("masks").start())
    got = {r.ty: r.n for r in spark.table("masks").groupBy("ty").agg(F.max("n_cat").alias("n")).collect()}
    want = {r.ty: r.n for r in live.tiled_events(events, 1.0, 5000).groupBy("ty").agg(F.count_distinct("event_type").alias("n")).collect()}
    assert got == want


def test_stream_joins(spark, sf, tmp_path):
    events = views.load(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    dim = spark.createDataFrame([("click", 0), ("view", 1)], "cat string, bit int")
    _drain(live.with_labels(live.read_events(spark, str(tmp_path / "in")), dim).writeStream.format("memory").queryName("labelled").start())
    assert spark.table("labelled").count() == events.where("event_type in ('click', 'view')").count() > 0
    joined = live.purchases_after_views(live.read_events(spark, str(tmp_path / "in")), "view", "purchase", "2 days", "1 hour")
    _drain(joined.writeStream.format("memory").queryName("bought").start())
    a, b = events.where("event_type = 'view'").alias("a"), events.where("event_type = 'purchase'").alias("b")
    want = b.join(a, F.expr("a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 2 days")).select("b.user_id", F.col("a.event_id").alias("first_id"), F.col("b.event_id").alias("then_id"))
    assert sorted(map(tuple, spark.table("bought").collect())) == sorted(map(tuple, want.collect()))


def test_cells_hold_negative_values(spark):
    rows = spark.createDataFrame([(-1.0,), (-10.0,), (0.0,), (9.9,)], "v double").select(cells.cell(F.col("v"), 10).alias("c")).collect()
    assert [r.c for r in rows] == [-1, -1, 0, 0]


def test_spread_sums_in_order(spark):
    poi = frame(spark, [(0, 0, "A"), (3, 4, "B"), (6, 8, "C")])
    one = methods.search(poi, SearchSpec(10, 10, keep_members=True), "late_filter")
    assert one.select("spread").first()[0] == (5 + 5 + 10) / 3
    assert groups.place(one).select("win_x").first()[0] == 3.0
    assert score.exp_form(3, 0.0) == pytest.approx(0.0183156389)
