"""Queries on tables with many equal rows: work follows places, not pairs of copies."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from varietywin.config import Closeness, SearchSpec
from varietywin.functions import sqlapi
from varietywin.operators import groups, kernels, relational
from varietywin.plans import measures, methods
from varietywin.sources import views

KEY = ["x_lo", "x_hi", "y_lo", "y_hi", "n_objects", "n_categories"]


@pytest.fixture(scope="module")
def poi(spark, sf):
    few = views.poi_orders(spark, sf).where("x < 700")
    return few.unionByName(few.where("id % 3 = 0").withColumn("id", F.col("id") + 100000)).localCheckpoint()


def rows(df, columns=KEY):
    return sorted(map(tuple, df.select(*columns).collect()))


def test_cell_joins_are_not_broadcast(spark, sf):
    """F2, F6, F17, F18."""
    base = views.poi_orders(spark, sf)
    for df in (methods.close_pairs(base, SearchSpec(60, 80, Closeness(3))), relational.nearest_other_label(base, 60, 80), relational.maximal_by_frame(base, 60, 80)):
        assert "Broadcast" not in df._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("scope,lone", [("any", "fail"), ("each", "fail"), ("each", "pass"), ("each_required", "fail"), ("all_pairs", "fail")])
def test_sweep_equals_arrays(poi, scope, lone):
    """both methods swept, against their array form."""
    spec = methods.prepared(poi, SearchSpec(120, 300, Closeness(60, scope, lone)))
    for method in (methods.late_filter, methods.early_filter):
        assert rows(method(poi, spec, members=False)) == rows(method(poi, spec, engine="array"))


def test_scores_without_members(poi):
    """spread, cats and closest_same of a sweep, to the last bit."""
    spec, columns = SearchSpec(60, 200, Closeness(25)), ["x_lo", "y_lo", "cats", "closest_same", "spread", "penalty", "rank"]
    want = methods.top_regions(methods.early_filter(poi, spec, engine="array"), methods.prepared(poi, spec), None)
    got = methods.search(poi, spec, "early_filter", k=None)
    assert rows(got, columns) == rows(want, columns) != []


def test_counters_count_rows(poi):
    """as the array form counts."""
    spec = SearchSpec(60, 200, Closeness(25))
    base = methods.near_close_pairs(poi, spec)
    nbh = groups.neighbourhoods(base, 60, 200)
    full = groups.contents(groups.anchors(nbh, 60, 200), 60, 200)
    got = {r.stage: r.n for r in measures.counters(poi, spec, "early_filter").collect()}
    assert got["objects"] == base.count() and got["groups_formed"] == full.count()
    assert got["neighbour_pairs"] == nbh.agg(F.sum(F.size("nbh"))).first()[0]
    assert got["regions"] == methods.early_filter(poi, spec, engine="array").count()


def test_anchored_windows(poi):
    """F17, F20."""
    full = groups.contents(groups.anchors(groups.neighbourhoods(poi, 60, 200), 60, 200), 60, 200)
    assert rows(methods.formed_groups(poi, 60, 200), KEY[:5]) == rows(full, KEY[:5])
    assert rows(relational.maximal_by_frame(poi, 60, 200), ["x_lo", "y_lo", "n_objects"]) == rows(full, ["x_lo", "y_lo", "n_objects"])


def test_window_contents(poi):
    """contents of a sweep against placements over every neighbourhood."""
    some, spec = poi.where("x < 250"), SearchSpec(30, 150, Closeness(60, "each"))
    want = groups.all_windows(some, 30, 150)
    assert rows(methods.exact_windows(some, SearchSpec(30, 150), members=False)) == rows(want)
    got = methods.exact_windows(some, spec)
    assert all(len(r.members) == r.n_objects for r in got.collect())
    assert rows(got) == rows(methods.exact_windows(some, spec, members=False))


def test_covered_places(poi):
    """F16."""
    spec = SearchSpec(60, 200, Closeness(25))
    want = relational.uncovered(poi, methods.early_filter(poi, spec, engine="array"))
    assert rows(relational.outside(poi, methods.covered_places(poi, spec)), poi.columns) == rows(want, poi.columns) != []


def test_least_distance_in_bounds():
    """40,000 points a side, whose pairs would take 12.8 GB."""
    rng = np.random.default_rng(1)
    p, q = rng.uniform(0, 1e6, (40000, 2)), rng.uniform(0, 1e6, (40000, 2))
    want = min(float(((p[k : k + 500, None] - q[None]) ** 2).sum(2).min()) for k in range(0, 1000, 500))
    assert kernels.least_distance(p[:1000], q) == np.sqrt(want)
    assert kernels.least_distance(p, q) <= np.sqrt(want)


def test_table_function_counts_rows(poi):
    """equal rows reach Python as one."""
    assert rows(sqlapi.windows_by_sql(poi, 60, 200, 25)) == rows(methods.early_filter(poi, SearchSpec(60, 200, Closeness(25)), engine="array"))


def test_synthetic_clusters_read_a_table(spark, sf):
    """F27."""
    from varietywin.plans import catalogue

    made = catalogue.queries()["synthetic_clusters"](spark, sf)
    assert "orders.parquet" in made._jdf.queryExecution().toString()
    assert made.agg(F.sum("n")).first()[0] == spark.read.parquet(f"{sf}/orders.parquet").count()
