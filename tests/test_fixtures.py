"""Hand-sized inputs with known answers, over all methods."""

import math

import pytest

from varietywin.config import Closeness, Score, SearchSpec
from varietywin.functions import score
from varietywin.operators import kernels
from varietywin.plans import methods

SCHEMA = "id bigint, x bigint, y bigint, cat string"
F1 = [(0, 0, "A"), (-1, 0, "A"), (0, 3, "B"), (4, 0, "C"), (100, 0, "A"), (98, 0, "A"), (100, 6, "B"), (108, 0, "C"), (200, 0, "A"), (200, 1, "A"), (201, 0, "A"), (201, 1, "A"), (209, 0, "B"), (209, 1, "B"), (210, 0, "B"), (210, 1, "B")]
F2 = [(0, 6, "A"), (7, 0, "B"), (4, 2, "A"), (2, 4, "C")]
F3 = [(0, 0, "A"), (1, 0, "A"), (5, 0, "B")]
F4 = [(2, 5, "A"), (6, 2, "B"), (5, 3, "B"), (1, 0, "A")]
F5 = [(0, 0, "A"), (0, 0, "A"), (3, 4, "B")]
F6 = [(6, 0, "A"), (7, 0, "A"), (9, 0, "B"), (10, 0, "C")]
F7 = [(0, 0, "A"), (10, 0, "A"), (10, 10, "B"), (11, 0, "A")]
ALL = ["late_filter", "early_filter", "striped", "tiled", "kernel", "brute_force"]


def poi(spark, points):
    return spark.createDataFrame([(i, *p) for i, p in enumerate(points, 1)], SCHEMA)


def found(spark, points, spec, method):
    rows = methods.METHODS[method](poi(spark, points), spec).collect()
    return sorted(sorted(m["id"] for m in r["members"]) for r in rows)


@pytest.mark.parametrize("method", ALL)
def test_three_windows(spark, method):
    spec = SearchSpec(10, 10)
    rows = methods.search(poi(spark, F1), spec, method, k=None).orderBy("rank").collect()
    assert [r.x_lo for r in rows] == [-1, 98, 200]
    assert [round(r.penalty, 9) for r in rows] == [0.048883487, 0.049770369, 0.343185744]
    assert [round(r.exponent, 6) for r in rows] == [3.018316, 3.000335, 1.069483]
    assert [r.spread for r in rows] == [4.0, 8.0, 8 / 3]
    near = methods.search(poi(spark, F1), SearchSpec(10, 10, Closeness(1)), method, k=None).collect()
    assert sorted(r.x_lo for r in near) == [-1, 200]
    assert methods.METHODS[method](poi(spark, F1), SearchSpec(10, 10, Closeness(2))).count() == 3


@pytest.mark.parametrize("method", ALL)
def test_two_maximal_groups(spark, method):
    assert found(spark, F2, SearchSpec(4, 4), method) == [[1, 3, 4], [2, 3]]
    # At or above the diagonal the rule is dropped, also for the group without a same-label pair.
    assert found(spark, F2, SearchSpec(4, 4, Closeness(math.sqrt(32))), method) == [[1, 3, 4], [2, 3]]


def test_place(spark):
    rows = methods.search(poi(spark, F2), SearchSpec(4, 4), "late_filter", k=None).collect()
    assert sorted((r.win_x, r.win_y) for r in rows) == [(2.0, 4.0), (5.5, 1.0)]


@pytest.mark.parametrize("method", ["late_filter", "early_filter", "striped", "brute_force"])
@pytest.mark.parametrize("scope,lone,passes", [("any", "fail", True), ("each", "fail", False), ("each", "pass", True), ("each_required", "fail", False), ("all_pairs", "fail", True)])
def test_scopes(spark, method, scope, lone, passes):
    assert found(spark, F3, SearchSpec(6, 6, Closeness(2, scope, lone)), method) == ([[1, 2, 3]] if passes else [])


def test_all_windows_finds_what_maximal_groups_miss(spark):
    rows = methods.exact_windows(poi(spark, F3), SearchSpec(6, 6, Closeness(2, "each"))).collect()
    assert sorted(sorted(m["id"] for m in r["members"]) for r in rows) == [[1, 2]]


@pytest.mark.parametrize("method", ALL)
def test_order_of_filtering(spark, method):
    assert found(spark, F4, SearchSpec(4, 4, Closeness(2)), method) == [[1, 2, 3]]


def test_sweep_reference_repeats():
    swept = kernels.as_swept([(i, x, y) for i, (x, y, _) in enumerate(F2, 1)], 4, 4)
    assert {frozenset((1, 3, 4)), frozenset((2, 3)), frozenset((3, 4))} == set(swept)


def test_sweep_reference_filters_before_containment():
    points = [(i, x, y) for i, (x, y, _) in enumerate(F4, 1)]
    cat = dict(enumerate((c for *_, c in F4), 1))
    at = {i: (x, y) for i, x, y in points}

    def each(ids):
        served = {cat[i] for i in ids for j in ids if i < j and cat[i] == cat[j] and math.dist(at[i], at[j]) <= 2}
        return served == {cat[i] for i in ids}

    def maximal(found):
        return {g for g in found if not any(g < other for other in found)}

    # Contained groups taken out before the rule leave nothing; after it, the pair stands.
    assert {g for g in maximal(kernels.as_swept(points, 4, 4)) if each(g)} == set()
    assert maximal(kernels.as_swept(points, 4, 4, each)) == {frozenset((2, 3))}


@pytest.mark.parametrize("method", ["late_filter", "early_filter", "striped", "brute_force"])
def test_coincident_points(spark, method):
    rows = methods.search(poi(spark, F5), SearchSpec(4, 4, Closeness(0)), method, k=None).collect()
    assert [(r.n_objects, r.closest_same, r.spread) for r in rows] == [(3, 0.0, 2.5)]


@pytest.mark.parametrize("method", ["striped", "tiled", "kernel"])
def test_band_cut(spark, method):
    rows = methods.search(poi(spark, F6), SearchSpec(4, 4), method, k=None).collect()
    assert [(r.x_lo, r.n_objects, r.spread, round(r.exponent, 6)) for r in rows] == [(6, 4, 2.0, 3.135335)]


@pytest.mark.parametrize("method", ALL)
def test_closed_edges(spark, method):
    rows = methods.search(poi(spark, F7), SearchSpec(10, 10), method, k=None).orderBy("rank").collect()
    assert [(r.x_lo, r.spread, round(r.penalty, 9)) for r in rows] == [(0, 5.0, 0.365409021), (10, 5.0, 0.365409021)]


def test_underflow_ranks_more_labels_first(spark):
    points = [(0, 0, f"c{k}") for k in range(39)] + [(100, 0, f"c{k}") for k in range(40)]
    rows = methods.search(poi(spark, points), SearchSpec(1, 1), "striped", k=2).orderBy("rank").collect()
    assert [(r.x_lo, r.n_categories) for r in rows] == [(100, 40), (0, 39)]
    assert rows[0].penalty == 0.0


@pytest.mark.parametrize("method", ALL)
def test_degenerate(spark, method):
    empty = spark.createDataFrame([], SCHEMA)
    assert methods.METHODS[method](empty, SearchSpec(1, 1)).count() == 0
    one = methods.search(poi(spark, [(5, 5, "A")]), SearchSpec(3, 3), method).collect()
    assert [(r.n_objects, r.spread, round(r.penalty, 9)) for r in one] == [(1, 0.0, 0.367879441)]
    assert found(spark, [(5, 5, "A")], SearchSpec(3, 3, Closeness(1)), method) == []
    assert found(spark, [(5, 5, "A"), (50, 5, "A")], SearchSpec(3, 3), method) == [[1], [2]]


@pytest.mark.parametrize("method", ["late_filter", "striped"])
def test_zero_window(spark, method):
    assert found(spark, [(1, 1, "A"), (1, 1, "B"), (2, 1, "A")], SearchSpec(0, 0), method) == [[1, 2], [3]]


def test_bad_specs():
    with pytest.raises(ValueError):
        SearchSpec(-1, 1).validate()
    with pytest.raises(ValueError):
        SearchSpec(1, 1, Closeness(-1)).validate()
    with pytest.raises(ValueError):
        SearchSpec(1, 1, Closeness(1, "some")).validate()


def test_objective_forms():
    assert score.check_form(score.exp_form)
    assert not score.check_form(lambda n, g: g)


def test_norms_rank_alike(spark):
    ranks = [[r.x_lo for r in methods.search(poi(spark, F1), SearchSpec(10, 10, score=Score(norm=norm, scale=scale)), "late_filter", k=None).orderBy("rank").collect()] for norm, scale in (("global", 1.0), ("present", 1.0), ("pairs", 1.0), ("global", 0.01))]
    assert all(r == ranks[0] for r in ranks)
