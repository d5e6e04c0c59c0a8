"""Points that lie densely without repeating: work follows strips and what lies close, not pairs inside windows."""

import numpy as np
import pytest

from varietywin.config import Closeness, Score, SearchSpec
from varietywin.operators import kernels
from varietywin.plans import methods

A, B, DELTA = 30, 40, 3


def dense(n=4000, width=60, height=400, kinds=5, seed=1):
    rng = np.random.default_rng(seed)
    x, y, cat = rng.integers(0, width, n), rng.integers(0, height, n), rng.integers(0, kinds, n)
    return x, y, cat, np.ones(n, bool)


@pytest.fixture
def looked(monkeypatch):
    """Values that ranges were spread out to."""
    seen, spread = [0], kernels._spread_out

    def counted(lo, hi):
        out = spread(lo, hi)
        seen[0] += len(out[0])
        return out

    monkeypatch.setattr(kernels, "_spread_out", counted)
    return seen


def test_distances_without_all_pairs(looked):
    """Before, half the square of every group's size."""
    tile, groups, pairs = kernels.Tile(*dense(), A, B, DELTA), 0, 0
    for found in tile.chunks():
        groups += len(found["lo"])
        pairs += int(((found["hi"] - found["lo"]) ** 2).sum()) // 2
        for _ in tile.distances(found, Score(), True):
            pass
    assert groups > 5000 and pairs > 5e7 and looked[0] < 1e7


@pytest.mark.parametrize("kinds,odd,real", [(5, 0.0, False), (3, 0.01, False), (3, 0.01, True), (1, 0.0, False)])
def test_distances_are_the_least(kinds, odd, real):
    """To the last bit as by all pairs, also with rare categories, equal points and real coordinates."""
    x, y, cat, home = dense(700, 50, 150, kinds)
    cat = np.where(np.random.default_rng(2).random(700) < odd, kinds, cat)
    x, y = (x + 0.1, y / 3) if real else (x, y)
    tile = kernels.Tile(x, y, cat, home, 12, 25, 4)
    for found in tile.chunks():
        plain = {k: v for k, v in found.items() if k not in ("keys", "from")}
        got, want = ([np.concatenate(c) for c in zip(*((p[2], p[3]) for p in tile.distances(f, Score(), True)))] for f in (found, plain))
        u = np.triu_indices(int(cat.max()) + 1, 1)[0]
        assert np.array_equal(got[0], want[0][:, : len(u)]) and np.array_equal(got[1], want[1])


def test_one_strip_for_an_x(looked):
    """Left ends of one x share a strip; before, each had its own."""
    tile = kernels.Tile(*dense(), A, B, DELTA)
    regions = sum(len(found["lo"]) for found in tile.chunks())
    assert regions > 5000 and looked[0] < 2e6


@pytest.mark.parametrize("late", [False, True])
def test_dense_search_equals_arrays(spark, late):
    """Against the array form, tiles salted too."""
    x, y, cat, _ = dense(300, 25, 60, 3)
    poi = spark.createDataFrame([(i, int(a), int(b), str(c)) for i, (a, b, c) in enumerate(zip(x, y, cat))], "id bigint, x bigint, y bigint, cat string").repartition(4)
    spec = SearchSpec(6, 9, Closeness(2, "each" if late else "any"))
    method = methods.late_filter if late else methods.early_filter
    key = [*methods.KEY, "n_objects", "n_categories"]
    rows = lambda df: sorted(map(tuple, df.select(*key).collect()))
    want = rows(method(poi, spec, engine="array"))
    assert rows(method(poi, spec, members=False)) == want != []
    before = methods.TILE_LOAD
    try:
        methods.TILE_LOAD = 50
        assert rows(method(poi, spec, members=False)) == want
    finally:
        methods.TILE_LOAD = before


def shuffled_bytes(df):
    """Exchanges of points in a plan."""
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")


def test_nearest_and_frames_shuffle_once(spark, sf):
    """points go behind one shuffle; before, nine copies of each, and pairs by strip."""
    from varietywin.operators import relational
    from varietywin.sources import views

    poi = views.poi_events(spark, sf)
    for df in (relational.nearest_other_label(poi, 240, 500), relational.maximal_by_frame(poi, 240, 500)):
        assert shuffled_bytes(df) == 1


@pytest.mark.parametrize("kinds,real", [(3, False), (80, False), (3, True), (1, False)])
def test_nearest_of_another_category(kinds, real):
    """as by all pairs, ties to the least id."""
    x, y, cat, _ = dense(600, 40, 300, kinds)
    x, y = (x / 7, y / 3) if real else (x, y)
    ids, a, b = np.random.default_rng(4).permutation(600) - 300, 5, 11
    asked = np.arange(0, 600, 2)
    square, name = kernels._nearest_other(x, y, cat, ids, asked, a, b)
    for k, i in enumerate(asked):
        near = np.flatnonzero((cat != cat[i]) & (np.abs(x - x[i]) <= a) & (np.abs(y - y[i]) <= b))
        want = min(((x[i] - x[j]) ** 2 + (y[i] - y[j]) ** 2, ids[j]) for j in near) if len(near) else (-1, -1)
        assert (square[k], name[k] if len(near) else -1) == want


def test_k_best_come_scored(spark, sf):
    """no expressions over all pairs of members after the sweep; before, the spread was taken again by them."""
    from varietywin.sources import views

    best = methods.search(views.poi_orders(spark, sf), SearchSpec(60, 80, Closeness(12)), "early_filter", k=5)
    plan = best._jdf.queryExecution().optimizedPlan().toString()
    assert "transform(" not in plan and best.count() == 5
