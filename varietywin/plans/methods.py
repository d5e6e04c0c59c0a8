"""The search methods: baseline, early filter, bands, tiles, the unconstrained comparator, and exact controls."""

from __future__ import annotations

import dataclasses
import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from varietywin.config import SearchSpec
from varietywin.functions import closeness, geometry, score
from varietywin.operators import cells, groups, kernels

KEY = ["x_lo", "x_hi", "y_lo", "y_hi"]
GROUP = [*KEY, "n_objects", "n_categories", "members"]


def prepared(poi: DataFrame, spec: SearchSpec) -> SearchSpec:
    """spec with the number of categories, which needs one small aggregate where it matters."""
    spec.validate()
    if spec.n_labels is None and (spec.score.norm == "global" or spec.closeness.scope == "each_required"):
        return dataclasses.replace(spec, n_labels=poi.agg(F.count_distinct("cat")).first()[0] or 1)
    return spec


def monotone(spec: SearchSpec) -> bool:
    """Whether a window that meets the rule has a close same-category pair (or the rule is off)."""
    rule = spec.closeness
    return rule.side == "within" and (rule.scope == "any" or rule.scope == "each_required" or rule.scope == "each" and rule.lone == "fail")


def close_pairs(poi: DataFrame, spec: SearchSpec) -> DataFrame:
    """(i, j, x, y, x_r, y_r) of same-category pairs within delta, by an equi-join on cells of delta.

    Degrees (haversine): of pairs that fit one window, as no other can lie in one.
    """
    delta = spec.closeness.delta
    reach = (spec.a * (1 + 1e-9), min(spec.b * (1 + 1e-9), math.degrees(delta / geometry.EARTH_M) * 1.001)) if spec.score.metric == "haversine" else (delta, delta)
    near = cells.close_points(poi, poi, *reach, ["cat"])
    pair = (F.col("id") < F.col("id_r")) & geometry.within(spec.score.metric, delta, F.col("x"), F.col("y"), F.col("x_r"), F.col("y_r"))
    return near.where(pair).select(F.col("id").alias("i"), F.col("id_r").alias("j"), "x", "y", "x_r", "y_r")


def near_close_pairs(poi: DataFrame, spec: SearchSpec) -> DataFrame:
    """Points within (a, b) of both ends of some close pair: all that a window that meets the rule can hold or be extended by."""
    a, b = spec.a * (1 + 1e-9), spec.b * (1 + 1e-9)  # rounding must not drop a point at the edge
    rows = F.col("n_rows") if "n_rows" in poi.columns else F.lit(1)
    # Equal points make one pair of no extent, however many they are; other pairs are taken between places.
    places = poi.groupBy("x", "y", "cat").agg(F.min("id").alias("id"), F.sum(rows).alias("_n"))
    pairs = close_pairs(places, spec).select(F.least("x", "x_r").alias("_xl"), F.greatest("x", "x_r").alias("_xh"), F.least("y", "y_r").alias("_yl"), F.greatest("y", "y_r").alias("_yh")).distinct()
    pairs = pairs.unionByName(places.where("_n > 1").select(F.col("x").alias("_xl"), F.col("x").alias("_xh"), F.col("y").alias("_yl"), F.col("y").alias("_yh")).distinct())
    reach = pairs.withColumn("_cx", F.explode(cells.around(F.col("_xl"), a))).withColumn("_cy", F.explode(cells.around(F.col("_yl"), b)))
    keyed = poi.withColumn("_cx", cells.cell(F.col("x"), a)).withColumn("_cy", cells.cell(F.col("y"), b))
    near = (F.col("x") >= F.col("_xh") - a) & (F.col("x") <= F.col("_xl") + a) & (F.col("y") >= F.col("_yh") - b) & (F.col("y") <= F.col("_yl") + b)
    on = (keyed["_cx"] == reach["_cx"]) & (keyed["_cy"] == reach["_cy"]) & near
    return keyed.join(reach.hint("merge"), on, "left_semi").select(*poi.columns)


def _found(poi: DataFrame, spec: SearchSpec, early: bool) -> DataFrame:
    a, b = spec.a, spec.b
    full = groups.contents(groups.anchors(groups.neighbourhoods(poi, a, b), a, b), a, b)
    full = full.where(F.col("n_objects") >= spec.min_objects)
    rule = closeness.holds(F.col("members"), spec)
    if early:
        return groups.maximal(full.where(rule), a, b).select(*GROUP)
    return groups.maximal(full, a, b).where(rule).select(*GROUP)


def late_filter(poi: DataFrame, spec: SearchSpec, engine: str = "sweep", order: str | None = None, k: int | None = None, **out: bool) -> DataFrame:
    """All maximal groups first, the closeness rule last.

    engine sweep: every left end of tiles by density is swept, and the rule asked of what is maximal; array: DataFrame
    expressions over each point's neighbourhood, quadratic in it. order, k and out: as of _sweep.
    """
    spec = prepared(poi, spec)
    if engine == "sweep" and spec.a > 0 and spec.b > 0:
        return _sweep(poi, spec, None, None, False, order, k, late=True, **out)
    return _found(poi, spec, early=False)


def early_filter(poi: DataFrame, spec: SearchSpec, reduce: bool = True, engine: str = "sweep", order: str | None = None, k: int | None = None, **out: bool) -> DataFrame:
    """The rule before the maximality test; where it implies a close pair, left ends (array: points) far from all such pairs go first.

    Engines, order, k and out: as of late_filter.
    """
    spec = prepared(poi, spec)
    if engine == "sweep" and spec.a > 0 and spec.b > 0:
        return _sweep(poi, spec, None, None, reduce, order, k, **out)
    if reduce and spec.active_rule and monotone(spec):
        poi = near_close_pairs(poi, spec)
    return _found(poi, spec, early=True)


def _in_parts(poi: DataFrame, spec: SearchSpec, keys: list[str], copies: DataFrame) -> DataFrame:
    """The array form inside parts: a self-join by (keys, cell), everything above it in the same partitions."""
    a, b = spec.a, spec.b
    nbh = groups.striped_neighbourhoods(copies.repartition(*keys), a, b, keys)
    full = groups.contents(groups.anchors(nbh, a, b), a, b).where(F.col("n_objects") >= spec.min_objects)
    return groups.maximal(full.where(closeness.holds(F.col("members"), spec)), a, b).select(*GROUP)


#: Pairs of near points that a task of the sweep should meet (PARTITION_LOAD) and may meet before its tile is salted.
PARTITION_LOAD, TILE_LOAD, MOST_SALTS, BROADCAST_TILES = 2e6, 5e7, 64, 100_000
#: Points that a tile should hold on average, where its size is free.
TILE_POINTS = 8000


def laid_out(poi: DataFrame, spec: SearchSpec, across: int | None, up: int | None, by: list[str] = []) -> DataFrame:
    """Copies (of each value of by apart) by tiles of across x up windows (None: by density), behind the one shuffle of a sweep.

    A small aggregate of counts by window-sized cell gives the size of tiles that sparse data want, the number of
    partitions that the work asks for, and tiles with far too much of it. Those are salted: each salt has all points of
    the tile and a share of the left ends. across must be whole, or counts would not add up to tiles.
    """
    slim = poi.select(*by, *groups.POINT, *(["n_rows"] if "n_rows" in poi.columns else []))
    sites = slim.groupBy(*by, "x", "y", "cat").agg(F.count("*").alias("_rows"))  # equal points are one site of a sweep
    counts = cells.cell_counts(sites, spec.a, spec.b, by)
    work = cells.strip_load(spec.a, dict(slim.dtypes)["x"] in ("bigint", "int"))
    n, full, most, load, rows = counts.agg(F.sum("n"), F.count("*"), F.max(work), F.sum(work), F.sum("rows")).first()
    mean = (n or 1) / max(full, 1)  # points of a cell that has any
    if across is None:
        across = up = min(256, max(4, round(math.sqrt(TILE_POINTS / mean))))
    up = up or min(65536, max(4, round(TILE_POINTS / (mean * across))))
    copies = cells.replicate_tiles(slim, spec.a, spec.b, across * spec.a, up * spec.b)
    heavy = 0
    if (most or 0) * min(full, across * up) > TILE_LOAD:
        salts = cells.tile_loads(counts, across, up, work, by).where(F.col("load") > TILE_LOAD).select(*by, "stripe", "row", F.least(F.ceil(F.col("load") / TILE_LOAD), F.lit(MOST_SALTS)).cast("int").alias("salts"))
        heavy = salts.count()
        if heavy:
            copies = cells.salted(copies, F.broadcast(salts) if heavy <= BROADCAST_TILES else salts, by)
    least = int(poi.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    wanted = math.ceil(max((load or 0) / PARTITION_LOAD, (rows or 0) / 200_000))
    return copies.repartition(max(least, wanted), *by, "stripe", "row", "salt")


def swept(spec: SearchSpec) -> tuple[SearchSpec, bool]:
    """(what the sweep asks for, whether that is all): other sides and metrics ask their rule afterwards.

    Where such a rule implies a close pair, the sweep already asks for one, within the Euclidean distance it implies.
    """
    rule, metric = spec.closeness, spec.score.metric
    scopes = ("any", "each", "each_required", "all_pairs")
    if not spec.active_rule:
        return dataclasses.replace(spec, closeness=dataclasses.replace(rule, delta=None)), True
    if rule.scope in scopes and rule.side == "within" and metric == "euclid":
        return spec, True
    widened = {"euclid": 1.0, "manhattan": 1.0, "chebyshev": math.sqrt(2) * (1 + 1e-12)}
    delta = rule.delta * widened[metric] if monotone(spec) and metric in widened else None
    score_ = dataclasses.replace(spec.score, metric="euclid")
    return dataclasses.replace(spec, score=score_, closeness=dataclasses.replace(rule, delta=delta, scope="any")), False


def _sweep(poi: DataFrame, spec: SearchSpec, across: int | None, up: int | None, reduce: bool, order: str | None, k: int | None, at_least: int = 0, members: bool = True, by: list[str] = [], late: bool = False, scored: bool = False, pairs: bool = False) -> DataFrame:
    """members, scored, pairs: what groups come with, as of kernels.tile_groups. Without members, equal points go as one row."""
    asked, whole = swept(spec)
    if not whole or order == "score" and not sweeps_score(spec):
        order = k = None
    if not whole:
        found = kernels.tile_groups(laid_out(poi, spec, across, up, by), asked, reduce, True, None, None, at_least, by, late, scored, pairs)
        found = found.where(closeness.holds(F.col("members"), spec))
        return found if members else found.drop("members")
    base = poi if members else counted(poi, by)
    return kernels.tile_groups(laid_out(base, spec, across, up, by), asked, reduce, members, order, k, at_least, by, late, scored, pairs)


def counted(poi: DataFrame, by: list[str] = []) -> DataFrame:
    """One row (by, id, x, y, cat, n_rows) for equal points, with the least of their ids."""
    return poi.groupBy(*by, "x", "y", "cat").agg(F.min("id").alias("id"), F.count("*").alias("n_rows"))


def formed_groups(poi: DataFrame, a: float, b: float) -> DataFrame:
    """(x_lo, x_hi, y_lo, y_hi, n_objects) of all anchored windows, maximal or not."""
    SearchSpec(a, b).validate()
    if a <= 0 or b <= 0:
        return groups.contents(groups.anchors(groups.neighbourhoods(poi, a, b), a, b), a, b).select(*KEY, "n_objects")
    spec = SearchSpec(a, b)
    return kernels.tile_groups(laid_out(counted(poi), spec, None, None), spec, False, False, every=True).select(*KEY, "n_objects")


def covered_places(poi: DataFrame, spec: SearchSpec) -> DataFrame:
    """(x, y) of all places inside some region, each once; regions are swept by tiles and never become rows."""
    spec = prepared(poi, spec)
    asked, whole = swept(spec)
    if not whole or spec.a <= 0 or spec.b <= 0:
        return early_filter(poi, spec).select(F.explode("members").alias("m")).select("m.x", "m.y").distinct()
    return kernels.tile_covered(laid_out(counted(poi), spec, None, None), asked)


def sweeps_score(spec: SearchSpec) -> bool:
    """Whether the sweep can rank regions itself: Euclidean distances across categories, no form of the caller's own."""
    score_ = spec.score
    return score_.metric == "euclid" and score_.objective == "across" and not callable(score_.form)


def striped(poi: DataFrame, spec: SearchSpec, width: float | None = None, reduce: bool = True, engine: str = "sweep", order: str | None = None, k: int | None = None, **out: bool) -> DataFrame:
    """early_filter in bands of width 2a (or wider); a group belongs to the band of its left edge, so none repeats.

    engine sweep: a vectorised sweep of each band behind one shuffle, bands cut in y where they hold many points (and
    rounded up to whole windows in width), so that none is a task without bound; array: DataFrame expressions over neighbourhoods,
    with a self-join by band (a shuffle a side if spark.sql.requireAllClusterKeysForCoPartition is off). reduce: left
    ends (array: points) out of reach of all close pairs are passed over first. order and k: only the k first of each
    band, by score, n_categories or n_objects. Windows without extent go to early_filter.
    """
    spec = prepared(poi, spec)
    width = width or 2 * spec.a
    if spec.a <= 0 or spec.b <= 0:
        return early_filter(poi, spec)
    if width < 2 * spec.a:
        raise ValueError("bands are at least 2a wide")
    if engine == "sweep":
        return _sweep(poi, spec, math.ceil(width / spec.a), None, reduce, order, k, **out)
    if reduce and spec.active_rule and monotone(spec):
        poi = near_close_pairs(poi, spec)
    return _in_parts(poi, spec, ["stripe"], cells.replicate(poi.select(*groups.POINT), spec.a, width))


def tiled(poi: DataFrame, spec: SearchSpec, width: float | None = None, height: float | None = None, engine: str = "sweep", order: str | None = None, k: int | None = None, **out: bool) -> DataFrame:
    """Bands cut in y too: tiles of eight windows each way unless told otherwise; engines as of striped."""
    spec = prepared(poi, spec)
    if spec.a <= 0 or spec.b <= 0:
        return early_filter(poi, spec)
    width, height = width or 8 * spec.a, height or 8 * spec.b
    if engine == "sweep":
        return _sweep(poi, spec, math.ceil(width / spec.a), math.ceil(height / spec.b), True, order, k, **out)
    if spec.active_rule and monotone(spec):
        poi = near_close_pairs(poi, spec)
    return _in_parts(poi, spec, ["stripe", "row"], cells.replicate_tiles(poi.select(*groups.POINT), spec.a, spec.b, width, height))


def kernel_striped(poi: DataFrame, spec: SearchSpec, tile: int | None = None, reduce: bool = True, order: str | None = None, k: int | None = None, **out: bool) -> DataFrame:
    """Tiles of tile windows each way, by default as many as the density of the points asks for."""
    spec = prepared(poi, spec)
    if spec.a <= 0 or spec.b <= 0:
        return early_filter(poi, spec)
    return _sweep(poi, spec, tile, tile, reduce, order, k, **out)


def maximal_groups(poi: DataFrame, a: float, b: float, order: str | None = None, k: int | None = None, members: bool = False) -> DataFrame:
    """All maximal groups, or the k first of each tile by order; no rule."""
    spec = SearchSpec(a, b).validate()
    if a <= 0 or b <= 0:
        found = groups.maximal_groups(poi, a, b)
        return found if members else found.drop("members")
    return _sweep(poi, spec, None, None, False, order, k, members=members)


def brute_force(poi: DataFrame, spec: SearchSpec) -> DataFrame:
    """Every anchor pair by plain comparison with every point that its column of the plane holds: the exact control.

    Columns are 2a wide, with a halo of a; inside them there are no cells, no sorted strips and no reduction. Windows
    without extent go by nested loops over the whole table.
    """
    spec = prepared(poi, spec)
    if spec.a <= 0:
        return _nested_loops(poi, spec)
    whole = kernels.compared(cells.replicate(poi.select(*groups.POINT), spec.a, 2 * spec.a), spec.a, spec.b)
    return whole.where(closeness.holds(F.col("members"), spec) & (F.col("n_objects") >= spec.min_objects)).select(*GROUP)


def _nested_loops(poi: DataFrame, spec: SearchSpec) -> DataFrame:
    a, b = spec.a, spec.b
    left, low = poi.select(F.col("x").alias("x_lo")).distinct(), poi.select(F.col("y").alias("y_lo")).distinct()
    inside = (F.col("x") >= F.col("x_lo")) & (F.col("x") <= F.col("x_lo") + a) & (F.col("y") >= F.col("y_lo")) & (F.col("y") <= F.col("y_lo") + b)
    filled = left.crossJoin(low).join(poi, inside).groupBy("x_lo", "y_lo").agg(F.collect_list(groups.member()).alias("members"))
    of = lambda f, c: f(F.transform("members", lambda p: p[c]))
    boxed = filled.where((of(F.array_min, "x") == F.col("x_lo")) & (of(F.array_min, "y") == F.col("y_lo")))
    boxed = boxed.withColumn("x_hi", of(F.array_max, "x")).withColumn("y_hi", of(F.array_max, "y")).withColumn("n_objects", F.size("members"))
    other = poi.select(F.col("x").alias("_x"), F.col("y").alias("_y"))
    slack = geometry.in_box(F.col("_x"), F.col("_y"), F.col("x_hi") - a, F.col("x_lo") + a, F.col("y_hi") - b, F.col("y_lo") + b)
    outside = ~geometry.in_box(F.col("_x"), F.col("_y"), F.col("x_lo"), F.col("x_hi"), F.col("y_lo"), F.col("y_hi"))
    whole = boxed.join(other, slack & outside, "left_anti")
    whole = whole.withColumn("n_categories", F.size(F.array_distinct(F.transform("members", lambda p: p["cat"]))))
    return whole.where(closeness.holds(F.col("members"), spec) & (F.col("n_objects") >= spec.min_objects)).select(*GROUP)


def exact_windows(poi: DataFrame, spec: SearchSpec, members: bool = True) -> DataFrame:
    """All distinct window contents that meet the rule, maximal or not: exact under rules that more objects can break.

    Contents are ranges of strips of a sweep; two are one if their boxes are.
    """
    spec = prepared(poi, spec)
    asked, whole = swept(spec)
    if whole and spec.a > 0 and spec.b > 0:
        found = kernels.tile_groups(laid_out(poi if members else counted(poi), spec, None, None), asked, False, members, windows=True)
        return found.dropDuplicates(KEY)
    return groups.all_windows(poi, spec.a, spec.b).where(closeness.holds(F.col("members"), spec) & (F.col("n_objects") >= spec.min_objects)).select(*GROUP)


def tile_bounds(poi: DataFrame, a: float, b: float, labels: DataFrame, parts: int = 1) -> DataFrame:
    """(cx, cy, bound): categories that any group with its left, lower corner in the cell can reach, from label masks.

    Cells of a / parts x b / parts: the finer, the closer the bound.
    """
    width, height = (a, b) if parts == 1 else (a / parts * (1 + 1e-9), b / parts * (1 + 1e-9))
    own = poi.join(F.broadcast(labels), "cat").select(cells.cell(F.col("x"), width).alias("cx"), cells.cell(F.col("y"), height).alias("cy"), F.expr("shiftleft(1L, bit)").alias("m"))
    own = own.groupBy("cx", "cy").agg(F.bit_or("m").alias("m"))
    below = lambda c: F.explode(F.array(*(F.col(c) - k for k in range(parts + 1)))).alias(c)
    reach = own.select(below("cx"), "cy", "m").select("cx", below("cy"), "m")
    return reach.groupBy("cx", "cy").agg(F.bit_count(F.bit_or("m")).alias("bound"))


def label_dim(poi: DataFrame) -> DataFrame:
    """(cat, bit) of at most 63 categories; more raise, as a mask could not hold them."""
    cats = sorted(r[0] for r in poi.select("cat").distinct().limit(64).collect())
    if len(cats) > 63:
        raise ValueError("label masks hold 63 categories")
    return poi.sparkSession.createDataFrame([(c, i) for i, c in enumerate(cats)], "cat string, bit int")


#: So many of the most promising cells are searched for the incumbent.
FIRST_CELLS = 64


def incumbent(poi: DataFrame, spec: SearchSpec) -> int:
    """A number of categories that some window reaches: the most that the cells of the highest bound hold."""
    a, b = spec.a, spec.b
    bounds = tile_bounds(poi, a, b, label_dim(poi), parts=2)
    first = bounds.orderBy(F.desc("bound"), "cx", "cy").limit(FIRST_CELLS).select("cx", "cy").collect()
    if not first:
        return 0
    reach = {(r.cx + u, r.cy + v) for r in first for u in range(-2, 4) for v in range(-2, 4)}
    around = poi.sparkSession.createDataFrame(sorted(reach), "_cx bigint, _cy bigint")
    keyed = poi.withColumn("_cx", cells.cell(F.col("x"), a / 2 * (1 + 1e-9))).withColumn("_cy", cells.cell(F.col("y"), b / 2 * (1 + 1e-9)))
    near = keyed.join(F.broadcast(around), ["_cx", "_cy"], "left_semi")
    # Where a window at the rim lacks points, it has no more categories than the whole one.
    return maximal_groups(near, a, b, "n_categories", 1).agg(F.max("n_categories")).first()[0] or 0


def free_best(poi: DataFrame, spec: SearchSpec, prune: bool = True) -> DataFrame:
    """The single best window without the rule, and whether it happens to meet it (meets_closeness).

    Label masks of half cells bound what each cell can reach; the most promising cells give an incumbent, and the sweep
    of all tiles then passes over left ends whose own bound is below it. More than 63 categories: no bounds, no pruning.
    """
    spec = prepared(poi, spec)
    free = dataclasses.replace(spec, closeness=dataclasses.replace(spec.closeness, delta=None))
    if spec.a > 0 and spec.b > 0:
        some = prune and poi.select("cat").distinct().limit(64).count() <= 63
        found = _sweep(poi, free, None, None, False, "score", 1, incumbent(poi, spec) if some else 0)
    else:
        found = _found(poi, free, early=False)
    one = top_regions(found, free, 1)
    return one.withColumn("meets_closeness", closeness.holds(F.col("members"), spec))


METHODS = {"late_filter": late_filter, "early_filter": early_filter, "striped": striped, "tiled": tiled, "kernel": kernel_striped, "brute_force": brute_force, "all_windows": exact_windows}


def label_cut(found: DataFrame, k: int) -> DataFrame:
    """Groups with at least as many categories as the k-th best one: only they need a spread.

    One aggregate by count, as many rows as there are categories.
    """
    steps = found.groupBy("n_categories").agg(F.count("*").alias("n")).withColumn("above", F.sum("n").over(Window.orderBy(F.desc("n_categories"))) - F.col("n"))
    wanted = steps.where(F.col("above") < k).select("n_categories")
    return found.join(F.broadcast(wanted), "n_categories", "left_semi").select(*found.columns)


def top_regions(found: DataFrame, spec: SearchSpec, k: int | None, with_ties: bool = False, cut: bool = False) -> DataFrame:
    """Scored, placed and ranked regions; k None: all of them.

    cut: one more pass over found leaves out what has too few categories to be among the k, before distances are taken.
    """
    if k is not None and cut:
        found = label_cut(found, k)
    scored = groups.place(score.with_score(found, spec))  # what a sweep has taken already stays
    if k is not None and not with_ties:
        scored = scored.orderBy(*score.rank_keys(spec.score)).limit(k)
        ranked = scored.withColumn("rank", F.row_number().over(Window.orderBy(*score.rank_keys(spec.score))))  # k rows
    else:
        ranked = score.with_rank(scored, spec.score, with_ties)
    if k is not None and with_ties:
        ranked = ranked.where(F.col("rank") <= k)
    if "closest_same" not in ranked.columns:
        cats = F.array_sort(F.array_distinct(F.transform("members", lambda m: m["cat"])))
        ranked = ranked.withColumn("cats", cats).withColumn("closest_same", closeness.closest_same(F.col("members"), spec.score.metric))
    members = ["members"] if "members" in ranked.columns else []
    return ranked.select(*KEY, "win_x", "win_y", "n_objects", "n_categories", "cats", *members, "closest_same", "spread", "exponent", "penalty", "rank")


#: Methods that can leave out, tile by tile, what is not among the k best, and score what they find.
CUTTING = ("late_filter", "early_filter", "striped", "tiled", "kernel")


def wrapped(poi: DataFrame, spec: SearchSpec) -> DataFrame:
    """poi with copies of what lies within a window of the seam, one period to either side."""
    start, period = spec.wrap_x
    x, a = F.col("x"), spec.a
    shifts = F.filter(F.array(F.lit(0), F.when(x < start + a, 1), F.when(x > start + period - a, -1)), lambda v: v.isNotNull())
    return poi.withColumn("_s", F.explode(shifts)).withColumn("x", (x + F.col("_s") * period).cast(dict(poi.dtypes)["x"])).drop("_s")


def search(poi: DataFrame, spec: SearchSpec, method: str = "striped", k: int | None = 1, with_ties: bool = False, candidates: str = "maximal", cut: bool = False) -> DataFrame:
    """The k best regions (None: all) of a window search; every method gives the same regions.

    On a closed axis (spec.wrap_x) windows reach across the seam; their x_hi may exceed the axis.
    """
    spec = prepared(poi, spec)
    sweeps, more = method in CUTTING and candidates == "maximal" and spec.a > 0 and spec.b > 0, {}
    if sweeps and k is not None and not with_ties and not spec.wrap_x:
        more = {"order": "score", "k": k}
        if sweeps_score(spec) and swept(spec)[1]:
            more["scored"] = True  # or all pairs of the members of k groups a tile are taken once more, as expressions
    elif sweeps and not cut and sweeps_score(spec) and swept(spec)[1]:
        more = {"scored": True, "members": spec.keep_members}
    base = wrapped(poi, spec) if spec.wrap_x else poi
    found = exact_windows(base, spec) if candidates == "all_windows" else METHODS[method](base, spec, **more)
    if spec.wrap_x:
        found = found.where((F.col("x_lo") >= spec.wrap_x[0]) & (F.col("x_lo") < sum(spec.wrap_x)))
    out = top_regions(found, spec, k, with_ties, cut)
    return out if spec.keep_members else out.drop("members")


def search_each(poi: DataFrame, spec: SearchSpec, by: str, k: int = 1) -> DataFrame:
    """The k best regions for each value of by, all of them in one plan: points of different values never meet."""
    spec = prepared(poi, spec)
    if spec.a <= 0 or spec.b <= 0:
        raise ValueError("searches by key need a window with an extent")
    found = _sweep(poi, spec, None, None, True, "score", k, by=[by])
    scored = groups.place(score.with_score(found, spec))
    order = Window.partitionBy(by).orderBy(*score.rank_keys(spec.score))
    best = scored.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return best.select(by, *KEY, "win_x", "win_y", "n_objects", "n_categories", "spread", "exponent", "penalty", "rank")


def exists(poi: DataFrame, spec: SearchSpec, method: str = "striped") -> bool:
    """Whether any window meets the rule: where more objects cannot break it, whether two close objects fit one window."""
    spec = prepared(poi, spec)
    if spec.active_rule and spec.closeness.scope == "any" and spec.closeness.side == "within":
        fits = geometry.fits(F.least("x", "x_r"), F.greatest("x", "x_r"), F.least("y", "y_r"), F.greatest("y", "y_r"), spec.a, spec.b)
        if spec.min_objects <= 2:
            places = counted(poi)  # equal points are close
            return bool(places.where("n_rows > 1").limit(1).count()) or bool(close_pairs(places, spec).where(fits).limit(1).count())
    return bool(METHODS[method](poi, spec).limit(1).count())


def max_enclosure(poi: DataFrame, a: float, b: float, k: int = 1) -> DataFrame:
    """Windows with the most objects."""
    return maximal_groups(poi, a, b, "n_objects", k).orderBy(F.desc("n_objects"), "x_lo", "y_lo").limit(k)


def max_labels(poi: DataFrame, a: float, b: float, k: int = 1) -> DataFrame:
    """Windows with the most categories, distances left aside."""
    return maximal_groups(poi, a, b, "n_categories", k).orderBy(F.desc("n_categories"), "x_lo", "y_lo").limit(k)
