"""Maximal groups of points that fit one window, as narrow work on each point's neighbourhood.

A maximal group is all points in [x_lo, x_lo + a] x [y_lo, y_lo + b] for its least coordinates, so it is found from its
left-most member i and the height y_lo of its lowest one; and it is maximal iff the slack rectangle
[x_hi - a, x_lo + a] x [y_hi - b, y_lo + b] holds no other point. Both are decided by the points within (a, b) of i.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from varietywin.functions import geometry
from varietywin.operators import cells

POINT = ("id", "x", "y", "cat")


def member(suffix: str = "") -> Column:
    return F.struct(*(F.col(f"{c}{suffix}").alias(c) for c in POINT))


def neighbours(poi: DataFrame, a: float, b: float) -> DataFrame:
    """(i, xi, yi, j, xj, yj, catj) for all points within (a, b) of one another, itself included."""
    near = cells.close_points(poi.select(*POINT), poi.select(*POINT), a, b)
    return near.select(F.col("id").alias("i"), F.col("x").alias("xi"), F.col("y").alias("yi"), F.col("id_r").alias("j"), F.col("x_r").alias("xj"), F.col("y_r").alias("yj"), F.col("cat_r").alias("catj"))


def _wide(a: float, b: float) -> tuple[float, float]:
    return a * (1 + 1e-9), b * (1 + 1e-9)


def neighbourhoods(poi: DataFrame, a: float, b: float) -> DataFrame:
    """(id, x, y, nbh): one row a point with everything within (a, b), and a hair more: windows decide by their own edges."""
    near = cells.close_points(poi.select(*POINT), poi.select(*POINT), *_wide(a, b))
    return near.groupBy("id").agg(F.first("x").alias("x"), F.first("y").alias("y"), F.collect_list(member("_r")).alias("nbh"))


def striped_neighbourhoods(copies: DataFrame, a: float, b: float, keys: list[str]) -> DataFrame:
    """The same inside bands or tiles (keys): left ends are the points at home, partners any copy in the band."""
    a, b = _wide(a, b)
    slim = copies.select(*keys, "home", *POINT)
    left = slim.where("home").withColumn("_cy", cells.cell(F.col("y"), b))
    right = slim.select(*(F.col(k).alias(f"{k}_r") for k in keys), *(F.col(c).alias(f"{c}_r") for c in POINT), F.explode(cells.around(F.col("y"), b)).alias("_cy_r"))
    on = (left["_cy"] == right["_cy_r"]) & (F.abs(F.col("x") - F.col("x_r")) <= a) & (F.abs(F.col("y") - F.col("y_r")) <= b)
    for k in keys:
        on = on & (left[k] == right[f"{k}_r"])
    near = left.join(right, on)
    return near.groupBy(*keys, "id").agg(F.first("x").alias("x"), F.first("y").alias("y"), F.collect_list(member("_r")).alias("nbh")).drop(*keys)


def anchors(nbh: DataFrame, a: float, b: float) -> DataFrame:
    """A row for each point and height at which a group with that left-most point can start."""
    low = F.array_distinct(F.transform(F.filter("nbh", lambda p: (p["x"] >= F.col("x")) & (p["y"] <= F.col("y"))), lambda p: p["y"]))
    return nbh.withColumn("y_lo", F.explode(low)).withColumnRenamed("x", "x_lo")


def contents(anchored: DataFrame, a: float, b: float) -> DataFrame:
    """Members of each anchored window; of points that share the left edge the least id owns the group."""
    inside = F.filter("nbh", lambda p: geometry.in_box(p["x"], p["y"], F.col("x_lo"), F.col("x_lo") + a, F.col("y_lo"), F.col("y_lo") + b))
    full = anchored.where(F.col("y") <= F.col("y_lo") + b).withColumn("members", inside)
    owner = ~F.exists("members", lambda p: (p["x"] == F.col("x_lo")) & (p["id"] < F.col("id")))
    full = full.where(owner)
    full = full.withColumn("x_hi", F.array_max(F.transform("members", lambda p: p["x"]))).withColumn("y_hi", F.array_max(F.transform("members", lambda p: p["y"])))
    labels = F.array_distinct(F.transform("members", lambda p: p["cat"]))
    return full.withColumn("n_objects", F.size("members")).withColumn("n_categories", F.size(labels))


def maximal(groups: DataFrame, a: float, b: float) -> DataFrame:
    """Groups that no other point can join."""
    def joins(p: Column) -> Column:
        slack = geometry.in_box(p["x"], p["y"], F.col("x_hi") - a, F.col("x_lo") + a, F.col("y_hi") - b, F.col("y_lo") + b)
        return slack & ~geometry.in_box(p["x"], p["y"], F.col("x_lo"), F.col("x_hi"), F.col("y_lo"), F.col("y_hi"))

    return groups.where(~F.exists("nbh", joins))


def maximal_groups(poi: DataFrame, a: float, b: float) -> DataFrame:
    """All maximal groups of a point set (multiset), each once."""
    return maximal(contents(anchors(neighbourhoods(poi, a, b), a, b), a, b), a, b).select("x_lo", "x_hi", "y_lo", "y_hi", "n_objects", "n_categories", "members")


def _placements(values: Column, own: Column, size: float) -> Column:
    """Lower edges that tell apart all contents of windows over own: where a point enters or leaves, and between those."""
    ends = F.flatten(F.transform(values, lambda v: F.array(v.cast("double"), v.cast("double") - size)))
    ends = F.array_sort(F.array_distinct(F.filter(ends, lambda v: (v >= own - size) & (v <= own))))
    between = F.filter(F.transform(ends, lambda v, i: (v + F.get(ends, i + 1)) / 2), lambda v: v.isNotNull())
    return F.concat(ends, between)


def all_windows(poi: DataFrame, a: float, b: float) -> DataFrame:
    """Every distinct content of a window, maximal or not, by its member ids."""
    nbh = neighbourhoods(poi, a, b)
    nbh = nbh.withColumn("_xs", _placements(F.transform("nbh", lambda p: p["x"]), F.col("x"), a)).withColumn("_ys", _placements(F.transform("nbh", lambda p: p["y"]), F.col("y"), b))
    placed = nbh.withColumn("_l", F.explode("_xs")).withColumn("_w", F.explode("_ys"))
    inside = F.filter("nbh", lambda p: geometry.in_box(p["x"], p["y"], F.col("_l"), F.col("_l") + a, F.col("_w"), F.col("_w") + b))
    out = placed.select(F.array_sort(inside).alias("members")).dropDuplicates(["members"])
    of = lambda f, c: f(F.transform("members", lambda p: p[c]))
    labels = F.array_distinct(F.transform("members", lambda p: p["cat"]))
    return out.select(of(F.array_min, "x").alias("x_lo"), of(F.array_max, "x").alias("x_hi"), of(F.array_min, "y").alias("y_lo"), of(F.array_max, "y").alias("y_hi"), F.size("members").alias("n_objects"), F.size(labels).alias("n_categories"), "members")


def place(groups: DataFrame) -> DataFrame:
    """The window centred at the middle of the spot that the members' boxes share."""
    middle = lambda lo, hi: (F.col(lo) + F.col(hi)) / 2.0
    return groups.withColumn("win_x", middle("x_lo", "x_hi")).withColumn("win_y", middle("y_lo", "y_hi"))
