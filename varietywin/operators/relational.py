"""Generic plan fragments around a search: joins, windows, densities, set operations, outputs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from varietywin.functions import geometry
from varietywin.operators import cells, groups, kernels


def epoch(unit: str, column: str):
    """Units since 1970 of a timestamp with or without time zone, as its own clock shows it."""
    return F.expr(f"timestampdiff({unit}, timestamp_ntz'1970-01-01 00:00:00', cast({column} AS timestamp_ntz))")


def nearest_other_label(poi: DataFrame, a: float, b: float) -> DataFrame:
    """(id, nearest_id, d2): the nearest point of another category within (a, b); ties to the smaller id.

    Equal points (place, category) have one answer, and only the least id of them can be one, so pairs are theirs. In
    tiles behind one shuffle of the points, by widening reach; windows without extent go by cells.
    """
    if a > 0 and b > 0:
        return kernels.tile_nearest(cells.dense_tiles(poi.select(*groups.POINT), a, b), a, b)
    sites = poi.groupBy("x", "y", "cat").agg(F.min("id").alias("id"))
    near = cells.close_points(sites, sites, a, b).where("cat <> cat_r")
    d2 = geometry.squared(F.col("x"), F.col("y"), F.col("x_r"), F.col("y_r"))
    best = near.groupBy("x", "y", "cat").agg(F.min(F.struct(d2.alias("d2"), F.col("id_r").alias("nearest_id"))).alias("_b"))
    return poi.join(best.hint("merge"), ["x", "y", "cat"]).select("id", "_b.nearest_id", "_b.d2")


def k_nearest(poi: DataFrame, a: float, b: float, k: int) -> DataFrame:
    """(id, id_r, rank): the k nearest others within (a, b)."""
    near = cells.close_points(poi, poi, a, b).where("id <> id_r").withColumn("d2", geometry.squared(F.col("x"), F.col("y"), F.col("x_r"), F.col("y_r")))
    order = Window.partitionBy("id").orderBy("d2", "id_r")
    return near.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("id", "id_r", "d2", "rank")


def previous_same_label(events: DataFrame) -> DataFrame:
    """As-of join of each event with the last strictly earlier one of its type.

    By type and day: within the day by a range frame, and where the day has none, from the last day before it that has
    any, taken from one row a type and day. No task holds a whole type.
    """
    day = events.withColumn("_day", F.to_date("ts"))
    earlier = Window.partitionBy("event_type", "_day").orderBy(epoch("MICROSECOND", "ts")).rangeBetween(Window.unboundedPreceding, -1)
    before = Window.partitionBy("event_type").orderBy("_day").rowsBetween(Window.unboundedPreceding, -1)
    lasts = day.groupBy("event_type", "_day").agg(F.max("ts").alias("_last")).withColumn("_last", F.max("_last").over(before))
    joined = day.withColumn("_own", F.max("ts").over(earlier)).join(lasts, ["event_type", "_day"])
    return joined.withColumn("previous_ts", F.coalesce("_own", "_last")).select(*events.columns, "previous_ts")


def label_cube(poi: DataFrame, tile: float) -> DataFrame:
    """Counts over all combinations of category and tile."""
    return poi.withColumn("tile", cells.cell(F.col("x"), tile)).cube("cat", "tile").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


def density_rollup(poi: DataFrame, width: float, height: float) -> DataFrame:
    tiles = poi.select(cells.cell(F.col("x"), width).alias("tx"), cells.cell(F.col("y"), height).alias("ty"), "cat")
    return tiles.rollup("tx", "ty").agg(F.count("*").alias("n"), F.count_distinct("cat").alias("n_cat"))


def density_pivot(poi: DataFrame, width: float, cats: list[str]) -> DataFrame:
    """One row a band, one column a category."""
    return poi.select(cells.cell(F.col("x"), width).alias("tx"), "cat").groupBy("tx").pivot("cat", cats).count().na.fill(0)


def range_density(poi: DataFrame, a: float) -> DataFrame:
    """Points in the strip [x - a, x] of each point's category, by category and stretch of 64 strips with a halo of one."""
    strip = Window.partitionBy("cat", "_band").orderBy("x").rangeBetween(-int(a), 0)
    ahead = poi.withColumn("_band", F.explode(F.array_distinct(F.array(cells.cell(F.col("x"), 64 * a), cells.cell(F.col("x") + a, 64 * a)))))
    counted = ahead.withColumn("in_strip", F.count("*").over(strip))
    return counted.where(F.col("_band") == cells.cell(F.col("x"), 64 * a)).drop("_band")


def edge_turns(poi: DataFrame, a: float) -> DataFrame:
    """By category: edges in x where an upper edge directly follows a lower one (lower ones first at one place)."""
    lower = poi.select("cat", (2 * F.col("x") - a).alias("at"), F.lit(0).alias("upper"), "id")
    upper = poi.select("cat", (2 * F.col("x") + a).alias("at"), F.lit(1).alias("upper"), "id")
    order = Window.partitionBy("cat").orderBy("at", "upper", "id")
    turned = lower.unionByName(upper).withColumn("before", F.lag("upper").over(order))
    return turned.where("upper = 1 and before = 0").groupBy("cat").agg(F.count("*").alias("n_turns"))


def maximal_by_frame(poi: DataFrame, a: float, b: float) -> DataFrame:
    """(x_lo, y_lo, n_objects) of anchored windows by a sweep in y over each left end's strip, as a range frame.

    Places stand for all their points. In tiles behind one shuffle of the places, left ends of one x sweep one strip;
    windows without extent go by cells, and there a strip has one row for each height, however many points lie there.
    """
    if a > 0 and b > 0:
        return kernels.tile_frames(cells.dense_tiles(poi.select("x", "y"), a, b), a, int(b))
    places = poi.groupBy("x", "y").agg(F.count("*").alias("n"))
    near = cells.close_points(places, places, a, b).where("x_r >= x")
    rows = near.groupBy("x", "y", "y_r").agg(F.sum("n_r").alias("n"))
    sweep = Window.partitionBy("x", "y").orderBy("y_r").rangeBetween(0, int(b))
    swept = rows.withColumn("n_objects", F.sum("n").over(sweep)).where("y_r <= y")
    return swept.select(F.col("x").alias("x_lo"), F.col("y_r").alias("y_lo"), "n_objects").distinct()


def outside(poi: DataFrame, places: DataFrame) -> DataFrame:
    """Points at none of the places (x, y)."""
    return poi.join(places.hint("merge"), ["x", "y"], "left_anti").select(*poi.columns)


def uncovered(poi: DataFrame, regions: DataFrame) -> DataFrame:
    """Points that are a member of none of the regions."""
    inside = regions.select(F.explode("members").alias("m")).select(F.col("m.id").alias("id")).distinct()
    return poi.join(inside, "id", "left_anti")


def region_members(regions: DataFrame) -> DataFrame:
    """One row for each region and member."""
    return regions.select("x_lo", "y_lo", F.explode("members").alias("m")).select("x_lo", "y_lo", "m.id", "m.x", "m.y", "m.cat")


def label_counts(regions: DataFrame) -> DataFrame:
    """regions with a map category -> members."""
    cats = F.array_distinct(F.transform("members", lambda m: m["cat"]))
    return regions.withColumn("label_counts", F.map_from_entries(F.transform(cats, lambda c: F.struct(c, F.size(F.filter("members", lambda m: m["cat"] == c))))))


def geojson(regions: DataFrame, a: float, b: float) -> DataFrame:
    """A GeoJSON polygon of each placed window."""
    x, y = F.col("win_x"), F.col("win_y")
    corner = lambda u, v: F.array(x + u * a / 2, y + v * b / 2)
    ring = F.array(corner(-1, -1), corner(1, -1), corner(1, 1), corner(-1, 1), corner(-1, -1))
    shape = F.struct(F.lit("Polygon").alias("type"), F.array(ring).alias("coordinates"))
    return regions.select("rank", F.to_json(F.struct(F.lit("Feature").alias("type"), shape.alias("geometry"), F.struct("n_objects", "n_categories").alias("properties"))).alias("feature"))


def top_per_group(df: DataFrame, by: str, order: list, k: int) -> DataFrame:
    return df.withColumn("_n", F.row_number().over(Window.partitionBy(by).orderBy(*order))).where(F.col("_n") <= k).drop("_n")
