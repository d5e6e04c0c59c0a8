"""Cells, bands and tiles: keys that turn range joins into equi-joins."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def cell(value: Column, size: float) -> Column:
    """Cell number, right for negative values; a size of zero makes every value a cell."""
    return F.floor(value / F.lit(float(size))).cast("long") if size > 0 else F.xxhash64(value)


def around(value: Column, size: float) -> Column:
    """Cells that can hold a value within size."""
    if size <= 0:
        return F.array(F.xxhash64(value))
    own = cell(value, size)
    return F.array(own - 1, own, own + 1)


def close_points(left: DataFrame, right: DataFrame, a: float, b: float, extra: list[str] = []) -> DataFrame:
    """Rows (left columns, right columns renamed with suffix _r) with |dx| <= a and |dy| <= b, by an equi-join on cells."""
    renamed = right.select(*(F.col(c).alias(f"{c}_r") for c in right.columns))
    wide, high = a * (1 + 1e-9), b * (1 + 1e-9)  # rounding must not put near points two cells apart
    renamed = renamed.withColumn("_cx", F.explode(around(F.col("x_r"), wide))).withColumn("_cy", F.explode(around(F.col("y_r"), high)))
    keyed = left.withColumn("_cx", cell(F.col("x"), wide)).withColumn("_cy", cell(F.col("y"), high))
    on = (keyed["_cx"] == renamed["_cx"]) & (keyed["_cy"] == renamed["_cy"])
    for c in extra:
        on = on & (keyed[c] == renamed[f"{c}_r"])
    near = (F.abs(F.col("x") - F.col("x_r")) <= a) & (F.abs(F.col("y") - F.col("y_r")) <= b)
    # Files may look small enough to be broadcast, but each row comes in nine cells: that is not what a driver can hold.
    return keyed.join(renamed.hint("merge"), on).where(near).drop("_cx", "_cy")


def bands(value: Column, halo: float, width: float) -> Column:
    """Bands of width that the interval value +- halo touches."""
    return F.sequence(cell(value - F.lit(halo), width), cell(value + F.lit(halo), width))


def replicate(points: DataFrame, halo: float, width: float) -> DataFrame:
    """A copy of each point for every band that needs it; home marks the band it lies in."""
    copies = points.withColumn("stripe", F.explode(bands(F.col("x"), halo, width)))
    return copies.withColumn("home", F.col("stripe") == cell(F.col("x"), width))


def replicate_tiles(points: DataFrame, halo_x: float, halo_y: float, width: float, height: float) -> DataFrame:
    """The same with bands cut in y as well; salt 0."""
    copies = points.withColumn("stripe", F.explode(bands(F.col("x"), halo_x, width))).withColumn("row", F.explode(bands(F.col("y"), halo_y, height)))
    home = (F.col("stripe") == cell(F.col("x"), width)) & (F.col("row") == cell(F.col("y"), height))
    return copies.withColumn("home", home).withColumn("salt", F.lit(0))


def dense_tiles(points: DataFrame, a: float, b: float, most: int = 200_000) -> DataFrame:
    """Copies by tiles of about most points (fewer in small tables) and four windows a side at least, behind one shuffle.

    For sweeps whose work follows points rather than pairs: tiles are large, so that few points have copies. Before the
    shuffle only counts by cell are taken.
    """
    n, full = cell_counts(points, a, b).agg(F.sum("n"), F.count("*")).first()
    share = max(8000, min(most, (n or 0) / 32))
    side = min(256, max(4, round(math.sqrt(share * max(full, 1) / (n or 1)))))
    copies = replicate_tiles(points, a, b, side * a, side * b).drop("salt")
    least = int(points.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return copies.repartition(max(least, math.ceil((n or 0) / 100_000)), "stripe", "row")


def cell_counts(points: DataFrame, a: float, b: float, by: list[str] = []) -> DataFrame:
    """(by, _cx, _cy, n, rows): points by a x b cell, and the rows that they stand for (_rows, or one each)."""
    rows = F.sum("_rows") if "_rows" in points.columns else F.count("*")
    return points.groupBy(*by, cell(F.col("x"), a).alias("_cx"), cell(F.col("y"), b).alias("_cy")).agg(F.count("*").cast("double").alias("n"), rows.cast("double").alias("rows"))


def strip_load(a: float, whole: bool) -> Column:
    """About how many sites all strips of a cell of n points hold: one strip for each x, and whole x are a + 1 at most."""
    return 9 * F.col("n") * (F.least(F.col("n"), F.lit(float(math.floor(a) + 1))) if whole else F.col("n"))


def tile_loads(counts: DataFrame, across: int, up: int, load: Column, by: list[str] = []) -> DataFrame:
    """(by, stripe, row, load): the load of each tile of across x up cells."""
    tile = lambda c, k: F.floor(F.col(c) / F.lit(k)).cast("long")
    return counts.groupBy(*by, tile("_cx", across).alias("stripe"), tile("_cy", up).alias("row")).agg(F.sum(load).alias("load"))


def salted(copies: DataFrame, heavy: DataFrame, by: list[str] = []) -> DataFrame:
    """Tiles of heavy (by, stripe, row, salts) once for each salt, each with a share of the home points; the others as they are."""
    dealt = copies.drop("salt").join(heavy, [*by, "stripe", "row"], "left").withColumn("salts", F.coalesce("salts", F.lit(1)))
    dealt = dealt.withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)))
    # By x, not by id: equal points stay one site, and left ends of one strip stay together.
    mine = F.pmod(F.xxhash64("x"), F.col("salts")) == F.col("salt")
    return dealt.withColumn("home", F.col("home") & mine).drop("salts")
