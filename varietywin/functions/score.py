"""Spread, exponent and penalty of a window; ranks."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from varietywin.config import Score, SearchSpec
from varietywin.functions import geometry


def label_distances(members: Column, score: Score) -> Column:
    """array<struct<m, n, d>>: for each two categories present (objective within: each with two objects) the least distance."""
    related = (lambda p, q: q["cat"] > p["cat"]) if score.objective == "across" else (lambda p, q: (q["cat"] == p["cat"]) & (q["id"] > p["id"]))
    measure = lambda p, q: (geometry.distance(score.metric, p["x"], p["y"], q["x"], q["y"]) * F.lit(float(score.scale)))
    pairs = F.flatten(F.transform(members, lambda p: F.transform(F.filter(members, lambda q: related(p, q)), lambda q: F.struct(p["cat"].alias("m"), q["cat"].alias("n"), measure(p, q).alias("d")))))
    return F.array_sort(pairs)


def least_only(pairs: Column) -> Column:
    """The first, least distance of each category pair of a sorted label_distances array held in a column."""
    return F.filter(pairs, lambda s, i: (i == 0) | (F.get(pairs, i - 1)["m"] != s["m"]) | (F.get(pairs, i - 1)["n"] != s["n"]))


def summed(distances: Column) -> Column:
    """Sum in ascending order, so that it does not depend on the order of members."""
    return F.aggregate(F.array_sort(distances), F.lit(0.0), lambda acc, d: acc + d)


def divisor(score: Score, n: Column, n_labels: int | None) -> Column:
    if score.norm == "global":
        return F.lit(float(n_labels))
    if score.norm == "present":
        return n.cast("double")
    pairs = n * (n - 1) / 2 if score.objective == "across" else n
    return F.greatest(pairs.cast("double"), F.lit(1.0))


def exponent(n: Column, g: Column) -> Column:
    return n * (n - 1) / 2 + F.exp(-g)


def penalty(n: Column, g: Column) -> Column:
    """Smaller is better; in doubles it underflows from 40 categories on, so ranks use (n, g)."""
    return F.exp(-exponent(n, g))


def with_score(groups: DataFrame, spec: SearchSpec) -> DataFrame:
    """spread (unless groups have it), exponent and penalty from members and n_categories."""
    n, out = F.col("n_categories"), groups
    if "spread" not in groups.columns:
        pairs = groups.withColumn("_pairs", label_distances(F.col("members"), spec.score))
        pairs = pairs.withColumn("_d", F.transform(least_only(F.col("_pairs")), lambda s: s["d"]))
        out = pairs.withColumn("spread", summed(F.col("_d")) / divisor(spec.score, n, spec.n_labels)).drop("_pairs", "_d")
    out = out.withColumn("exponent", exponent(n, F.col("spread")))
    if callable(spec.score.form):
        return out.withColumn("penalty", spec.score.form(n, F.col("spread")))
    return out.withColumn("penalty", penalty(n, F.col("spread")) if spec.score.form == "exp" else -n + F.col("spread") / (1 + F.col("spread")))


def rank_keys(score: Score = Score()) -> list[Column]:
    """The order of regions: by a form of the caller's own, else more categories and then the smaller spread; ties by place.

    The spread is compared as it is: sums are taken in a fixed order, so equal windows have equal spreads.
    """
    value = [F.col("penalty")] if callable(score.form) else []
    return [*value, F.desc("n_categories"), F.col("spread"), F.col("x_lo"), F.col("y_lo")]


def _level(value: Column) -> Column:
    """A whole number that never falls as the value grows: sixteen steps a doubling."""
    return (F.signum(value) * F.floor(16 * F.log2(1 + F.abs(value) * F.lit(2.0**60)))).cast("long")


def with_rank(scored: DataFrame, score: Score, ties: bool = False) -> DataFrame:
    """scored with its rank, without one window over all rows.

    Regions fall into classes that their order never crosses (categories and the size of the spread, or of the form's
    value); a class is ranked by itself and starts where the classes before it end. Classes are a few thousand at most.
    """
    own = callable(score.form)
    keys = rank_keys(score)
    scored = scored.withColumn("_c", F.struct(_level(F.col("penalty")).alias("u"), F.lit(0).alias("v"))) if own else scored.withColumn("_c", F.struct((-F.col("n_categories")).cast("long").alias("u"), _level(F.col("spread")).alias("v")))
    before = Window.orderBy("_c").rowsBetween(Window.unboundedPreceding, -1)
    starts = scored.groupBy("_c").agg(F.count("*").alias("_n")).select("_c", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    inside = Window.partitionBy("_c").orderBy(*(keys[: 3 if own else 2] if ties else keys))
    ranked = scored.join(starts, "_c").withColumn("rank", (F.col("_start") + (F.rank() if ties else F.row_number()).over(inside)).cast("int"))
    return ranked.drop("_c", "_start")


def check_form(form, n_max: int = 8, spreads: tuple[float, ...] = (0.0, 0.5, 1.0, 10.0, 1000.0)) -> bool:
    """Whether a plain-number objective prefers more categories, then smaller spreads (equal only where doubles saturate)."""
    values = [[form(n, g) for g in spreads] for n in range(1, n_max + 1)]
    inside = all(x <= y for row in values for x, y in zip(row, row[1:]))
    return inside and all(max(more) <= min(less) for less, more in zip(values, values[1:]))


def exp_form(n: int, g: float) -> float:
    return math.exp(-(n * (n - 1) / 2 + math.exp(-g)))
