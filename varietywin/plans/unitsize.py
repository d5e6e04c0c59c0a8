"""Window sizes from the extent and the number of objects."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from varietywin.plans import measures


def unit_rectangle(poi: DataFrame, multipliers: list[float], dataset: str = "data") -> DataFrame:
    """(dataset, k, a, b): k times extent over count in each axis."""
    one = measures.summary(poi, dataset)
    k = F.explode(F.array(*(F.lit(float(m)) for m in multipliers))).alias("k")
    return one.select("dataset", "n", "width", "height", k).select("dataset", "k", (F.col("k") * F.col("width") / F.col("n")).alias("a"), (F.col("k") * F.col("height") / F.col("n")).alias("b"))


def expand(a: float, b: float, min_a: float, min_b: float) -> tuple[float, float, int]:
    """(a, b, doublings): the smallest doubling of a x b that reaches the least sensible size."""
    if a <= 0 or b <= 0:
        raise ValueError("sizes must be positive")
    steps = 0
    while a < min_a or b < min_b:
        a, b, steps = 2 * a, 2 * b, steps + 1
    return a, b, steps
