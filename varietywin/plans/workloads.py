"""The experiments, re-expressed on the given tables."""

from __future__ import annotations

import dataclasses
import math
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from varietywin.config import Closeness, SearchSpec
from varietywin.plans import measures, methods, unitsize
from varietywin.sources import views

#: Window (a, b, delta) of each data set at sf0.01 and above.
SETTINGS = {"city": (140, 254, 14), "clustered": (140, 254, 14), "orders": (30, 40, 3), "events": (240, 500, 24), "embed": (0.05, 0.05, 0.02), "customer": (500, 500, 60), "docs": (200, 10, 20)}
TIMED = ("late_filter", "early_filter", "striped", "free_best")
RUN_SCHEMA = "experiment string, dataset string, method string, a double, b double, delta double, n_cat bigint, seconds double, n_categories int, spread double, penalty double"
MULTIPLES, LABELS, DIVISORS = (1, 2, 3, 4), (3, 4, 5, 6, 7), (2, 5, 10, 20, 50)
#: Multiplier k and least sensible window of the unit rectangle, by data set.
UNITS = {"city": (100, 140, 254), "clustered": (100, 140, 254), "orders": (64, 10, 13), "events": (32, 60, 125)}


def dataset(spark: SparkSession, sf_dir: str, name: str, labels: int | None = None) -> DataFrame:
    make = {"city": views.poi_city, "clustered": views.poi_city_clustered, "orders": views.poi_orders, "events": views.poi_events, "embed": views.poi_embed, "customer": views.poi_customer, "docs": views.poi_docs}[name]
    return make(spark, sf_dir, labels) if labels is not None else make(spark, sf_dir)


def spec_for(name: str, size: float = 1, divisor: float | None = None) -> SearchSpec:
    a, b, delta = SETTINGS[name]
    return SearchSpec(a * size, b * size, Closeness(a * size / divisor if divisor else delta * size))


def unruled(name: str) -> SearchSpec:
    """The threshold at the diagonal, which switches the rule off."""
    spec = spec_for(name)
    return dataclasses.replace(spec, closeness=Closeness(math.hypot(spec.a, spec.b)))


def result(poi: DataFrame, spec: SearchSpec, method: str) -> DataFrame:
    return methods.free_best(poi, spec) if method == "free_best" else methods.search(poi, spec, method, k=1)


def run(experiment: str, name: str, poi: DataFrame, spec: SearchSpec, method: str, repeats: int) -> tuple:
    poi.persist()
    spec = methods.prepared(poi, spec)
    seconds = measures.timed(lambda: result(poi, spec, method), repeats)["mean"]
    best = result(poi, spec, method).select("n_categories", "spread", "penalty").first()
    poi.unpersist()
    delta = spec.closeness.delta
    return (experiment, name, method, float(spec.a), float(spec.b), float("nan") if delta is None else float(delta), spec.n_labels, seconds, *(best or (None, None, None)))


def by_dataset(spark: SparkSession, sf_dir: str, repeats: int = 10) -> Iterator[tuple]:
    """Time of every method on every data set."""
    for name in ("orders", "events", "city", "clustered"):
        for method in TIMED:
            yield run("E2", name, dataset(spark, sf_dir, name), spec_for(name), method, repeats)


def by_size(spark: SparkSession, sf_dir: str, name: str = "orders", repeats: int = 10) -> Iterator[tuple]:
    """Time and quality against the window size."""
    for size in MULTIPLES:
        for method in TIMED:
            yield run("E3", name, dataset(spark, sf_dir, name), spec_for(name, size), method, repeats)


def by_labels(spark: SparkSession, sf_dir: str, repeats: int = 10) -> Iterator[tuple]:
    """Time and quality against the number of categories."""
    for labels in LABELS:
        for method in TIMED:
            yield run("E4", "city", dataset(spark, sf_dir, "city", labels), spec_for("city"), method, repeats)


def by_delta(spark: SparkSession, sf_dir: str, name: str = "orders", repeats: int = 10) -> Iterator[tuple]:
    """Time and quality against the threshold (E5, E8); the last is the diagonal, which switches the rule off."""
    for divisor in DIVISORS:
        for method in ("early_filter", "striped"):
            yield run("E5", name, dataset(spark, sf_dir, name), spec_for(name, divisor=divisor), method, repeats)
    for method in ("early_filter", "striped"):
        yield run("E5", name, dataset(spark, sf_dir, name), unruled(name), method, repeats)


def by_scale(spark: SparkSession, sf_dir: str, factors: tuple[int, ...] = (1, 5, 10), repeats: int = 3, names: tuple[str, ...] = ("early_filter", "striped", "kernel", "free_best")) -> Iterator[tuple]:
    """Time against the number of objects at one density."""
    for factor in factors:
        poi = views.scaled_up(views.poi_city(spark, sf_dir, 3), factor, 84000)
        for method in names:
            yield run(f"E9x{factor}", "city", poi, spec_for("city"), method, repeats)


def unit_spec(poi: DataFrame, name: str, size: float = 1) -> SearchSpec:
    """The window that extent, count and multiplier give, doubled until it is sensible; threshold a tenth of its width."""
    k, least_a, least_b = UNITS[name]
    row = unitsize.unit_rectangle(poi, [k * size], name).first()
    a, b, _ = unitsize.expand(row.a, row.b, least_a * size, least_b * size)
    return SearchSpec(a, b, Closeness(a / 10))


def ablations(spark: SparkSession, sf_dir: str, name: str = "clustered", repeats: int = 3) -> dict[str, float]:
    """Seconds with and without the reductions, and by band width."""
    poi = dataset(spark, sf_dir, name).persist()
    spec = methods.prepared(poi, spec_for(name))
    cases = {
        "late": lambda: methods.late_filter(poi, spec),
        "early, no reduction": lambda: methods.early_filter(poi, spec, reduce=False),
        "early": lambda: methods.early_filter(poi, spec),
        "striped, no reduction": lambda: methods.striped(poi, spec, reduce=False),
        **{f"striped, width {k} x 2a": (lambda k=k: methods.striped(poi, spec, width=2 * k * spec.a)) for k in (1, 2, 4)},
        "kernel": lambda: methods.kernel_striped(poi, spec),
        "late, label cut": lambda: methods.top_regions(methods.late_filter(poi, spec), spec, 1, cut=True),
        "late, no label cut": lambda: methods.top_regions(methods.late_filter(poi, spec), spec, 1),
        "comparator, pruned": lambda: methods.free_best(poi, spec),
        "comparator, unpruned": lambda: methods.free_best(poi, spec, prune=False),
    }
    return {name: measures.timed(make, repeats)["mean"] for name, make in cases.items()}


def table(spark: SparkSession, rows: Iterator[tuple]) -> DataFrame:
    return spark.createDataFrame(list(rows), RUN_SCHEMA)


def quality_grid(spark: SparkSession, sf_dir: str, cases: list[tuple[str, str, DataFrame, SearchSpec]], shared: bool = True) -> DataFrame:
    """(dataset, setting, n_categories, spread, free_categories, free_spread): ours and the comparator's best, case by case.

    Nulls where no window meets the rule. shared: cases of one data set have the same points, so that one comparator
    serves all of one window.
    """
    out = None
    free: dict[tuple, DataFrame] = {}
    for name, setting, poi, spec in cases:
        of = lambda s, method, n, g: methods.search(poi, s, method, k=1).select(F.col("n_categories").alias(n), F.round("spread", 6).alias(g))  # noqa: B023,E731
        key = (name, spec.a, spec.b, None if shared else setting)
        if key not in free:  # it does not see the threshold
            unruled = dataclasses.replace(spec, closeness=Closeness())
            free[key] = of(unruled, "kernel", "free_categories", "free_spread")
        ours = of(spec, "striped", "n_categories", "spread")
        row = free[key].join(ours, F.lit(True), "left").select(F.lit(name).alias("dataset"), F.lit(setting).alias("setting"), "n_categories", "spread", "free_categories", "free_spread")
        out = row if out is None else out.unionByName(row)
    return out
