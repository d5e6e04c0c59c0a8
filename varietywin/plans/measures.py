"""What the experiments report: times, quality, work counters, data summaries."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from varietywin.config import SearchSpec
from varietywin.functions import closeness
from varietywin.operators import cells, groups, kernels
from varietywin.plans import methods
from varietywin.sources import sinks


def summary(poi: DataFrame, dataset: str = "data") -> DataFrame:
    """(dataset, n, width, height, n_cat)."""
    return poi.agg(F.count("*").alias("n"), (F.max("x") - F.min("x")).cast("double").alias("width"), (F.max("y") - F.min("y")).cast("double").alias("height"), F.count_distinct("cat").alias("n_cat")).select(F.lit(dataset).alias("dataset"), "*")


def timed(make: Callable[[], DataFrame], repeats: int = 10) -> dict[str, float]:
    """Wall seconds of computing make() in full, mean and deviation over repeats."""
    seconds = []
    for _ in range(repeats):
        began = time.perf_counter()
        sinks.run(make())
        seconds.append(time.perf_counter() - began)
    return {"mean": statistics.fmean(seconds), "stddev": statistics.pstdev(seconds), "repeats": repeats}


def phase_times(poi: DataFrame, spec: SearchSpec, method: str = "striped", repeats: int = 3) -> dict[str, float]:
    """Seconds of finding alone, of finding and scoring, and scoring's share."""
    find = timed(lambda: methods.METHODS[method](poi, spec), repeats)["mean"]
    both = timed(lambda: methods.search(poi, spec, method, k=None), repeats)["mean"]
    return {"find": find, "find_and_score": both, "score_share": max(0.0, both - find) / both}


def quality(regions: DataFrame) -> DataFrame:
    """The best penalty, beside the (n_categories, spread) that decide it; no row without regions."""
    return regions.groupBy().agg(F.min("penalty").alias("penalty"), F.min_by(F.struct("n_categories", "spread"), F.struct(-F.col("n_categories"), "spread")).alias("_b")).where("penalty is not null").select("penalty", "_b.n_categories", "_b.spread")


def gap(poi: DataFrame, spec: SearchSpec, method: str = "striped") -> DataFrame:
    """Penalty of the unconstrained best window and of ours: free_penalty <= penalty always."""
    ours = quality(methods.search(poi, spec, method, k=1)).select(F.col("n_categories"), F.col("spread"), "penalty")
    free = methods.free_best(poi, spec).select(F.col("n_categories").alias("free_categories"), F.col("spread").alias("free_spread"), F.col("penalty").alias("free_penalty"), "meets_closeness")
    return ours.crossJoin(F.broadcast(free))  # one row each


def n_regions(poi: DataFrame, spec: SearchSpec, method: str = "striped") -> DataFrame:
    """Regions that meet the rule, by their number of categories."""
    out = {"members": False} if method in methods.CUTTING and spec.a > 0 and spec.b > 0 else {}
    return methods.METHODS[method](poi, spec, **out).groupBy("n_categories").agg(F.count("*").alias("n_regions"))


def counters(poi: DataFrame, spec: SearchSpec, method: str = "late_filter") -> DataFrame:
    """(method, stage, n): work done at each stage of a method.

    objects (left ends for bands, points otherwise, after the reduction), neighbour_pairs, groups_formed,
    maximality_tests, regions; bands also replicas and bands. For bands the sweep of the bands itself counts.
    """
    spec = methods.prepared(poi, spec)
    a, b = spec.a, spec.b
    base = poi.select(*groups.POINT)
    if method == "striped":
        asked, whole = methods.swept(spec)
        if not whole:
            raise ValueError("bands count the rule of scope any only")
        copies = methods.laid_out(base, spec, 2, None)
        work = kernels.tile_work(copies, asked)
        sizes = cells.replicate(base, a, 2 * a).agg(F.count("*").alias("replicas"), F.count_distinct("stripe").alias("bands"))
        more = sizes.select(F.explode(F.create_map(F.lit("replicas"), "replicas", F.lit("bands"), "bands")).alias("stage", "n"))
        return work.unionByName(more).select(F.lit(method).alias("method"), "stage", "n")
    asked, whole = methods.swept(spec)
    sweeps = whole and a > 0 and b > 0
    if sweeps:
        base = methods.counted(base)
    if method == "early_filter" and spec.active_rule and methods.monotone(spec):
        base = methods.near_close_pairs(base, spec)
    if sweeps:
        work = kernels.tile_work(methods.laid_out(base, spec, None, None), asked, reduce=False, late=method == "late_filter", both=True)
        return work.select(F.lit(method).alias("method"), "stage", "n")
    nbh = groups.neighbourhoods(base, a, b)
    full = groups.contents(groups.anchors(nbh, a, b), a, b)
    rule = closeness.holds(F.col("members"), spec)
    tested = full if method == "late_filter" else full.where(rule)
    stages = {
        "objects": base.agg(F.count("*").alias("n")),
        "neighbour_pairs": nbh.agg(F.coalesce(F.sum(F.size("nbh")), F.lit(0)).cast("long").alias("n")),
        "groups_formed": full.agg(F.count("*").alias("n")),
        "maximality_tests": tested.agg(F.count("*").alias("n")),
        "regions": groups.maximal(full, a, b).where(rule).agg(F.count("*").alias("n")),
    }
    out = None
    for stage, row in stages.items():
        row = row.select(F.lit(method).alias("method"), F.lit(stage).alias("stage"), "n")
        out = row if out is None else out.unionByName(row)
    return out


def speedup(runs: DataFrame, base: str = "striped") -> DataFrame:
    """runs (config, method, seconds) -> each method's mean time over that of base."""
    mean = runs.groupBy("config", "method").agg(F.avg("seconds").alias("seconds"))
    own = mean.where(F.col("method") == base).select("config", F.col("seconds").alias("_base"))
    return mean.join(own, "config").select("config", "method", "seconds", (F.col("seconds") / F.col("_base")).alias("ratio"))
