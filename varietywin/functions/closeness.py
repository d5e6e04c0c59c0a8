"""The closeness rule on an array of members (id, x, y, cat), with every reading of its scope."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from varietywin.config import SearchSpec
from varietywin.functions import geometry


def _related(spec: SearchSpec, p: Column, q: Column) -> Column:
    return p["cat"] == q["cat"] if spec.closeness.side == "within" else p["cat"] != q["cat"]


def _close(spec: SearchSpec, p: Column, q: Column) -> Column:
    return geometry.within(spec.score.metric, spec.closeness.delta, p["x"], p["y"], q["x"], q["y"])


def holds(members: Column, spec: SearchSpec) -> Column:
    """True where the members satisfy the rule (always, if it is switched off)."""
    if not spec.active_rule:
        return F.lit(True)
    rule = spec.closeness
    if rule.scope == "any":
        return F.exists(members, lambda p: F.exists(members, lambda q: (q["id"] > p["id"]) & _related(spec, p, q) & _close(spec, p, q)))
    if rule.scope == "all_pairs":
        return F.forall(members, lambda p: F.forall(members, lambda q: (q["id"] <= p["id"]) | ~_related(spec, p, q) | _close(spec, p, q)))
    # Labels are decided once each: a label is served by a close pair that starts at one of its objects.
    close = F.filter(members, lambda p: F.exists(members, lambda q: (q["id"] != p["id"]) & _related(spec, p, q) & _close(spec, p, q)))
    served = F.transform(close, lambda p: p["cat"])
    if rule.lone == "pass":
        alone = F.filter(members, lambda p: ~F.exists(members, lambda q: (q["id"] != p["id"]) & _related(spec, p, q)))
        served = F.concat(served, F.transform(alone, lambda p: p["cat"]))
    every = F.size(F.array_except(F.transform(members, lambda p: p["cat"]), served)) == 0
    if rule.scope == "each_required":
        return every & (F.size(F.array_distinct(F.transform(members, lambda m: m["cat"]))) == F.lit(spec.n_labels))
    return every


def closest_same(members: Column, metric: str) -> Column:
    """Smallest same-category distance, null if no category has two objects."""
    pairs = F.flatten(F.transform(members, lambda p: F.transform(F.filter(members, lambda q: (q["id"] > p["id"]) & (q["cat"] == p["cat"])), lambda q: geometry.distance(metric, p["x"], p["y"], q["x"], q["y"]))))
    return F.array_min(pairs)
