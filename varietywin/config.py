"""What a search asks for."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column

SCOPES = ("any", "each", "each_required", "all_pairs")
METRICS = ("euclid", "manhattan", "chebyshev", "haversine")


@dataclass(frozen=True)
class Closeness:
    """Which same-category distances must be at most delta inside a window (delta None: no rule).

    scope any: some pair; each: every category present has such a pair (lone: what a category of one object does);
    each_required: the same, and all categories of the data are present; all_pairs: every pair.
    side across turns the rule to pairs of different categories (the dual problem).
    """

    delta: float | None = None
    scope: str = "any"
    lone: str = "fail"
    side: str = "within"

    def validate(self) -> None:
        if self.delta is not None and self.delta < 0:
            raise ValueError("delta must not be negative")
        if self.scope not in SCOPES or self.lone not in ("fail", "pass") or self.side not in ("within", "across"):
            raise ValueError(f"unknown closeness {self}")


@dataclass(frozen=True)
class Score:
    """How windows are valued: norm divides the summed distances; objective within averages inside categories (dual)."""

    norm: str = "global"
    metric: str = "euclid"
    scale: float = 1.0
    objective: str = "across"
    form: str | Callable[[Column, Column], Column] = "exp"

    def validate(self) -> None:
        if self.norm not in ("global", "present", "pairs") or self.metric not in METRICS or self.objective not in ("across", "within"):
            raise ValueError(f"unknown score {self}")


@dataclass(frozen=True)
class SearchSpec:
    """A window of a x b, the closeness rule and the score.

    wrap_x: (least x, period) of an axis that closes on itself, such as (-180, 360) for longitudes.
    """

    a: float
    b: float
    closeness: Closeness = field(default_factory=Closeness)
    score: Score = field(default_factory=Score)
    min_objects: int = 1
    keep_members: bool = False
    n_labels: int | None = None
    wrap_x: tuple[float, float] | None = None

    def validate(self) -> SearchSpec:
        if self.a < 0 or self.b < 0:
            raise ValueError("a window has no negative sides")
        if self.wrap_x and 2 * self.a >= self.wrap_x[1]:
            raise ValueError("a window spans less than half of a closed axis")
        self.closeness.validate()
        self.score.validate()
        return self

    @property
    def active_rule(self) -> bool:
        """A threshold at or above the diagonal, as the metric measures it, is no constraint."""
        delta = self.closeness.delta
        if delta is None or self.score.metric == "haversine":
            return delta is not None
        diagonal = {"euclid": math.hypot(self.a, self.b), "manhattan": self.a + self.b, "chebyshev": max(self.a, self.b)}
        return delta < diagonal[self.score.metric]
