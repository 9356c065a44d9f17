"""Distances as column expressions.

Pairs are ordered by a comparison value (``cmp``): the squared distance for the Euclidean metric, the p-th power for
Minkowski, the distance itself for Manhattan and Chebyshev. With integer coordinates below 2^26 it is exact.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def coords(df: DataFrame) -> list[str]:
    """The coordinate columns x0, x1, ... of a point table."""
    return sorted((c for c in df.columns if c[0] == "x" and c[1:].isdigit()), key=lambda c: int(c[1:]))


@dataclass(frozen=True)
class Metric:
    kind: str = "euclidean"
    p: float = 2.0
    weights: tuple[float, ...] = ()

    @staticmethod
    def euclidean() -> Metric:
        return Metric()

    @staticmethod
    def manhattan() -> Metric:
        return Metric("manhattan", 1.0)

    @staticmethod
    def chebyshev() -> Metric:
        return Metric("chebyshev", math.inf)

    @staticmethod
    def minkowski(p: float) -> Metric:
        if p < 1:
            raise ValueError("p is at least 1")
        return Metric("minkowski", float(p))

    @staticmethod
    def weighted(weights: list[float]) -> Metric:
        """Euclidean with a weight on each squared difference."""
        return Metric("weighted", 2.0, tuple(map(float, weights)))

    def cmp(self, a: list[Column], b: list[Column]) -> Column:
        diff = [x - y for x, y in zip(a, b, strict=True)]
        if self.kind == "euclidean":
            terms = [d * d for d in diff]
        elif self.kind == "weighted":
            terms = [d * d * w for d, w in zip(diff, self.weights, strict=True)]
        elif self.kind == "manhattan":
            terms = [F.abs(d) for d in diff]
        elif self.kind == "chebyshev":
            far = [F.abs(d) for d in diff]
            return far[0] if len(far) == 1 else F.greatest(*far)
        else:
            terms = [F.pow(F.abs(d), F.lit(self.p)) for d in diff]
        return reduce(lambda s, t: s + t, terms)

    def between(self, left: str, right: str, xs: list[str]) -> Column:
        """cmp of two aliased point tables."""
        return self.cmp([F.col(f"{left}.{x}") for x in xs], [F.col(f"{right}.{x}") for x in xs])

    def dist(self, cmp: Column) -> Column:
        if self.kind in ("euclidean", "weighted"):
            return F.sqrt(cmp)
        return F.pow(cmp, F.lit(1 / self.p)) if self.kind == "minkowski" else cmp

    def to_cmp(self, r: float) -> float:
        if self.kind in ("euclidean", "weighted"):
            return r * r
        return r**self.p if self.kind == "minkowski" else r

    def from_cmp(self, c: float) -> float:
        if self.kind in ("euclidean", "weighted"):
            return math.sqrt(c)
        return c ** (1 / self.p) if self.kind == "minkowski" else c

    def reach(self, r: Column | float) -> Column | float:
        """The largest difference on one axis of points within r."""
        if self.kind != "weighted":
            return r
        low = math.sqrt(min(self.weights))
        return r / low

    def diam(self, d: int) -> float:
        """The diameter of a cube of side 1."""
        if self.kind == "euclidean":
            return math.sqrt(d)
        if self.kind == "weighted":
            return math.sqrt(sum(self.weights))
        if self.kind == "manhattan":
            return float(d)
        return 1.0 if self.kind == "chebyshev" else d ** (1 / self.p)
