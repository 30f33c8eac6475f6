"""Distances and similarities as column expressions, with the direction in which they are compared."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Up to so many coordinates a distance is written out, which stays inside generated code; beyond, a fold over the arrays.
UNROLLED = 64


def _gaps(a: Column, b: Column, dim: int) -> list[Column]:
    return [F.abs(a[i].cast("double") - b[i].cast("double")) for i in range(dim)]


def _sum(parts: list[Column]) -> Column:
    while len(parts) > 1:  # a balanced tree: no deep nesting for the compiler
        parts = [parts[i] + parts[i + 1] if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
    return parts[0]


def lp(a: Column, b: Column, p: float, dim: int | None = None) -> Column:
    """The l_p distance of two arrays; p may be infinity."""
    if dim is not None and dim <= UNROLLED:
        gaps = _gaps(a, b, dim)
        if p == float("inf"):
            return F.greatest(*gaps) if dim > 1 else gaps[0]
        if p == 1:
            return _sum(gaps)
        if p == 2:
            return F.sqrt(_sum([g * g for g in gaps]))
        return F.pow(_sum([F.pow(g, F.lit(float(p))) for g in gaps]), F.lit(1.0 / p))
    gap = F.zip_with(a, b, lambda x, y: F.abs(x.cast("double") - y.cast("double")))
    if p == float("inf"):
        return F.array_max(gap)
    total = F.aggregate(gap, F.lit(0.0), lambda s, g: s + (g if p == 1 else g * g if p == 2 else F.pow(g, F.lit(float(p)))))
    return total if p == 1 else F.sqrt(total) if p == 2 else F.pow(total, F.lit(1.0 / p))


def resemblance(a: Column, b: Column) -> Column:
    """Shared part of two arrays of distinct elements; two empty sets resemble each other fully."""
    shared = F.size(F.array_intersect(a, b))
    union = F.size(a) + F.size(b) - shared
    return F.when(union == 0, F.lit(1.0)).otherwise(shared / union)


@dataclass(frozen=True)
class Metric:
    kind: str  # "distance" or "similarity"
    name: str
    p: float = 2.0

    def column(self, a: Column, b: Column, dim: int | None = None) -> Column:
        if self.name == "resemblance":
            return resemblance(a, b)
        if self.name == "dot":
            return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, g: s + g)
        return lp(a, b, self.p, dim)

    def within(self, value: Column, r: float) -> Column:
        """In the closed ball: at most r away, or at least r alike."""
        return value <= r if self.kind == "distance" else value >= r


def l(p: float) -> Metric:  # noqa: E743
    return Metric("distance", "lp", float(p))


HAMMING, RESEMBLANCE, DOT = Metric("distance", "lp", 1.0), Metric("similarity", "resemblance"), Metric("similarity", "dot")
