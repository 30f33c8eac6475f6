"""Closed-form costs of earlier structures and of the methods here, and the choice of a method by them."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.params import cells_bound

# Fixed values: (problem, structure, log10 of query time, log10 of space), with n points, d dimensions and slack e.
MODELS = (
    ("planar", "scan", "log10(n)", "log10(n)"),
    ("planar", "slabs", "log10(ln(n))", "2*log10(n)"),
    ("planar", "persistent slabs", "log10(ln(n))", "log10(n)"),
    ("exact", "scan", "log10(d)+log10(n)", "log10(d)+log10(n)"),
    ("exact", "doubling exponent", "d*log10(2.0)+log10(ln(n))", "pow(2.0,d+1)*log10(n)"),
    ("exact", "random sampling", "d*ln(d)*log10(2.0)+log10(ln(n))", "d/2*log10(n)"),
    ("exact", "parametric cells", "5*log10(d)+log10(ln(n))", "d*log10(n)"),
    ("approximate", "box tree", "d*log10(1/e)+log10(ln(n))", "log10(n)"),
    ("approximate", "box tree, any slack", "d*log10(d)+log10(ln(n))", "log10(d)+log10(n)"),
    ("approximate", "point location", "log10(d)+log10(ln(n))-log10(e)", "d*log10(1/e)+log10(n)+log10(ln(n))"),
    ("approximate", "projection lines", "2*log10(d)+2*log10(ln(d))+log10(d+ln(n))", "2*d*(log10(n)+log10(ln(d)))"),
    ("approximate", "hash index", "log10(d)+log10(n)/e", "log10(pow(n,1+1/e)+d*n)"),
    ("approximate", "hash index by capacity", "log10(d)+log10(n)/(1+e)", "log10(n)+log10(d+pow(n,1/(1+e)))"),
    ("approximate", "grid", "log10(d)", "log10(n)+d*log10(1/e)"),
    ("approximate", "tree", "3*log10(ln(n))", "log10(n)+2*log10(ln(n))"),
)


def table(spark: SparkSession, settings: list[tuple[float, float, float]]) -> DataFrame:
    """(problem, structure, n, d, e, log_time, log_space) for settings (n, d, e)."""
    return models(spark.createDataFrame([(float(n), float(d), float(e)) for n, d, e in settings], "n double, d double, e double"))


def models(settings: DataFrame) -> DataFrame:
    """The same for settings (n, d, e, ...) of a frame; its other columns stay."""
    out, own = None, [c for c in settings.columns if c not in ("n", "d", "e")]
    for problem, structure, time, space in MODELS:
        one = settings.select(*own, F.lit(problem).alias("problem"), F.lit(structure).alias("structure"), "n", "d", "e", F.expr(time).alias("log_time"), F.expr(space).alias("log_space"))
        out = one if out is None else out.unionAll(one)
    return out


@dataclass(frozen=True)
class Choice:
    method: str
    reasons: tuple[str, ...]

    def explain(self) -> str:
        return f"{self.method}: " + "; ".join(self.reasons)


def choose(queries: int, points: int, d: int, eps: float, p: float = 2.0, budget: float = 1e12, storage: float = 1e11) -> Choice:
    """exact while the scan is affordable; a grid if its cells fit the storage and the slack is below 1; else hashing."""
    work = float(queries) * points * d
    if work <= budget:
        return Choice("exact", (f"{work:.3g} coordinate differences are within the budget",))
    cells = points * cells_bound(d, eps, p) if eps < 1 and d <= 32 else math.inf
    if cells <= storage:
        side = "points" if queries > points / 8 else "queries"
        return Choice("grid", (f"{cells:.3g} cells fit the storage", f"cells are enumerated around {side}"))
    if not 1 <= p <= 2:
        return Choice("exact", ("no hash family for this norm", f"{work:.3g} coordinate differences are over the budget: sample the queries"))
    tables = max(1, min(16, int(storage / max(1, points))))
    capacity = max(1.0, points / max(1.0, tables ** (1 + eps)))
    return Choice("hash", (f"a grid would need {cells:.3g} cells", f"{tables} tables fit the storage", f"then buckets hold about {capacity:.3g} points"))
