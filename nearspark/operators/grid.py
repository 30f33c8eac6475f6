"""Ball location with a uniform grid: cells of diameter eps * r; a query looks up one cell and is never wrong.

If a ball meets the query's cell, its centre is at most (1 + eps) r away; and a centre within r has a ball that meets it.
"""

from __future__ import annotations

import itertools
import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import Metric, l
from ..functions.params import grid_side

#: Offsets beyond so many are not enumerated: the planner turns to another method.
MOST_OFFSETS = 20_000


def offsets(d: int, eps: float, p: float) -> list[tuple[int, ...]]:
    """Cells, relative to the centre's own, that a unit ball may meet wherever in its cell the centre is."""
    side = grid_side(p, d, eps, 1.0)
    reach = math.floor(1 / side) + 1
    if (2 * reach + 1) ** d > 50 * MOST_OFFSETS:
        raise ValueError("too many cells for each ball in so many dimensions")
    norm = (lambda g: max(g)) if p == math.inf else (lambda g: sum(x**p for x in g) ** (1 / p))
    out = [o for o in itertools.product(range(-reach, reach + 1), repeat=d) if norm([max(0, abs(x) - 1) * side for x in o]) <= 1 + 1e-12]
    if len(out) > MOST_OFFSETS:
        raise ValueError("too many cells for each ball in so many dimensions")
    return out


def cell(v: Column, side: float, d: int) -> list[Column]:
    return [F.floor(v[i] / side).cast("long").alias(f"c{i}") for i in range(d)]


def balls_to_cells(centres: DataFrame, d: int, r: float, eps: float, p: float = 2.0) -> DataFrame:
    """(c0.., id): every cell that meets the closed ball of radius r around a centre."""
    side = grid_side(p, d, eps, r)
    steps = F.array(*[F.array(*map(F.lit, o)) for o in offsets(d, eps, p)])
    rows = centres.select("id", "v", *cell(F.col("v"), side, d)).select("id", "v", *[f"c{i}" for i in range(d)], F.explode(steps).alias("o"))
    rows = rows.select("id", "v", *[(F.col(f"c{i}") + F.col("o")[i]).alias(f"c{i}") for i in range(d)])
    gaps = [F.greatest(F.col(f"c{i}") * side - F.col("v")[i], F.lit(0.0), F.col("v")[i] - (F.col(f"c{i}") + 1) * side) for i in range(d)]
    if p == math.inf:
        meets = (F.greatest(*gaps) if d > 1 else gaps[0]) <= r
    else:
        meets = sum((F.pow(g, F.lit(float(p))) for g in gaps[1:]), F.pow(gaps[0], F.lit(float(p)))) <= r**p
    return rows.where(meets).select(*[f"c{i}" for i in range(d)], "id")


def dictionary(cells: DataFrame, d: int) -> DataFrame:
    """One ball for each cell is enough; the smallest and the largest id are kept, so that a query can leave itself out."""
    return cells.groupBy(*[f"c{i}" for i in range(d)]).agg(F.min("id").alias("id"), F.max("id").alias("other"))


def ball_log(changes: DataFrame, d: int, r: float, eps: float, p: float = 2.0) -> DataFrame:
    """(c0.., id, op, version) of inserts and deletes of balls (id, v, op, version): an operation touches all cells of its ball."""
    out = None
    for kind in ("insert", "delete"):
        rows = changes.where(F.col("op") == kind)
        cells = balls_to_cells(rows.withColumn("id", F.struct("id", "version")), d, r, eps, p)
        one = cells.select(*[f"c{i}" for i in range(d)], F.col("id.id").alias("id"), F.lit(kind).alias("op"), F.col("id.version").alias("version"))
        out = one if out is None else out.unionAll(one)
    return out


def apply_delta(log: DataFrame, keys: list[str]) -> DataFrame:
    """(keys.., id) that are alive after all rows of the log: of each entry the latest version wins, deletes are tombstones."""
    last = log.groupBy(*keys, "id").agg(F.max_by("op", "version").alias("op"))
    return last.where("op = 'insert'").drop("op")


def locate(queries: DataFrame, cells: DataFrame, points: DataFrame, d: int, r: float, eps: float, p: float = 2.0) -> DataFrame:
    """(qid, hit, id, dist): one probe for each query; no distance is needed for the answer, it is reported."""
    side = grid_side(p, d, eps, r)
    names = [f"c{i}" for i in range(d)]
    asked = queries.select("qid", "qv", *cell(F.col("qv"), side, d))
    found = asked.join(dictionary(cells, d), names, "left")
    found = found.withColumn("id", F.when(F.col("id") != F.col("qid"), F.col("id")).otherwise(F.when(F.col("other") != F.col("qid"), F.col("other"))))
    metric: Metric = l(p)
    dist = metric.column(F.col("v"), F.col("qv"), d)
    return found.select("qid", "qv", "id").join(points.select("id", "v"), "id", "left").select("qid", F.col("id").isNotNull().alias("hit"), "id", dist.alias("dist"))


def locate_query_side(queries: DataFrame, centres: DataFrame, d: int, r: float, eps: float, p: float = 2.0) -> DataFrame:
    """The dual: every centre is stored once, in its cell, and the cells around a query are looked up. Best for few queries."""
    side = grid_side(p, d, eps, r)
    names = [f"c{i}" for i in range(d)]
    asked = balls_to_cells(queries.select(F.col("qid").alias("id"), F.col("qv").alias("v")), d, r, eps, p).withColumnRenamed("id", "qid")
    stored = centres.select("id", *cell(F.col("v"), side, d)).groupBy(*names).agg(F.min("id").alias("id"), F.max("id").alias("other"))
    found = asked.join(stored, names).withColumn("id", F.when(F.col("id") != F.col("qid"), F.col("id")).otherwise(F.when(F.col("other") != F.col("qid"), F.col("other"))))
    best = found.where("id IS NOT NULL").groupBy("qid").agg(F.min("id").alias("id"))
    return queries.select("qid").join(best, "qid", "left").select("qid", F.col("id").isNotNull().alias("hit"), "id")
