"""From ball location to nearest neighbours: a geometric ladder of radii, searched in one pass or by halving."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import bit_keys
from ..functions.metrics import Metric
from ..functions.params import rungs
from . import exact, grid
from .index import Buckets, IndexSpec, as_points, build, streams

#: Up to so many rungs all are probed in one pass.
ONE_PASS = 40


@dataclass(frozen=True)
class Ladder:
    """Rungs r0 (1 + eps)^i, each with a signature index of its own (k by rung), or with a grid."""

    r0: float
    eps: float
    count: int
    specs: tuple[IndexSpec, ...] = ()

    def radius(self, i: int) -> float:
        return self.r0 * (1 + self.eps) ** i


def plan(r0: float, top: float, eps: float, spec: IndexSpec | None = None, ks: list[int] | None = None) -> Ladder:
    n = rungs(r0, top, eps)
    specs = tuple(replace(spec, k=ks[min(i, len(ks) - 1)], seed=spec.seed + i) for i in range(n)) if spec else ()
    return Ladder(r0, eps, n, specs)


def _entries(rows: DataFrame, ladder: Ladder, signs: bool) -> DataFrame:
    """(level, tbl, key, id) of all rungs."""
    out = None
    for i, spec in enumerate(ladder.specs):
        one = (spec.signatures(rows) if signs else build(rows, spec)).select(F.lit(i).alias("level"), "tbl", "key", "id")
        out = one if out is None else out.unionAll(one)
    return out


def search(queries: DataFrame, points: DataFrame, ladder: Ladder, metric: Metric, dim: int, mode: str | None = None) -> DataFrame:
    """(qid, hit, id, dist, level): the point that the smallest successful rung gives.

    A rung is successful if it holds a candidate inside its radius times (1 + eps).
    """
    if all(streams(spec, metric, None) for spec in ladder.specs):

        def verified(mid):
            return _met(queries, points, ladder, metric, mid)
    else:
        index, asked = _entries(points, ladder, False), _entries(as_points(queries), ladder, True).withColumnRenamed("id", "qid")

        def verified(mid):
            return _verified(asked if mid is None else asked.join(mid, ["qid", "level"]), index, queries, points, ladder, metric, dim)

    if (mode or ("onepass" if ladder.count <= ONE_PASS else "binary")) == "onepass":
        found = verified(None)
        best = found.groupBy("qid").agg(F.min(F.struct("level", "dist", "id")).alias("b"))
        return queries.select("qid").join(best, "qid", "left").select("qid", F.col("b").isNotNull().alias("hit"), F.col("b.id").alias("id"), F.col("b.dist").alias("dist"), F.col("b.level").alias("level"))
    state = queries.select("qid", F.lit(0).alias("lo"), F.lit(ladder.count).alias("hi"), F.lit(None).cast("struct<level:int,dist:double,id:bigint>").alias("b"))
    for _ in range(ladder.count.bit_length()):
        mid = state.where("lo < hi").select("qid", F.floor((F.col("lo") + F.col("hi")) / 2).cast("int").alias("level"))
        found = verified(mid).groupBy("qid").agg(F.min(F.struct("level", "dist", "id")).alias("n"))
        middle = F.floor((F.col("lo") + F.col("hi")) / 2).cast("int")
        done = F.col("lo") >= F.col("hi")
        state = state.join(found, "qid", "left").select(
            "qid",
            F.when(done | F.col("n").isNotNull(), F.col("lo")).otherwise(middle + 1).alias("lo"),
            F.when(done | F.col("n").isNull(), F.col("hi")).otherwise(middle).alias("hi"),
            F.coalesce("n", "b").alias("b"),
        )
        state = state.checkpoint()
    return state.select("qid", F.col("b").isNotNull().alias("hit"), F.col("b.id").alias("id"), F.col("b.dist").alias("dist"), F.col("b.level").alias("level"))


def _met(queries: DataFrame, points: DataFrame, ladder: Ladder, metric: Metric, asked: DataFrame | None) -> DataFrame:
    """(qid, level, dist, id): of every batch of points the best candidate on the smallest rung that holds one within its reach, of
    all rungs, or of the one that a query asks for (qid, level). Buckets are met inside the kernel, so no pair is moved."""
    import numpy as np
    import pandas as pd

    keys, held = [bit_keys(spec.draw) for spec in ladder.specs], [None, None]
    reach = [ladder.r0 * (1 + ladder.eps) ** (i + 1) for i in range(ladder.count)]
    rows = queries.withColumn("level", F.lit(-1)) if asked is None else queries.join(asked, "qid")
    kind = dict(queries.dtypes)["qv"]
    rows = rows.select("qid", F.concat("qv", F.array("level").cast(kind)).alias("qv"))

    def kernel(qids, qs, ids, vs):
        levels, qs = qs[:, -1].astype(int), qs[:, :-1]
        if held[0] is not qids:
            held[:] = qids, [list(k(qs)) for k in keys]
        found = {i: Buckets(keys[i](vs), held[1][i]) for i in (range(len(keys)) if (levels < 0).any() else set(levels.tolist()))}
        met, out = np.zeros(len(ids), bool), []
        for i, (qid, dist) in enumerate(zip(qids, exact.scan(qs, vs, metric.p), strict=True)):
            for level in range(ladder.count) if levels[i] < 0 else (levels[i],):
                near = (dist <= reach[level]) & (ids != qid)
                if not near.any():
                    continue
                met.fill(False)
                for _, at in found[level].places(i):
                    met[at] = True
                at = np.flatnonzero(met & near)
                if len(at):
                    at = at[exact.smallest(dist[at], ids[at], 1)[0]]
                    out.append((qid, level, float(dist[at]), ids[at]))
                    break
        return pd.DataFrame(out, columns=["qid", "level", "dist", "id"])

    return exact.fold(rows, points, kernel, "qid long, level int, dist double, id long")


def _verified(asked: DataFrame, index: DataFrame, queries: DataFrame, points: DataFrame, ladder: Ladder, metric: Metric, dim: int) -> DataFrame:
    pairs = asked.join(index, ["level", "tbl", "key"]).where("qid <> id").select("qid", "id", "level").distinct()
    dist = pairs.join(points.select("id", "v"), "id").join(queries.select("qid", "qv"), "qid").select("qid", "id", "level", metric.column(F.col("v"), F.col("qv"), dim).alias("dist"))
    return dist.where(F.col("dist") <= F.lit(ladder.r0) * F.pow(F.lit(1 + ladder.eps), F.col("level") + 1))


def grid_search(queries: DataFrame, points: DataFrame, ladder: Ladder, d: int, eps_ball: float, p: float = 2.0) -> DataFrame:
    """The ladder over grids: (qid, hit, id, dist, level); the answer is within (1 + eps)(1 + eps_ball) of the nearest."""
    out = None
    for i in range(ladder.count):
        r = ladder.radius(i)
        one = grid.locate(queries, grid.balls_to_cells(points, d, r, eps_ball, p), points, d, r, eps_ball, p).where("hit").withColumn("level", F.lit(i))
        out = one if out is None else out.unionAll(one)
    best = out.groupBy("qid").agg(F.min(F.struct("level", "dist", "id")).alias("b"))
    return queries.select("qid").join(best, "qid", "left").select("qid", F.col("b").isNotNull().alias("hit"), F.col("b.id").alias("id"), F.col("b.dist").alias("dist"), F.col("b.level").alias("level"))
