"""Closest pairs, components, agglomeration and greedy matching."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import Metric, l
from . import exact, grid


def collapse(points: DataFrame) -> DataFrame:
    """Equal points once: (id smallest, v, n)."""
    return points.groupBy("v").agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("n")).select("id", "v", "n")


def closest_by_ladder(points: DataFrame, radii: list[float], d: int, metric: Metric) -> DataFrame:
    """(level, a, b, dist): at the finest rung where two distinct points share a cell of side r, the verified closest of the
    pairs (smallest id, largest id) of its cells. One aggregation for all rungs; no pairs within a cell are listed. A point is
    in its own cell only, so close pairs across a border are missed, and pairs that share no cell at the last radius give no
    row; closest_by_balls has neither limit."""
    keys = F.array(*[F.struct(F.lit(i).alias("level"), F.concat_ws(",", *[F.floor(F.col("v")[j] / r).cast("string") for j in range(d)]).alias("cell")) for i, r in enumerate(radii)])
    spread = points.select("id", "v", F.explode(keys).alias("k")).select("id", "v", "k.level", "k.cell")
    ends = spread.groupBy("level", "cell").agg(F.min(F.struct("id", "v")).alias("x"), F.max(F.struct("id", "v")).alias("y")).where("x.id < y.id")
    pairs = ends.select("level", F.col("x.id").alias("a"), F.col("y.id").alias("b"), metric.column(F.col("x.v"), F.col("y.v"), d).alias("dist"))
    return pairs.groupBy().agg(F.min(F.struct("level", "dist", "a", "b")).alias("m")).where("m IS NOT NULL").select("m.level", "m.a", "m.b", "m.dist")


def closest_by_balls(points: DataFrame, d: int, p: float = 2.0, start: float = 1.0, eps: float = 2.0) -> DataFrame:
    """(r, a, b, dist): the closest pair of distinct points up to a factor of 2 + eps, or no row for fewer than two.

    Every ball of radius r lies in all cells it meets. Rungs are doubled or halved from `start` until r is the smallest at which
    a cell holds two points: these are at most (2 + eps) r apart, and any pair within 2 r would share the cell of its middle.
    """
    own = collapse(points).select("id", "v").checkpoint()
    schema = "r double, a long, b long, dist double"
    if own.limit(2).count() < 2:
        return points.sparkSession.createDataFrame([], schema)
    metric = l(p)

    def rung(r: float):
        cells = grid.balls_to_cells(own, d, r, eps, p).groupBy(*[f"c{i}" for i in range(d)]).agg(F.min("id").alias("a"), F.max("id").alias("b"))
        ends = cells.where("a < b").select("a", "b").distinct().join(own.select(F.col("id").alias("a"), F.col("v").alias("va")), "a").join(own.select(F.col("id").alias("b"), F.col("v").alias("vb")), "b")
        return ends.select(metric.column(F.col("va"), F.col("vb"), d).alias("dist"), "a", "b").orderBy("dist", "a", "b").first()

    r, got = start, rung(start)
    if got:
        while below := rung(r / 2):
            r, got = r / 2, below
    while not got:
        r *= 2
        got = rung(r)
    return points.sparkSession.createDataFrame([(float(r), got.a, got.b, float(got.dist))], schema)


def rung_log(changes: DataFrame, radii: list[float], d: int, eps: float, p: float = 2.0) -> DataFrame:
    """(level, c0.., id, op, version) of inserts and deletes on all rungs: the dynamic form of closest_by_balls."""
    out = None
    for i, r in enumerate(radii):
        one = grid.ball_log(changes, d, r, eps, p).select(F.lit(i).alias("level"), "*")
        out = one if out is None else out.unionAll(one)
    return out


def closest_now(log: DataFrame, alive: DataFrame, d: int, p: float = 2.0) -> DataFrame:
    """(level, a, b, dist): one answer over all cells and rungs of the log: at the smallest rung at which a cell meets two balls,
    the closest of the pairs (smallest id, largest id) of its cells. They are at most (2 + eps) of its radius apart."""
    keys = ["level", *[f"c{i}" for i in range(d)]]
    ends = grid.apply_delta(log, keys).groupBy(*keys).agg(F.min("id").alias("a"), F.max("id").alias("b")).where("a < b").select("level", "a", "b").distinct()
    both = ends.join(alive.select(F.col("id").alias("a"), F.col("v").alias("va")), "a").join(alive.select(F.col("id").alias("b"), F.col("v").alias("vb")), "b")
    dist = both.select("level", l(p).column(F.col("va"), F.col("vb"), d).alias("dist"), "a", "b")
    return dist.groupBy().agg(F.min(F.struct("level", "dist", "a", "b")).alias("m")).where("m IS NOT NULL").select("m.level", "m.a", "m.b", "m.dist")


def components(edges: DataFrame) -> DataFrame:
    """(id, cluster): the smallest id that edges (a, b) lead to, of every id in them.

    Each node keeps its smallest neighbour and hands the others to it, until all have one smaller neighbour; then paths
    are halved. Both loops end after a number of rounds that grows with the logarithm for usual graphs.
    """
    now = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct().checkpoint()
    while now.groupBy("a").count().where("count > 1").limit(1).count():
        least = now.groupBy("a").agg(F.min("b").alias("m"))
        pair = lambda x, y: F.struct(F.greatest(x, y).alias("a"), F.least(x, y).alias("b"))
        now = now.join(least, "a").select(F.explode(F.array(pair("a", "m"), pair("b", "m"))).alias("e")).select("e.*").where("a <> b").distinct().checkpoint()
    while True:
        jumped = now.join(now.select(F.col("a").alias("b"), F.col("b").alias("top")), "b", "left")
        if not jumped.where("top IS NOT NULL").limit(1).count():
            break
        now = jumped.select("a", F.coalesce("top", "b").alias("b")).checkpoint()
    roots = now.select("b").distinct().select(F.col("b").alias("id"), F.col("b").alias("cluster"))
    return now.select(F.col("a").alias("id"), F.col("b").alias("cluster")).unionAll(roots)


def clusters(ids: DataFrame, edges: DataFrame) -> DataFrame:
    """(id, cluster) of all ids, alone where no edge is."""
    return ids.join(components(edges), "id", "left").select("id", F.coalesce("cluster", "id").alias("cluster"))


def _mutual(pairs: DataFrame) -> DataFrame:
    """Pairs that are the nearest of both ends: (a, b, dist). The closest pair of all is always among them; ties are broken
    by a hash, so that about as many rounds are needed as the logarithm of the number of points."""
    pair = F.struct(F.round("dist", 9).alias("near"), F.xxhash64("a", "b").alias("h"), "a", "b", "dist")
    ends = pairs.select(F.explode(F.array(F.struct(F.col("a").alias("x"), pair.alias("p")), F.struct(F.col("b").alias("x"), pair.alias("p")))).alias("e")).select("e.*")
    best = ends.groupBy("x").agg(F.min("p").alias("p"))
    return best.groupBy("p").agg(F.count(F.lit(1)).alias("n")).where("n = 2").select("p.a", "p.b", "p.dist")


def greedy_match(points: DataFrame, r: float, d: int, metric: Metric) -> DataFrame:
    """(a, b, dist, round): the greedy matching by distance of pairs within r; all pairs that are nearest for both ends are taken at once."""
    import itertools

    pairs, out = exact.within_pairs(points, r, metric, d).checkpoint(), None
    for turn in itertools.count():  # the closest pair left goes in every round
        got = _mutual(pairs).withColumn("round", F.lit(turn)).checkpoint()
        if not got.limit(1).count():
            break
        out = got if out is None else out.unionAll(got)
        used = got.select(F.explode(F.array("a", "b")).alias("x"))
        pairs = pairs.join(used, pairs["a"] == used["x"], "left_anti").join(used, pairs["b"] == used["x"], "left_anti").checkpoint()
    return out if out is not None else pairs.withColumn("round", F.lit(0))


def _pair_hash(a, b):
    """Spark's xxhash64(a, b) of two columns of longs."""
    import numpy as np

    p1, p2, p3, p4, p5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
    turn = lambda x, n: (x << np.uint64(n)) | (x >> np.uint64(64 - n))
    h = np.full(len(a), 42, np.uint64)
    for x in (a, b):
        h = h + p5 + np.uint64(8)
        h = turn(h ^ (turn(np.asarray(x, np.int64).view(np.uint64) * p2, 31) * p1), 27) * p1 + p4
        h = (h ^ (h >> np.uint64(33))) * p2
        h = (h ^ (h >> np.uint64(29))) * p3
        h ^= h >> np.uint64(32)
    return h.view(np.int64)


def _finish(metric: Metric, stop: float):
    """The rest of the merging of a few clusters, in one task: the same rounds, with the same ties, on a matrix of distances."""
    import numpy as np
    import pandas as pd

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("id")
        ids, v, n = pdf["id"].to_numpy(np.int64), np.stack(pdf["v"].to_numpy()), pdf["n"].to_numpy(float)
        to = {int(i): int(i) for i in ids}
        while len(ids) > 1:
            far = np.stack([exact.distances(v, x, metric.p) for x in v])
            np.fill_diagonal(far, np.inf)
            close = far.round(9)
            near = np.zeros(len(ids), np.int64)
            for i, low in enumerate(close.min(axis=1)):
                at = np.flatnonzero(close[i] == low)
                if len(at) > 1:
                    a, b = np.minimum(ids[i], ids[at]), np.maximum(ids[i], ids[at])
                    at = at[np.lexsort((b, a, _pair_hash(a, b)))]
                near[i] = at[0]
            first = np.flatnonzero((near[near] == np.arange(len(ids))) & (np.arange(len(ids)) < near) & (far.min(axis=1) <= stop))
            if not len(first):
                break
            for i in first.tolist():
                j = int(near[i])
                keep, gone = (i, j) if ids[i] < ids[j] else (j, i)
                v[keep] = (v[i] * n[i] + v[j] * n[j]) / (n[i] + n[j])
                n[keep] = n[i] + n[j]
                to[int(ids[gone])] = int(ids[keep])
                n[gone] = 0
            ids, v, n = ids[n > 0], v[n > 0], n[n > 0]
        for i in to:
            while to[to[i]] != to[i]:
                to[i] = to[to[i]]
        return pd.DataFrame({"b": list(to), "a": list(to.values())}, dtype="int64")

    return run


def agglomerate(points: DataFrame, stop: float, d: int, metric: Metric, local: int = 4000) -> DataFrame:
    """(id, cluster): hierarchical merging of the nearest clusters, by weighted centroids, while some are within `stop`.

    Each round merges all pairs of clusters that are each other's nearest; `local` clusters or fewer are merged to the end in
    one task. Equal points are one cluster from the start.
    """
    start = points.groupBy("v").agg(F.min("id").alias("rep"))
    member = points.join(start, "v").select("id", F.col("rep").alias("cluster"))
    now = points.groupBy("v").agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("n")).select("id", F.transform("v", lambda x: x.cast("double")).alias("v"), "n").checkpoint()
    while True:
        if now.count() <= local:
            last = now.groupBy(F.lit(0).alias("g")).applyInPandas(_finish(metric, stop), "b long, a long")
            return member.join(last.withColumnRenamed("b", "cluster"), "cluster").select("id", F.col("a").alias("cluster"))
        merge = _mutual(exact.within_pairs(now.select("id", "v"), stop, metric, d)).select("a", "b").checkpoint()
        if not merge.limit(1).count():
            break
        named = now.join(merge.select(F.col("b").alias("id"), "a"), "id", "left").withColumn("to", F.coalesce("a", "id"))
        mean = F.array(*[F.sum(F.col("v")[i] * F.col("n")) / F.sum("n") for i in range(d)])
        now = named.groupBy("to").agg(mean.alias("v"), F.sum("n").alias("n")).select(F.col("to").alias("id"), "v", "n").checkpoint()
        member = member.join(merge.select(F.col("b").alias("cluster"), "a"), "cluster", "left").select("id", F.coalesce("a", "cluster").alias("cluster")).checkpoint()
    return member
