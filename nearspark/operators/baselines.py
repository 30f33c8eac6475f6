"""Classic partitionings as exact competitors: k-d splits, sorted tiles, spheres within boxes, curves, pivots, bit blocks.

All leaf structures share one search: leaves with their bounds make a table of bounded size; each query scans its most
promising leaf, which gives an upper bound, and then just the leaves whose lower bound is below it. Leaves are blocks, so
the number of leaves read is the number of block accesses.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import Metric
from .exact import distances, fold, pieces, scan, whole

#: Leaves at most; a leaf then holds more points, so that the table of leaves stays small on any input.
MOST_LEAVES = 16_384


def _sample(points: DataFrame, rows: int) -> np.ndarray:
    """At most `rows` points, those with the smallest hash of the id."""
    got = points.select("v", F.xxhash64("id").alias("h")).orderBy("h").limit(rows).collect()
    return np.array([r.v for r in got], float)


def _leaves(n: int, leaf: int) -> int:
    return max(1, min(MOST_LEAVES, -(-n // leaf)))


def _assign(points: DataFrame, name) -> DataFrame:
    def run(batches):
        for pdf in batches:
            if len(pdf):
                yield pdf.assign(leaf=name(np.stack(pdf["v"].to_numpy()).astype(float)))

    kind = dict(points.dtypes)["v"]
    return points.select("id", "v").mapInPandas(run, f"id long, v {kind}, leaf int")


def kd_leaves(points: DataFrame, leaf: int = 64, sample: int = 20_000) -> DataFrame:
    """(id, v, leaf) by median splits, on the widest coordinate of each part of a sample."""
    rows = _sample(points, sample)
    depth = max(0, math.ceil(math.log2(_leaves(points.count(), leaf))))
    splits: dict[int, tuple[int, float]] = {}
    todo = [(1, rows, 0)]
    while todo:
        node, part, level = todo.pop()
        if level == depth or len(part) < 2:
            continue
        c = int(np.argmax(part.max(axis=0) - part.min(axis=0)))
        at = float(np.median(part[:, c]))
        splits[node] = (c, at)
        todo += [(2 * node, part[part[:, c] <= at], level + 1), (2 * node + 1, part[part[:, c] > at], level + 1)]
    coord = np.zeros(1 << (depth + 1), np.int64)
    level_at = np.full(1 << (depth + 1), np.inf)
    for node, (c, at) in splits.items():
        coord[node], level_at[node] = c, at

    def name(v: np.ndarray) -> np.ndarray:
        node = np.ones(len(v), np.int64)
        for _ in range(depth):
            node = 2 * node + (v[np.arange(len(v)), coord[node]] > level_at[node])
        return node.astype(np.int32)

    return _assign(points, name)


def tile_leaves(points: DataFrame, leaf: int = 64, dims: int = 4, sample: int = 20_000) -> DataFrame:
    """Sort-tile packing: equal slabs along the widest coordinates, one after the other."""
    rows = _sample(points, sample)
    count = _leaves(points.count(), leaf)
    used = np.argsort(-(rows.max(axis=0) - rows.min(axis=0)), kind="stable")[: min(dims, rows.shape[1])] if len(rows) else np.zeros(0, int)
    slabs = max(1, round(count ** (1 / max(1, len(used)))))
    cuts: dict[tuple, np.ndarray] = {}

    def split(part: np.ndarray, key: tuple) -> None:
        if len(key) < len(used):
            own = np.quantile(part[:, used[len(key)]], np.arange(1, slabs) / slabs) if len(part) else np.zeros(slabs - 1)
            cuts[key] = own
            where = np.searchsorted(own, part[:, used[len(key)]], side="right") if len(part) else np.zeros(0, int)
            for s in range(slabs):
                split(part[where == s], (*key, s))

    split(rows, ())

    def name(v: np.ndarray) -> np.ndarray:
        out = np.zeros(len(v), np.int64)
        keys = [()] * len(v)
        for c in used:
            for i, key in enumerate(keys):
                s = int(np.searchsorted(cuts[key], v[i, c], side="right"))
                keys[i] = (*key, s)
                out[i] = out[i] * slabs + s
        return out.astype(np.int32)

    return _assign(points, name)


def leaf_table(assigned: DataFrame, dim: int) -> DataFrame:
    """leaf, n, low, high, centre, radius: box, and sphere around the mean."""
    low = F.array(*[F.min(F.col("v")[i]).cast("double") for i in range(dim)])
    high = F.array(*[F.max(F.col("v")[i]).cast("double") for i in range(dim)])
    mean = F.array(*[F.avg(F.col("v")[i]) for i in range(dim)])
    boxes = assigned.groupBy("leaf").agg(F.count(F.lit(1)).alias("n"), low.alias("low"), high.alias("high"), mean.alias("centre"))
    from ..functions.metrics import lp

    far = assigned.join(boxes.select("leaf", "centre"), "leaf").groupBy("leaf").agg(F.max(lp(F.col("v"), F.col("centre"), 2, dim)).alias("radius"))
    return boxes.join(far, "leaf")


def lower_bounds(q: np.ndarray, low: np.ndarray, high: np.ndarray, centre: np.ndarray, radius: np.ndarray, shape: str) -> np.ndarray:
    gap = np.maximum(np.maximum(low - q, q - high), 0)
    box = np.sqrt((gap * gap).sum(axis=1))
    if shape == "box":
        return box
    ball = np.maximum(0, np.sqrt(((centre - q) ** 2).sum(axis=1)) - radius)
    return ball if shape == "sphere" else np.maximum(box, ball)


def leaf_search(queries: DataFrame, assigned: DataFrame, dim: int, shape: str = "box") -> DataFrame:
    """(qid, id, dist, blocks): the exact nearest neighbour in l_2 and the number of leaves read."""
    table = leaf_table(assigned, dim).orderBy("leaf").collect()  # MOST_LEAVES rows at most
    leaf = np.array([r.leaf for r in table], np.int32)
    low, high, centre = (np.array([r[c] for r in table], float) for c in ("low", "high", "centre"))
    radius = np.array([r.radius for r in table], float)
    bound = lambda q: lower_bounds(q, low, high, centre, radius, shape)

    def first(batches):
        for pdf in batches:
            if len(pdf):
                yield pdf.assign(leaf=[int(leaf[np.argmin(bound(np.asarray(q, float)))]) for q in pdf["qv"]])

    def rest(batches):
        for pdf in batches:
            out = []
            for qid, qv, best in pdf[["qid", "qv", "dist"]].itertuples(index=False):
                lb = bound(np.asarray(qv, float))
                at = np.flatnonzero(lb < (np.inf if best is None or np.isnan(best) else best))
                out.append(pd.DataFrame({"qid": qid, "qv": [qv] * len(at), "leaf": leaf[at]}))
            if out:
                yield pd.concat(out)

    from ..functions.metrics import lp

    kind = dict(queries.dtypes)["qv"]
    scan = lambda asked: asked.join(assigned, "leaf").where("qid <> id").select("qid", "leaf", "id", lp(F.col("v"), F.col("qv"), 2, dim).alias("dist"))
    start = queries.select("qid", "qv").mapInPandas(first, f"qid long, qv {kind}, leaf int")
    upper = scan(start).groupBy("qid").agg(F.min("dist").alias("dist"))
    left = queries.select("qid", "qv").join(upper, "qid", "left").select("qid", "qv", "dist").mapInPandas(rest, f"qid long, qv {kind}, leaf int")
    asked = left.unionAll(start.select("qid", "qv", "leaf")).dropDuplicates(["qid", "leaf"])
    counts = asked.groupBy("qid").agg(F.count(F.lit(1)).alias("blocks"))
    best = scan(asked).groupBy("qid").agg(F.min(F.struct("dist", "id")).alias("b"))
    return counts.join(best, "qid", "left").select("qid", F.col("b.id").alias("id"), F.col("b.dist").alias("dist"), "blocks")


def curve_search(queries: DataFrame, points: DataFrame, low: float, high: float, dims: int, shifts: int = 4, near: int = 8, seed: int = 5, bits: int = 8) -> DataFrame:
    """(qid, id, dist): of the `near` neighbours on each side along interleaved-bit curves, for several random shifts. A heuristic:
    neighbours across the border of two ranges are missed."""
    shift = np.random.default_rng(seed).uniform(0, high - low, (shifts, dims))
    shift[0] = 0

    def run(batches):
        for pdf in batches:
            if len(pdf):
                v = np.stack(pdf["v"].to_numpy()).astype(float)[:, :dims]
                for s in range(shifts):
                    cell = np.clip((v - low + shift[s]) / (2 * (high - low)) * (1 << bits), 0, (1 << bits) - 1).astype(np.int64)
                    digits = (cell[:, :, None] >> np.arange(bits - 1, -1, -1)) & 1
                    key = ["".join(map(str, row)) for row in digits.transpose(0, 2, 1).reshape(len(v), -1)]
                    yield pdf.assign(shift=s, key=key)

    kind = dict(points.dtypes)["v"]
    both = points.select("id", "v", F.lit(False).alias("asked")).unionAll(queries.select(F.col("qid").alias("id"), F.col("qv").alias("v"), F.lit(True).alias("asked")))
    keyed = both.mapInPandas(run, f"id long, v {kind}, asked boolean, shift int, key string")
    ordered = keyed.repartitionByRange("shift", "key").sortWithinPartitions("shift", "key", "id")

    def pick(batches):
        pdf = pd.concat([b for b in batches] or [pd.DataFrame({"id": [], "v": [], "asked": [], "shift": []})])
        ids, asked, part = pdf["id"].to_numpy(), pdf["asked"].to_numpy(bool), pdf["shift"].to_numpy()
        real = np.flatnonzero(~asked)
        if not len(real) or not asked.any():
            return
        rows = np.stack(pdf["v"].to_numpy()).astype(float)
        out = []
        for i in np.flatnonzero(asked).tolist():
            at = np.searchsorted(real, i)
            near_by = real[max(0, at - near) : at + near]
            near_by = near_by[(part[near_by] == part[i]) & (ids[near_by] != ids[i])]
            dist = distances(rows[near_by], rows[i], 2)
            out.append(pd.DataFrame({"qid": ids[i], "id": ids[near_by], "dist": dist}))
        yield pd.concat(out)

    found = ordered.mapInPandas(pick, "qid long, id long, dist double")
    best = found.groupBy("qid").agg(F.min(F.struct("dist", "id")).alias("b"))
    return queries.select("qid").join(best, "qid", "left").select("qid", F.col("b.id").alias("id"), F.col("b.dist").alias("dist"))


def pivot_within(queries: DataFrame, points: DataFrame, r: float, metric: Metric, dim: int, pivots: int = 8) -> tuple[DataFrame, DataFrame]:
    """(answers (qid, id, dist), candidates per query): points within r; the triangle inequality at each pivot prunes, the
    first pivot's by an order of its distances. Distances of small whole numbers are summed in bytes, which costs less than to look
    at the other pivots, so answers ask only the first there. Only answers leave the kernel."""
    chosen = np.array([r.v for r in points.select("v", F.xxhash64("id").alias("h"), "id").orderBy("h", "id").limit(pivots).collect()], float)
    held = [None, None]

    slack = r * (1 + 1e-12) + 1e-12

    def ranges(qids, qs, vs):
        """(order of a batch by the first pivot's distance, distances to all pivots in it, first and end of each query's range there)."""
        if held[0] is not qids:
            held[:] = qids, np.array([distances(qs, c, metric.p) for c in chosen])
        far = np.array([distances(vs, c, metric.p) for c in chosen])
        order = np.argsort(far[0], kind="stable")
        far = np.ascontiguousarray(far[:, order])
        return order, far, np.searchsorted(far[0], held[1][0] - slack, "left"), np.searchsorted(far[0], held[1][0] + slack, "right")

    def candidates(qids, qs, ids, vs):
        """(qid, places) of the points of a batch that no pivot rules out: a range in order of the first pivot's distance, then the others."""
        order, far, low, high = ranges(qids, qs, vs)
        for i, qid in enumerate(qids):
            at = order[low[i] : high[i]][(np.abs(far[1:, low[i] : high[i]] - held[1][1:, i, None]) <= slack).all(axis=0)]
            yield i, qid, at[ids[at] != qid]

    def answers(qids, qs, ids, vs):
        def in_range():
            order, _, low, high = ranges(qids, qs, vs)
            own = ids[order]
            for qid, a, b, dist in zip(qids, low, high, scan(qs, vs[order], metric.p, (low, high)), strict=True):
                at = np.flatnonzero(dist <= r)
                at = at[own[a:b][at] != qid]
                yield qid, own[a:b][at], dist[at].astype(float)

        def rows():
            for i, qid, at in candidates(qids, qs, ids, vs):
                if len(at):
                    dist = next(scan(qs[[i]], vs[at], metric.p)).astype(float)
                    yield qid, ids[at][dist <= r], dist[dist <= r]

        return pieces(in_range() if metric.p == 1 and whole(qs, 2**15) and whole(vs, 2**15) else rows())

    def counts(qids, qs, ids, vs):
        return pd.DataFrame([(qid, len(at)) for _, qid, at in candidates(qids, qs, ids, vs)], columns=["qid", "n"])

    if not len(chosen):
        return points.sparkSession.createDataFrame([], "qid long, id long, dist double"), points.sparkSession.createDataFrame([], "qid long, candidates long")
    counted = fold(queries, points, counts, "qid long, n long").groupBy("qid").agg(F.sum("n").alias("candidates"))
    return fold(queries, points, answers, "qid long, id long, dist double"), counted.where("candidates > 0")


def hamming_within(queries: DataFrame, codes: DataFrame, bits: int, r: int) -> DataFrame:
    """(qid, id, dist) of codes (id, code: 0/1 array as bigint) within Hamming distance r < bits: of r + 1 blocks of bits one agrees."""
    edges = [i * bits // (r + 1) for i in range(r + 2)]
    parts = lambda c: F.array(*[F.struct(F.lit(i).alias("blk"), F.shiftright(c, a).bitwiseAND(F.lit((1 << (b - a)) - 1)).alias("bits")) for i, (a, b) in enumerate(zip(edges, edges[1:], strict=False))])
    left = queries.select("qid", "qcode", F.explode(parts(F.col("qcode"))).alias("p")).select("qid", "qcode", "p.*")
    right = codes.select("id", "code", F.explode(parts(F.col("code"))).alias("p")).select("id", "code", "p.*")
    pairs = left.join(right, ["blk", "bits"]).where("qid <> id").select("qid", "id", F.bit_count(F.col("code").bitwiseXOR(F.col("qcode"))).cast("long").alias("dist")).distinct()
    return pairs.where(F.col("dist") <= r)


def sign_codes(points: DataFrame, bits: int = 62) -> DataFrame:
    """(id, code): the signs of the first `bits` coordinates."""
    parts = [F.when(F.col("v")[i] >= 0, F.lit(1 << i)).otherwise(F.lit(0)).cast("long") for i in range(bits)]
    while len(parts) > 1:
        parts = [parts[i] + parts[i + 1] if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
    return points.select("id", parts[0].alias("code"))


