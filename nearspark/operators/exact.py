"""Exact search: the baseline of everything and the judge of every approximation.

Queries are dealt to groups of at most BLOCK, points to lanes; a task takes the queries of a group and lets the points of a
lane stream by in Arrow batches, so its memory is bounded whatever the tables hold, and nothing passes the driver. Each batch
keeps its k best per query, or its sums, and only those are shuffled. Ties go to the smaller id; a query never meets its own id.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.metrics import Metric, l

BLOCK = 16_384

#: Rows whose distances to a query are summed at a time.
TILE = 4096


def distances(rows: np.ndarray, q: np.ndarray, p: float) -> np.ndarray:
    gap = np.abs(rows - q)
    if p == 1:
        return gap.sum(axis=1)
    if p == 2:
        return np.sqrt((gap * gap).sum(axis=1))
    if p == float("inf"):
        return gap.max(axis=1)
    return (gap**p).sum(axis=1) ** (1 / p)


def whole(x: np.ndarray, top: float) -> bool:
    """Are these whole numbers whose sums of `x.shape[1]` differences stay under `top`?"""
    return not x.size or bool(2 * x.shape[1] * np.abs(x).max() < top and (x == np.rint(x)).all())


def scan(qs: np.ndarray, vs: np.ndarray, p: float, spans: tuple[Iterable[int], Iterable[int]] | None = None) -> Iterator[np.ndarray]:
    """The distances of each query to all rows, or to those of its span (first, end), query by query; a caller may change them, until
    it asks for the next.

    Sums of small whole numbers are exact in any order: under l_1 they are taken coordinate by coordinate in 16 bits (for shares
    from what both have in common, in 8), under l_2 from products of whole blocks, which is many times faster.
    """
    low, high = ([0] * len(qs), [len(vs)] * len(qs)) if spans is None else spans
    if p == 1 and whole(qs, 2**15) and whole(vs, 2**15):
        sums = vs.sum(axis=1), qs.sum(axis=1)
        least = min(vs.min(initial=0), qs.min(initial=0)) >= 0 and max(sums[0].max(initial=0), sums[1].max(initial=0)) < 256
        kind = np.uint8 if least else np.int16  # shares: what two have in common fits a byte
        use = vs.any(axis=0) & qs.any(axis=0) if least else slice(None)  # elsewhere they have nothing in common
        tiles = [np.ascontiguousarray(vs[at : at + TILE, use].T, kind) for at in range(0, len(vs), TILE)]
        gap, out, common = [np.empty_like(t) for t in tiles], np.empty(len(vs), np.int16), np.empty(len(vs), np.uint8)
        have = sums[0].astype(np.int16)
        for q, own, a, b in zip(qs[:, use].astype(kind)[:, :, None], sums[1].astype(np.int16), low, high, strict=True):
            for at in range(a // TILE, -(-b // TILE)):  # whole tiles, as parts of them do not lie together
                tile, room, to = tiles[at], gap[at], (common if least else out)[TILE * at : TILE * (at + 1)]
                if least:
                    np.minimum(tile, q, out=room)
                    np.add.reduce(room, axis=0, dtype=np.uint8, out=to)
                else:
                    np.subtract(tile, q, out=room)
                    np.abs(room, out=room)
                    np.add.reduce(room, axis=0, dtype=np.int16, out=to)
            if least:
                np.add(have[a:b], own, out=out[a:b])
                out[a:b] -= common[a:b]
                out[a:b] -= common[a:b]
            yield out[a:b]
    elif p == 2 and whole(qs, 2**20) and whole(vs, 2**20):
        norm, held = (vs * vs).sum(axis=1), np.ascontiguousarray(vs.T)
        for at in range(0, len(qs), 32):
            part = qs[at : at + 32]
            square = part @ held
            square *= -2
            square += norm
            square += (part * part).sum(axis=1)[:, None]
            for row, a, b in zip(square, low[at : at + 32], high[at : at + 32], strict=True):
                yield np.sqrt(row[a:b])
    else:
        for q, a, b in zip(qs, low, high, strict=True):
            yield distances(vs[a:b], q, p)


def lanes(df: DataFrame) -> int:
    """Lanes that points are dealt to: they keep all tasks busy, and are no measure of what a task holds."""
    return 4 * df.sparkSession.sparkContext.defaultParallelism


def fold(queries: DataFrame, points: DataFrame, kernel: Callable[[np.ndarray, np.ndarray, np.ndarray, np.ndarray], pd.DataFrame | Iterable[pd.DataFrame]], schema: str, block: int = BLOCK) -> DataFrame:
    """kernel(qids, query vectors, ids, point vectors) on every group of queries (qid, qv) and every batch of points (id, v). Vectors
    of ints are moved as such; a kernel is given doubles."""
    groups = max(1, -(-queries.count() // block))
    width = min(lanes(points), -(-2 * lanes(points) // groups))  # every lane has all queries: many groups need fewer lanes
    spread = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1))) if n > 1 else F.lit(0)
    dealt = lambda c, n: F.pmod(F.xxhash64(c), F.lit(n)).cast("int")
    kind = "array<int>" if dict(queries.dtypes)["qv"] == dict(points.dtypes)["v"] == "array<int>" else "array<double>"
    asked = queries.select(F.col("qid").cast("long").alias("id"), F.col("qv").cast(kind).alias("v"), dealt("qid", groups).alias("g")).withColumn("lane", spread(width))
    held = points.select(F.col("id").cast("long").alias("id"), F.col("v").cast(kind).alias("v"), dealt("id", width).alias("lane")).withColumn("g", spread(groups))
    both = asked.select("lane", "g", F.lit(0).alias("kind"), "id", "v").unionAll(held.select("lane", "g", F.lit(1).alias("kind"), "id", "v"))
    ordered = both.repartition("lane", "g").sortWithinPartitions("lane", "g", "kind")

    def arrays(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        return batch.column("id").to_numpy(), batch.column("v").flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1).astype(float)

    def run(batches):
        at, qids, qs = None, None, None
        for batch in batches:
            key = batch.column("lane").to_numpy().astype(np.int64) * groups * 2 + batch.column("g").to_numpy() * 2 + batch.column("kind").to_numpy()
            edges = np.concatenate([[0], np.flatnonzero(np.diff(key)) + 1, [len(key)]]) if len(key) else [0]
            for a, b in zip(edges, edges[1:], strict=False):
                ids, vs = arrays(batch.slice(a, b - a))
                if key[a] % 2 == 0:
                    more = at == key[a]
                    qids, qs = (np.concatenate([qids, ids]), np.concatenate([qs, vs])) if more else (ids, vs)
                    at = key[a]
                elif at == key[a] - 1:
                    made = kernel(qids, qs, ids, vs)
                    for out in [made] if isinstance(made, pd.DataFrame) else made:
                        if len(out):
                            yield pa.RecordBatch.from_pandas(out, schema=arrow, preserve_index=False)

    from pyspark.sql.pandas.types import to_arrow_schema

    fields = points.sparkSession.createDataFrame([], schema).schema
    arrow = to_arrow_schema(fields)
    return ordered.mapInArrow(run, fields)


#: Rows of pairs that a kernel gives out at a time.
ROWS = 1 << 20


def pieces(rows: Iterable[tuple[int, np.ndarray, np.ndarray]], names: tuple[str, str, str] = ("qid", "id", "dist")) -> Iterator[pd.DataFrame]:
    """Rows (query, ids, values) of many queries as frames of about ROWS rows."""
    held, n = [], 0

    def frame() -> pd.DataFrame:
        columns = (np.repeat([q for q, _, _ in held], [len(x) for _, x, _ in held]), *(np.concatenate([r[i] for r in held]) for i in (1, 2)))
        return pd.DataFrame(dict(zip(names, columns, strict=True)))

    for row in rows:
        if len(row[1]):
            held.append(row)
            n += len(row[1])
        if n >= ROWS:
            yield frame()
            held, n = [], 0
    if held:
        yield frame()


def smallest(dist: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Places of the k smallest distances, ties to the smaller id, in order."""
    if k == 1 and len(dist):
        at = np.flatnonzero(dist == dist.min())
        return at[[np.argmin(ids[at])]]
    at = np.arange(len(dist))
    if len(dist) > k:
        at = np.flatnonzero(dist <= np.partition(dist, k - 1)[k - 1])
    return at[np.lexsort((ids[at], dist[at]))[:k]]


def _kept(p: float, keep):
    def kernel(qids, qs, ids, vs):
        order = np.argsort(ids, kind="stable")
        left, right = np.searchsorted(ids, qids, "left", order), np.searchsorted(ids, qids, "right", order)

        def rows():
            for qid, a, b, dist in zip(qids, left, right, scan(qs, vs, p), strict=True):
                if b > a:
                    other = ids != qid
                    at = np.flatnonzero(other)[keep(dist[other], ids[other])]
                else:
                    at = keep(dist, ids)
                yield qid, ids[at], dist[at].astype(float)

        return pieces(rows())

    return kernel


def knn(queries: DataFrame, points: DataFrame, k: int, metric: Metric = l(2), kernel: str = "block", dim: int | None = None) -> DataFrame:
    """(qid, rank, id, dist) of the k nearest points of each query."""
    if kernel == "block":
        found = fold(queries, points, _kept(metric.p, lambda dist, ids: smallest(dist, ids, k)), "qid long, id long, dist double")
    else:  # "sql": written-out coordinates; "hof": a fold, interpreted. Whichever side is small enough by its size is broadcast
        n = lanes(points)
        asked = queries.withColumn("lane", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
        pairs = points.withColumn("lane", F.pmod(F.xxhash64("id"), F.lit(n)).cast("int")).join(asked, "lane").where("id <> qid")
        found = pairs.select("qid", "id", metric.column(F.col("v"), F.col("qv"), dim if kernel == "sql" else None).alias("dist"))
    best = Window.partitionBy("qid").orderBy("dist", "id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("qid", "rank", "id", "dist")


def nearest(queries: DataFrame, points: DataFrame, metric: Metric = l(2), kernel: str = "block", dim: int | None = None) -> DataFrame:
    return knn(queries, points, 1, metric, kernel, dim).drop("rank")


def within(queries: DataFrame, points: DataFrame, r: float, metric: Metric = l(2)) -> DataFrame:
    """(qid, id, dist) of all points in the closed ball."""
    return fold(queries, points, _kept(metric.p, lambda dist, ids: np.flatnonzero(dist <= r)), "qid long, id long, dist double")


def locate_exact(queries: DataFrame, centres: DataFrame, r: float, metric: Metric = l(2)) -> DataFrame:
    """(qid, hit, id): the nearest centre within r, or none."""
    near = nearest(queries, centres, metric).where(F.col("dist") <= r).select("qid", "id")
    return queries.select("qid").join(near, "qid", "left").select("qid", F.col("id").isNotNull().alias("hit"), "id")


def from_nn(found: DataFrame, r: float) -> DataFrame:
    """Ball location from a nearest-neighbour answer."""
    return found.select("qid", (F.col("dist") <= r).alias("hit"), F.when(F.col("dist") <= r, F.col("id")).alias("id"))


def once(queries: DataFrame, points: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(queries of whose vector there is no other point, one point of each vector, (qid, id) of the other queries and a copy of theirs).
    Copies are at distance 0, so only the first need a search, and only among the second."""
    classes = points.groupBy("v").agg(F.min("id").alias("id"), F.max("id").alias("last")).checkpoint()
    both = queries.join(classes.withColumnRenamed("v", "qv"), "qv", "left")
    copy = F.when(F.col("id") != F.col("qid"), F.col("id")).when(F.col("last") != F.col("qid"), F.col("last"))
    both = both.select("qid", "qv", copy.alias("id")).checkpoint()
    return both.where("id IS NULL").select("qid", "qv"), classes.select("id", "v"), both.where("id IS NOT NULL").select("qid", "id")


def cells_of(v, width: float, d: int):
    return [F.floor(v[i] / width).cast("long") for i in range(d)]


def within_pairs(points: DataFrame, r: float, metric: Metric, d: int) -> DataFrame:
    """(a, b, dist) of all pairs of different points within r: cells of side r over the first three dimensions at most,
    neighbouring cells on one side only, an equi-join instead of a nested loop. Equal points should be collapsed before."""
    import itertools

    whole, d = d, min(d, 3)
    base = points.select("id", "v", *[c.alias(f"c{i}") for i, c in enumerate(cells_of(F.col("v"), r, d))])
    steps = F.array(*[F.array(*map(F.lit, s)) for s in itertools.product((-1, 0, 1), repeat=d)])
    spread = base.select(F.col("id").alias("a"), F.col("v").alias("va"), *[f"c{i}" for i in range(d)], F.explode(steps).alias("s"))
    spread = spread.select("a", "va", *[(F.col(f"c{i}") + F.col("s")[i]).alias(f"c{i}") for i in range(d)])
    both = spread.join(base.withColumnsRenamed({"id": "b", "v": "vb"}), [f"c{i}" for i in range(d)]).where("a < b")
    return both.select("a", "b", metric.column(F.col("va"), F.col("vb"), whole).alias("dist")).where(F.col("dist") <= r)


def closest_pair(points: DataFrame, r: float, metric: Metric, d: int) -> DataFrame:
    """The closest pair, if it is within r."""
    return within_pairs(points, r, metric, d).orderBy("dist", "a", "b").limit(1)
