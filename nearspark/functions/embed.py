"""Embeddings: quantisation and unary codes, l_p to l_1, random projection, principal components, and their chain."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def quantise(points: DataFrame, step: float, low: float, top: int) -> DataFrame:
    """Integers in 0..top; -0.0 counts as 0."""
    cell = lambda x: F.least(F.greatest(F.floor((x.cast("double") + 0.0 - low) / step), F.lit(0)), F.lit(top)).cast("int")
    return points.select("id", F.transform("v", cell).alias("v"))


def unary_code(v: Column, top: int) -> Column:
    """v ones, then top - v zeros, of every coordinate: l_1 distance of integers is Hamming distance of codes. For small fixtures; an index uses v >= t instead."""
    return F.array_join(F.transform(v, lambda x: F.concat(F.repeat(F.lit("1"), x), F.repeat(F.lit("0"), F.lit(top) - x))), "")


def step_for(eps: float, r: float, d: int) -> float:
    """A quantisation step whose rounding stays under eps of a radius r in l_1."""
    return eps * r / d


def _multiply(points: DataFrame, matrix: np.ndarray) -> DataFrame:
    """v times matrix, by batches; the matrix (dimensions x k, bounded by the caller's choice of k) travels with the tasks."""
    import pyarrow as pa

    def run(batches):
        for batch in batches:
            col = batch.column("v")
            if len(col):
                rows = col.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(len(col), -1)
                out = rows @ matrix
                flat = pa.ListArray.from_arrays(pa.array(np.arange(0, out.size + 1, out.shape[1], dtype=np.int32)), pa.array(out.reshape(-1)))
                yield pa.RecordBatch.from_arrays([batch.column("id"), flat], names=["id", "v"])

    return points.select("id", "v").mapInArrow(run, "id long, v array<double>")


def projection_matrix(d: int, k: int, dist: str, seed: int) -> np.ndarray:
    rng = np.random.default_rng(seed)
    if dist == "gaussian":
        return rng.normal(size=(d, k)) / math.sqrt(k)
    if dist == "orthonormal":  # a random k-flat, scaled to keep lengths on average
        if k > d:
            raise ValueError("a flat has at most the dimension of the space")
        return np.linalg.qr(rng.normal(size=(d, k)))[0] * math.sqrt(d / k)
    raise ValueError(dist)


def project(points: DataFrame, d: int, k: int, dist: str = "gaussian", seed: int = 11) -> DataFrame:
    return _multiply(points, projection_matrix(d, k, dist, seed))


def refuse(p: float) -> None:
    if not 1 <= p <= 2:
        raise ValueError("only l_p norms with p from 1 to 2 have such an embedding; for p = infinity every map to few dimensions distorts by more than a constant")


def lp_to_l1(points: DataFrame, d: int, p: float, m: int, seed: int = 12) -> DataFrame:
    """p-stable projections: mean absolute differences of images are the l_p distance times a constant.

    For p = 1 the points stay as they are. For p < 2 the images have no finite second moment (for p = 1 no mean), so
    medians estimate better than means when m is small.
    """
    refuse(p)
    if p == 1:
        return points
    rng = np.random.default_rng(seed)
    if p == 2:
        matrix = rng.normal(size=(d, m)) * math.sqrt(math.pi / 2) / m
    else:  # Chambers, Mallows and Stuck
        u, w = rng.uniform(-math.pi / 2, math.pi / 2, (d, m)), rng.exponential(size=(d, m))
        matrix = np.sin(p * u) / np.cos(u) ** (1 / p) * (np.cos(u * (1 - p)) / w) ** ((1 - p) / p) / m
    return _multiply(points, matrix)


def chain(points: DataFrame, d: int, p: float, k: int, step: float, low: float, top: int, m: int = 256, seed: int = 13) -> DataFrame:
    """l_p to l_1 to the Hamming cube to k dimensions: squared l_2 distance of images is near the distance over step.

    A projection of unary codes needs no code: the image of integer x at coordinate c is the sum of the first x rows that belong to c.
    """
    refuse(p)
    width = d if p == 1 else m
    ints = quantise(lp_to_l1(points, d, p, m, seed), step, low, top)
    images = unary_images(width, k, top, seed)
    import pyarrow as pa

    def run(batches):
        for batch in batches:
            col = batch.column("v")
            if len(col):
                out = images(col.flatten().to_numpy(zero_copy_only=False).reshape(len(col), -1))
                flat = pa.ListArray.from_arrays(pa.array(np.arange(0, out.size + 1, k, dtype=np.int32)), pa.array(out.reshape(-1)))
                yield pa.RecordBatch.from_arrays([batch.column("id"), flat], names=["id", "v"])

    return ints.mapInArrow(run, "id long, v array<double>")


def unary_images(width: int, k: int, top: int, seed: int = 13):
    """images(x): the projections on k dimensions of the unary codes of integer rows 0..top."""
    rows = np.random.default_rng(seed + 1).normal(size=(width, top, k)) / math.sqrt(k)
    sums = np.concatenate([np.zeros((width, 1, k)), np.cumsum(rows, axis=1)], axis=1)

    def images(x: np.ndarray) -> np.ndarray:
        out = np.zeros((len(x), k))
        for c in range(width):
            at = np.flatnonzero(x[:, c])
            if len(at):
                out[at] += sums[c][x[at, c]]
        return out

    return images


def gram(points: DataFrame, d: int) -> tuple[int, np.ndarray, np.ndarray]:
    """(n, mean, covariance) from one aggregated row per task: d * d numbers, whatever n."""
    import pandas as pd

    def run(batches):
        n, s, g = 0, np.zeros(d), np.zeros((d, d))
        for pdf in batches:
            if len(pdf):
                x = np.stack(pdf["v"].to_numpy()).astype(float)
                n, s, g = n + len(x), s + x.sum(axis=0), g + x.T @ x
        yield pd.DataFrame({"i": np.arange(d * d + d + 1), "x": np.concatenate([g.reshape(-1), s, [n]])})

    got = points.select("v").mapInPandas(run, "i int, x double").groupBy("i").agg(F.sum("x").alias("x")).collect()
    flat = np.zeros(d * d + d + 1)
    for r in got:
        flat[r.i] = r.x
    n = int(flat[-1])
    mean = flat[d * d : -1] / max(1, n)
    return n, mean, flat[: d * d].reshape(d, d) / max(1, n) - np.outer(mean, mean)


def pca(points: DataFrame, d: int, k: int) -> DataFrame:
    """The first k principal components."""
    _, mean, covariance = gram(points, d)
    basis = np.linalg.eigh(covariance)[1][:, ::-1][:, :k]
    return _multiply(points.select("id", F.zip_with("v", F.array(*map(F.lit, mean.tolist())), lambda x, m: x - m).alias("v")), basis)
