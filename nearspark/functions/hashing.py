"""Families of elementary hashes and their signatures.

All randomness is drawn on the driver from a seed and goes into the plan as literals, so that an index can be rebuilt in
another session and an oracle can be given the same draws.
"""

from __future__ import annotations

import random
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PRIME = 4294967311  # the first prime above 2^32


@dataclass(frozen=True)
class BitDraw:
    """Per table the drawn (coordinate, threshold) bits of the unary code; a coordinate of -1 is a padding bit."""

    tables: tuple[tuple[tuple[int, int], ...], ...]

    @property
    def k(self) -> int:
        return len(self.tables[0])


def draw_bits(ranges: list[tuple[int, int]], k: int, l: int, seed: int, pad_to: int = 0) -> BitDraw:  # noqa: E741
    """k bits with replacement for each of l tables; ranges: per coordinate the smallest and largest threshold (bits that are constant are left out)."""
    pool = [(c, t) for c, (low, high) in enumerate(ranges) for t in range(low, high + 1)]
    pool += [(-1, 0)] * max(0, pad_to - len(pool))
    rng = random.Random(seed)
    return BitDraw(tuple(tuple(rng.choice(pool) for _ in range(k)) for _ in range(l)))


def bit_key(v: Column, bits: tuple[tuple[int, int], ...]) -> Column:
    """The signature: 60 bits to a word, and a hash of the words if there are several."""
    words = []
    for at in range(0, len(bits), 60):
        parts = [F.when(v[c] >= t, F.lit(1 << i)).otherwise(F.lit(0)).cast("long") for i, (c, t) in enumerate(bits[at : at + 60]) if c >= 0]
        while len(parts) > 1:
            parts = [parts[i] + parts[i + 1] if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
        words.append(parts[0] if parts else F.lit(0).cast("long"))
    return words[0] if len(words) == 1 else F.xxhash64(*words)


#: Beyond so many bits the plan grows long; the same signatures then come from an Arrow kernel.
INLINE = 200


def bit_signatures(points: DataFrame, draw: BitDraw) -> DataFrame:
    """(id, tbl, key), l rows a point, in one pass."""
    if draw.k * len(draw.tables) <= INLINE:
        keys = F.array(*[bit_key(F.col("v"), bits) for bits in draw.tables])
        return points.select("id", F.posexplode(keys).alias("tbl", "key"))
    return _bits_by_kernel(points, draw)


def bit_keys(draw: BitDraw):
    """keys(rows) of numpy rows: one array of 64-bit keys after the other, table by table."""
    import numpy as np

    coord = np.array([[max(c, 0) for c, _ in t] for t in draw.tables])
    level = np.array([[t if c >= 0 else 2**31 for c, t in bits] for bits in draw.tables])
    salt = np.random.default_rng(1).integers(1, 2**63, (-(-draw.k // 8) + 7) // 8, np.uint64) | np.uint64(1)

    def keys(rows):
        for t in range(len(coord)):
            packed = np.packbits(rows[:, coord[t]] >= level[t], axis=1)
            packed = np.ascontiguousarray(np.pad(packed, ((0, 0), (0, len(salt) * 8 - packed.shape[1])))).view(np.uint64)
            key = np.zeros(len(rows), np.uint64)
            for j, s in enumerate(salt):
                key = (key ^ packed[:, j]) * s
                key ^= key >> np.uint64(29)
            yield key.view(np.int64)

    return keys


def _bits_by_kernel(points: DataFrame, draw: BitDraw) -> DataFrame:
    import numpy as np
    import pyarrow as pa

    keys = bit_keys(draw)

    def run(batches):
        for batch in batches:
            col = batch.column("v")
            if not len(col):
                continue
            rows = col.flatten().to_numpy(zero_copy_only=False).reshape(len(col), -1)
            for t, key in enumerate(keys(rows)):
                yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(np.full(len(rows), t, np.int32)), pa.array(key)], names=["id", "tbl", "key"])

    return points.select("id", "v").mapInArrow(run, "id long, tbl int, key long")


def draw_permutations(k: int, l: int, seed: int) -> list[tuple[int, int]]:  # noqa: E741
    """k * l affine maps modulo a prime above 2^32; products with 32-bit elements stay under 2^63."""
    rng = random.Random(seed)
    return [(rng.randrange(1, 1 << 30), rng.randrange(0, PRIME)) for _ in range(k * l)]


def permutation_maxima(sets: DataFrame, draws: list[tuple[int, int]]) -> DataFrame:
    """(id, m0, m1, ...): for every permutation the largest image of the set's elements; one aggregation, pre-aggregated by task."""
    x = F.pmod(F.col("elem"), F.lit(1 << 32))
    return sets.groupBy("id").agg(*[F.max((x * a + b) % PRIME).alias(f"m{i}") for i, (a, b) in enumerate(draws)])


def set_signatures(sets: DataFrame, k: int, l: int, seed: int) -> DataFrame:  # noqa: E741
    """(id, tbl, key) of sets (id, elem): the maxima of k permutations for each of l tables."""
    maxima = permutation_maxima(sets, draw_permutations(k, l, seed))
    keys = F.array(*[F.xxhash64(*[f"m{t * k + i}" for i in range(k)]) for t in range(l)])
    return maxima.select("id", F.posexplode(keys).alias("tbl", "key"))


@dataclass(frozen=True)
class Universal:
    factors: tuple[int, ...]
    prime: int
    size: int

    def bucket(self, cells: list[Column]) -> Column:
        total = F.lit(0).cast("long")
        for a, c in zip(self.factors, cells, strict=True):
            total = F.pmod(total + F.pmod(c.cast("long"), F.lit(self.prime)) * a, F.lit(self.prime))
        return total % self.size


def draw_universal(d: int, size: int, seed: int) -> Universal:
    """Dot product with random factors modulo a prime, modulo the size; products stay under 2^62."""
    rng, prime = random.Random(seed), 2147483647
    return Universal(tuple(rng.randrange(1, prime) for _ in range(d)), prime, size)
