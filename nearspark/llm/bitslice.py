"""Exact top-k inner products by a bit-sliced index.

The index holds blocks of rows. Per dimension a block keeps the components, less the block's smallest, as bit slices: one
bitmap over the rows for each binary digit, and its complement. A query's score is a sum of slices weighted by powers of
two (signed digits of its components; complements stand for negative ones), added column by column with carry-save adders
on whole bitmaps. The largest scores are then found from the most significant slice downward; rows that tie at the
boundary are told apart by vec_id.

Order and rank are exact for all finite components: there are as many slices as the largest of a block need. A score beyond 64
bits is shown as the largest or smallest number of 64 bits, in its true place. Vectors that are null or hold null or
non-finite components, before or after the scaling, take no part; vectors of different lengths are not compared. A query that
occurs twice with equal vectors counts once, candidates count row by row; ties go to the smaller vec_id. Empty tables give
empty results; columns beside vec_id and embedding are not read.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Rows of an index block, and queries that meet it in one step.
BLOCK_ROWS, BLOCK_QUERIES = 65_536, 8_192
LONG = 2**63 - 1


def quantised(rows: DataFrame, scale: int = 64) -> DataFrame:
    """vec_id, q: floor(scale * x) of every component, as whole doubles, of the vectors that take part."""
    held = rows.select(F.col("vec_id").cast("long").alias("vec_id"), F.transform("embedding", lambda x: F.lit(float(scale)) * x.cast("double")).alias("q"))
    sound = F.col("q").isNotNull() & F.forall("q", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    whole = F.transform("q", lambda x: F.when(F.abs(x) < 2.0**53, F.floor(x).cast("double")).otherwise(x) + 0.0)  # larger ones are whole
    return held.where(sound & F.col("vec_id").isNotNull()).select("vec_id", whole.alias("q"))


def sliced(values: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(slices and complements as words of 64 rows, smallest value, number of digits) of a rows x dimensions array of whole doubles."""
    low = values.min(axis=0)
    words = -(-len(values) // 64)
    if np.abs(values).max(initial=0) < 2.0**62:
        rest = (values.astype(np.int64) - low.astype(np.int64)).astype(np.uint64)
    else:  # whole numbers of any size
        rest = np.array([[int(x) - int(y) for x, y in zip(row, low.tolist(), strict=True)] for row in values.tolist()], object)
    digits = np.array([int(m).bit_length() for m in rest.max(axis=0).tolist()], np.int64)
    out = np.zeros((int(digits.sum()), words * 8), np.uint8)
    k = 0
    for j, n in enumerate(digits.tolist()):
        for b in range(n):
            bits = (rest[:, j] >> np.uint64(b)).astype(np.uint8) & 1 if rest.dtype != object else np.array([int(x) >> b & 1 for x in rest[:, j]], np.uint8)
            packed = np.packbits(bits, bitorder="little")
            out[k, : len(packed)] = packed
            k += 1
    return out.view(np.uint64), low, digits


def signed_digits(n: int) -> list[tuple[int, int]]:
    """(position, +1 or -1) of the sparsest signed binary form."""
    sign, n, out, at = (1 if n > 0 else -1), abs(n), [], 0
    while n:
        if n & 1:
            d = 2 - (n & 3)
            out.append((at, sign * d))
            n -= d
        n >>= 1
        at += 1
    return out


class Block:
    def __init__(self, ids: np.ndarray, slices: np.ndarray, low: np.ndarray, digits: np.ndarray) -> None:
        self.ids, self.low, self.digits = ids, low, digits
        self.both = np.concatenate([slices, ~slices])
        self.first = np.cumsum(digits) - digits
        self.count = len(slices)
        valid = np.zeros(slices.shape[1] * 8, np.uint8)
        packed = np.packbits(np.ones(len(ids), np.uint8), bitorder="little")
        valid[: len(packed)] = packed
        self.valid = valid.view(np.uint64)

    def scores(self, q: np.ndarray) -> tuple[list[np.ndarray], int]:
        """The sum as slices, least significant first, and the constant to add."""
        columns: dict[int, list[int]] = {}
        base = sum(int(x) * int(y) for x, y in zip(q.tolist(), self.low.tolist(), strict=True))
        for j, value in enumerate(map(int, q.tolist())):
            n, first = int(self.digits[j]), int(self.first[j])
            for at, sign in signed_digits(value) if n else ():
                shift = 0 if sign > 0 else self.count
                if sign < 0:
                    base -= ((1 << n) - 1) << at
                for b in range(n):
                    columns.setdefault(at + b, []).append(first + b + shift)
        out, carried, at = [], [], 0
        top = max(columns, default=-1)
        while at <= top or carried:
            parts = [self.both[columns[at]]] if at in columns else []
            now = np.concatenate(parts + carried) if parts or carried else None
            carried = []
            if now is None:
                out.append(np.zeros_like(self.valid))
            else:
                while len(now) > 1:
                    m = len(now) // 3
                    if m:
                        a, b, c = now[:m], now[m : 2 * m], now[2 * m : 3 * m]
                        x = a ^ b
                        carried.append((a & b) | (x & c))
                        x ^= c
                        now = np.concatenate([x, now[3 * m :]]) if 3 * m < len(now) else x
                    else:
                        carried.append((now[:1] & now[1:2]))
                        now = now[:1] ^ now[1:2]
                out.append(now[0])
            at += 1
        return out, base

    def top(self, qid: int, q: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """vec_ids and scores of the k best rows but the query's own, ties to the smaller vec_id."""
        slices, base = self.scores(q)
        edge, sure = self.valid.copy(), np.zeros_like(self.valid)
        for i in range(np.searchsorted(self.ids, qid, "left"), np.searchsorted(self.ids, qid, "right")):
            edge[i >> 6] &= ~(np.uint64(1) << np.uint64(i & 63))
        held = 0
        for s in reversed(slices):
            high = edge & s
            n = int(np.bitwise_count(high).sum())
            if held + n > k:
                edge = high
                continue
            sure |= high
            held += n
            edge = edge & ~s if held < k else np.zeros_like(edge)
        rows = np.concatenate([self.rows(sure), self.rows(edge)[: max(0, k - int(np.bitwise_count(sure).sum()))]])
        word, bit = rows >> 6, (rows & 63).astype(np.uint64)
        kind = np.int64 if len(slices) < 62 and abs(base) < 1 << 62 else object
        score = np.full(len(rows), base, kind)
        for at, s in enumerate(slices):
            score += ((s[word] >> bit) & np.uint64(1)).astype(kind) << at
        return self.ids[rows], score

    @staticmethod
    def rows(bitmap: np.ndarray) -> np.ndarray:
        words = np.flatnonzero(bitmap)
        if not len(words):
            return np.empty(0, np.int64)
        bits = np.unpackbits(bitmap[words].view(np.uint8).reshape(len(words), 8), axis=1, bitorder="little")
        w, b = np.nonzero(bits)
        return words[w] * 64 + b


def build(rows: DataFrame, block_rows: int = BLOCK_ROWS) -> tuple[DataFrame, int]:
    """The index, one row per block, of quantised rows; and the number of blocks of each length of vectors."""
    n = max(1, -(-rows.count() // block_rows))

    def make(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("vec_id", kind="stable")
        slices, low, digits = sliced(np.stack(pdf["q"].to_numpy()).astype(float))
        return pd.DataFrame({"dim": [pdf["dim"].iloc[0]], "ids": [pdf["vec_id"].to_numpy(np.int64).tobytes()], "low": [low.tobytes()], "digits": [digits.tobytes()], "slices": [slices.tobytes()]})

    dealt = rows.withColumn("dim", F.size("q")).where("dim > 0").withColumn("block", F.pmod(F.monotonically_increasing_id(), F.lit(n)))
    return dealt.groupBy("dim", "block").applyInPandas(make, "dim int, ids binary, low binary, digits binary, slices binary"), n


def _place(score: int) -> str | None:
    """What tells scores apart that are shown as the same largest or smallest number: text that sorts as they do."""
    if -LONG < score < LONG:
        return None
    text = f"{len(str(abs(score))):04d}{abs(score)}"
    return text if score > 0 else "".join(str(9 - int(c)) for c in text) + "~"


def top_k(index: DataFrame, blocks: int, queries: DataFrame, k: int, block_queries: int = BLOCK_QUERIES) -> DataFrame:
    """query_id, rank, vec_id, score: every query (vec_id, q) against every block. A block moves once for each `block_queries`
    queries, or, where queries are few, as often as keeps all tasks busy."""
    asked = queries.withColumn("dim", F.size("q")).where("dim > 0").dropDuplicates(["vec_id", "q"])
    count = queries.count()
    spare = -(-2 * queries.sparkSession.sparkContext.defaultParallelism // blocks)
    n = max(1, -(-count // block_queries), min(spare, -(-count // 64)))
    part = F.pmod(F.xxhash64("vec_id"), F.lit(n)).cast("int").alias("part")
    grouped = asked.groupBy("dim", part).agg(F.collect_list(F.struct("vec_id", "q")).alias("asked"))
    spread = index.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))

    def run(batches):
        for pdf in batches:
            for row in pdf.itertuples(index=False):
                digits = np.frombuffer(row.digits, np.int64)
                total = int(digits.sum())
                slices = np.frombuffer(row.slices, np.uint64).reshape(total, -1) if total else np.zeros((0, -(-len(row.ids) // 512)), np.uint64)
                block = Block(np.frombuffer(row.ids, np.int64), slices, np.frombuffer(row.low, np.float64), digits)
                for q in row.asked:
                    ids, score = block.top(int(q["vec_id"]), np.asarray(q["q"], float), k)
                    wide = score.dtype == object
                    shown = np.array([max(-LONG - 1, min(LONG, int(x))) for x in score], np.int64) if wide else score
                    place = [_place(int(x)) for x in score] if wide else None
                    yield pd.DataFrame({"query_id": np.full(len(ids), int(q["vec_id"]), np.int64), "vec_id": ids, "score": shown, "place": place})

    found = spread.join(grouped, ["dim", "part"]).mapInPandas(run, "query_id long, vec_id long, score long, place string")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), F.desc("place"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def search(rows: DataFrame, k: int = 20, every: int = 20, scale: int = 64, block_rows: int = BLOCK_ROWS, block_queries: int = BLOCK_QUERIES) -> DataFrame:
    held = quantised(rows, scale)
    index, blocks = build(held, block_rows)
    return top_k(index, blocks, held.where(F.col("vec_id") % every == 0), k, block_queries)
