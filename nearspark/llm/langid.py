"""Language identification: averaged embeddings of hashed subwords under a linear softmax.

Trained by stochastic gradient descent in numpy on the driver, on at most `per_language` documents of each language (those
with the smallest hash of doc_id). Each whole text is cut into pieces, which are dealt in turn to a few heaps, and each heap comes
as its counts of hashed subwords, so that what reaches the driver does not grow with the length of texts. A second part of the
documents calibrates the temperature of the softmax and the score under which a prediction counts as rejected. A prediction
reads the whole text: the model is linear after the average, so each hashed subword adds its row of a fixed table.

Null text and text without a letter give `und` with score 0, as everything does if nothing could be learned. Rows with a
null lang or doc_id are never learned from; ties between languages go to the first in order; every row gives one row, repeated
rows too. Very long texts are read in full. Columns beside doc_id, text and, in training, lang are not read.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import map_text, texts

BUCKETS, WIDTH, SUBWORDS = 1 << 13, 16, (2, 3, 4)
SPACES = bytes(c if 97 <= c < 123 or c >= 128 else 32 for c in range(256))


def prepared(text: str) -> bytes:
    return b" " + b" ".join(text.lower().encode().translate(SPACES).split()) + b"    "


def subwords(data: np.ndarray, size: int) -> np.ndarray:
    """The bucket of the subword of `size` bytes that begins at each byte (but the last few)."""
    n = len(data) - max(SUBWORDS)
    code = np.full(n, 2166136261 + size, np.uint32)
    for i in range(size):
        code = (code ^ data[i : i + n]) * np.uint32(16777619)
    code ^= code >> np.uint32(15)
    return code & np.uint32(BUCKETS - 1)


@dataclass
class Model:
    languages: list[str]
    table: np.ndarray  # language x bucket: what a subword adds to the language's logit
    bias: np.ndarray
    temperature: float
    floor: float  # predictions with a lower score are rejected

    def scores(self, datas: list[bytes]) -> np.ndarray:
        """Calibrated probabilities of prepared texts."""
        lens = np.array([len(d) for d in datas], np.int64)
        starts = np.cumsum(lens) - lens
        data = np.frombuffer(b"".join(datas), np.uint8)
        edges = np.column_stack([starts, starts + lens - 4]).reshape(-1)
        logits = np.zeros((len(datas), len(self.languages)))
        for size in SUBWORDS:
            buckets = subwords(data, size)
            for k in range(len(self.languages)):
                padded = np.append(self.table[k][buckets], np.float32(0))
                logits[:, k] += np.add.reduceat(padded, edges, dtype=np.float64)[::2]
        logits = (logits / (len(SUBWORDS) * np.maximum(1, lens - 4))[:, None] + self.bias) / self.temperature
        logits = np.exp(logits - logits.max(axis=1, keepdims=True))
        return logits / logits.sum(axis=1, keepdims=True)


def heaps(text: str, piece: int = 400, most: int = 6) -> list[tuple[np.ndarray, np.ndarray]]:
    """(buckets, counts) of the subwords of the text's pieces, dealt in turn to `most` heaps."""
    data = prepared(text)
    parts = [data[at : at + piece].strip() for at in range(0, max(1, len(data) - 5), piece)]
    parts = [np.concatenate([subwords(np.frombuffer(b" " + x + b"    ", np.uint8), s) for s in SUBWORDS]) for x in parts if x]
    return [np.unique(np.concatenate(parts[k::most]), return_counts=True) for k in range(min(most, len(parts)))]


def train(rows: list[tuple[list[tuple[np.ndarray, np.ndarray]], str]], seed: int = 7, least_steps: int = 800, rate: float = 4.0) -> Model:
    """rows: (heaps, language). Every fifth document calibrates. Four passes, or more for few heaps."""
    languages = sorted({lang for _, lang in rows})
    rng = np.random.default_rng(seed)
    learn = [(b, n, languages.index(lang)) for i, (own, lang) in enumerate(rows) if i % 5 < 4 for b, n in own]
    hold = [(b, n, languages.index(lang)) for i, (own, lang) in enumerate(rows) if i % 5 == 4 for b, n in own]
    table = rng.normal(0, 0.1, (BUCKETS, WIDTH)).astype(np.float32)
    out, bias = np.zeros((WIDTH, len(languages)), np.float32), np.zeros(len(languages), np.float32)
    marks = np.array([k for _, _, k in learn])
    batch = 32
    each = max(1, -(-len(learn) // batch))
    epochs = max(4, -(-least_steps // each))
    steps, step = epochs * each, 0
    for _ in range(epochs):
        order = rng.permutation(len(learn))
        for a in range(0, len(order), batch):
            some = order[a : a + batch].tolist()
            lens = np.array([len(learn[i][0]) for i in some])
            flat = np.concatenate([learn[i][0] for i in some])
            share = np.concatenate([learn[i][1] / learn[i][1].sum() for i in some]).astype(np.float32)
            mean = np.add.reduceat(table[flat] * share[:, None], np.cumsum(lens) - lens, axis=0)
            logits = mean @ out + bias
            p = np.exp(logits - logits.max(axis=1, keepdims=True))
            p /= p.sum(axis=1, keepdims=True)
            p[np.arange(len(some)), marks[some]] -= 1
            speed = rate * (1 - step / steps)
            back = p @ out.T
            out -= speed * mean.T @ p / len(some)
            bias -= speed * p.sum(axis=0) / len(some)
            used, where = np.unique(flat, return_inverse=True)
            spread = np.repeat(back, lens, axis=0) * share[:, None]
            for w in range(WIDTH):
                table[used, w] -= speed * np.bincount(where, spread[:, w], len(used)).astype(np.float32)
            step += 1
    model = Model(languages, np.ascontiguousarray((table @ out).T), bias, 1.0, 0.0)
    if hold:
        marks = np.array([k for _, _, k in hold])
        logits = np.array([model.table[:, b] @ (n / n.sum()) + bias for b, n, _ in hold])
        at = lambda t: np.exp(logits / t - np.logaddexp.reduce(logits / t, axis=1)[:, None])
        model.temperature = min((0.02, 0.05, 0.1, 0.2, 0.4, 0.7, 1.0, 1.5, 2.5), key=lambda t: -np.log(at(t)[np.arange(len(marks)), marks] + 1e-12).mean())
        p = at(model.temperature)
        wrong = p.max(axis=1)[p.argmax(axis=1) != marks]
        model.floor = float(np.quantile(wrong, 0.9)) if len(wrong) else float(p.max(axis=1).min()) / 2
    return model


def learned(docs: DataFrame, per_language: int = 400) -> Model | None:
    """Train on whole texts of at most per_language documents of each language that are not held out."""
    rows = docs.where(~held_out() & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("lang", "doc_id", (F.pmod(F.xxhash64("doc_id"), F.lit(1 << 31)) / (1 << 31)).alias("u"))
    # a language may hold most rows: only the hashes that can be among the smallest of it are put in order
    cut = rows.groupBy("lang").agg(((per_language + 6 * per_language**0.5 + 20) / F.count(F.lit(1))).alias("cut"))
    rows = rows.join(cut, "lang").where("u <= cut")
    order = Window.partitionBy("lang").orderBy("u", "doc_id")
    rows = rows.withColumn("n", F.row_number().over(order)).where(F.col("n") <= per_language)
    sample = docs.select("doc_id", "lang", "text").join(F.broadcast(rows.select("doc_id").distinct()), "doc_id").where("lang IS NOT NULL AND text IS NOT NULL")

    def make():
        def kernel(batch):
            own = [heaps(t) for t in texts(batch)]
            return {"doc_id": batch.column("doc_id"), "lang": batch.column("lang"), "buckets": [[b.tolist() for b, _ in h] for h in own], "counts": [[n.tolist() for _, n in h] for h in own]}

        return kernel

    found = map_text(sample.select(F.col("doc_id").cast("long").alias("doc_id"), "lang", "text"), "doc_id long, lang string, buckets array<array<int>>, counts array<array<int>>", make, limit=1 << 20)
    held = sorted(((r.doc_id, r.lang, [(np.array(b, np.int64), np.array(n, np.float64)) for b, n in zip(r.buckets, r.counts, strict=True)]) for r in found.toLocalIterator()), key=lambda x: (x[0], x[1], sum(map(len, (b for b, _ in x[2])))))
    held = [(own, lang) for _, lang, own in held if own]
    return train(held) if held else None


def held_out() -> Column:
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))


def identify(docs: DataFrame, model: Model | None, slice_bytes: int = 2 << 20) -> DataFrame:
    """doc_id, held_out, lang_pred, score, accepted."""

    def make():
        def kernel(batch):
            found, score = ["und"] * batch.num_rows, [0.0] * batch.num_rows
            rows = [i for i, ok in enumerate(batch.column("letters").to_pylist()) if ok and model]
            whole, at, size, part = texts(batch), 0, 0, []
            for n, i in enumerate(rows):
                part.append(prepared(whole[i]))
                size += len(part[-1])
                if size >= slice_bytes or n + 1 == len(rows):
                    p = model.scores(part)
                    for j, best in zip(rows[at : n + 1], p.argmax(axis=1).tolist(), strict=True):
                        found[j] = model.languages[best]
                    for j, s in zip(rows[at : n + 1], p.max(axis=1).tolist(), strict=True):
                        score[j] = s
                    at, size, part = n + 1, 0, []
            floor = model.floor if model else 1.0
            return {"doc_id": batch.column("doc_id"), "held_out": batch.column("held_out"), "lang_pred": found, "score": score, "accepted": [f != "und" and s >= floor for f, s in zip(found, score, strict=True)]}

        return kernel

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), F.coalesce("text", F.lit("")).alias("text"))
    rows = rows.withColumn("letters", F.col("text").rlike(r"\p{L}"))
    return map_text(rows, "doc_id long, held_out boolean, lang_pred string, score double, accepted boolean", make)
