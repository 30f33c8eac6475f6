"""Exact substring deduplication with a log-structured index of window fingerprints.

A window is `window` consecutive words. Its fingerprint is the smallest hash of the `gram`-word sequences in it, so equal
windows have equal fingerprints and neighbours share them; only places where the fingerprint changes are indexed. The
index is a list of immutable runs of (fingerprint, document), sorted; a new batch is merge-joined with the runs, becomes a
run itself, and runs are compacted when there are too many. Fingerprints that occur again, in the batch or in history,
are candidates: the windows behind them are verified by 96-bit hashes of their words, and all but the first are removed.
Documents with the same words throughout are met by their digest and only the first is indexed.

Order is by doc_id and then by start. Null and empty texts have no words; very long ones are read in full. Rows that share a
doc_id count as the same document written again: they do not precede one another. Rows with a null doc_id lose nothing and
precede nothing. An empty table gives an empty result; columns beside doc_id and text are not read, whatever their names.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import byte_texts, discard, empty_text, map_text, stored

WORDS = re.compile(rb"[^\x20\x09-\x0D]+")
WINDOW, GRAM = 20, 8
A, B, C = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0xD6E8FEB86659FD93))
NOTHING = hashlib.sha256(b"").hexdigest()


class Hashes(dict):
    """Word -> 64-bit hash; remembers short words while there is room."""

    def __missing__(self, word: bytes) -> int:
        h = xxhash.xxh64_intdigest(word)
        if len(self) < 200_000 and len(word) <= 32:
            self[word] = h
        return h


def joined(x: np.ndarray, y: np.ndarray, seed: np.uint64 = A) -> np.ndarray:
    h = x * seed + (y ^ (y >> np.uint64(29))) * B
    h ^= h >> np.uint64(32)
    return h * C


def sequences(h: np.ndarray, size: int, seed: np.uint64 = A) -> np.ndarray:
    """Hash of the `size` words from each word on, by doubling."""
    out, done, power, span = None, 0, h, 1
    rest = size
    while rest:
        if rest & 1:
            part = power[done:]
            out = part if out is None else joined(out[: len(part)], part[: len(out)], seed)
            done += span
        rest >>= 1
        if rest:
            power, span = joined(power[:-span], power[span:], seed) if len(power) > span else power[:0], span * 2
    return out[: max(0, len(h) - size + 1)]


def minima(g: np.ndarray, width: int) -> np.ndarray:
    """Place of the first smallest value among the `width` from each place on."""
    at, span = np.arange(len(g)), 1
    pick = lambda x, y: np.where(g[y] < g[x], y, x)
    while span * 2 <= width:
        at, span = pick(at[:-span], at[span:]), span * 2
    return pick(at[: len(at) - (width - span)], at[width - span :]) if span < width else at


class Shard:
    """The words of some documents, and the fingerprint places of their windows."""

    def __init__(self, docs: list[list[bytes]], hashes: Hashes, window: int, gram: int) -> None:
        sizes = np.array([len(d) for d in docs], np.int64)
        self.starts = np.cumsum(sizes) - sizes
        self.h = np.concatenate([np.fromiter(map(hashes.__getitem__, d), np.uint64, len(d)) for d in docs]) if len(docs) else np.empty(0, np.uint64)
        n = max(0, len(self.h) - window + 1)
        self.doc = np.repeat(np.arange(len(docs)), sizes)[:n]
        self.inside = np.arange(n) + window <= (self.starts + sizes)[self.doc]
        self.grams = sequences(self.h, gram)
        self.place = minima(self.grams, window - gram + 1)[:n] if n else np.empty(0, np.int64)

    def fingerprints(self) -> tuple[np.ndarray, np.ndarray]:
        """(document, fingerprint) once for each place."""
        at = np.flatnonzero(self.inside)
        doc, place = self.doc[at], self.place[at]
        new = np.ones(len(at), bool)
        new[1:] = (place[1:] != place[:-1]) | (doc[1:] != doc[:-1])
        return doc[new], self.grams[place[new]].view(np.int64)

    def windows(self, asked: list[np.ndarray], window: int) -> tuple[np.ndarray, ...]:
        """(document, start, hash, second hash) of the windows whose fingerprint is among the document's."""
        at = np.flatnonzero(self.inside)
        prints = self.grams[self.place[at]].view(np.int64)
        pairs = {d: np.sort(a) for d, a in enumerate(asked) if len(a)}
        doc = self.doc[at]
        keep = np.zeros(len(at), bool)
        edges = np.searchsorted(doc, np.arange(len(asked) + 1))
        for d, known in pairs.items():
            own = prints[edges[d] : edges[d + 1]]
            spot = np.searchsorted(known, own)
            keep[edges[d] : edges[d + 1]] = known[np.minimum(spot, len(known) - 1)] == own
        at = at[keep]
        one = sequences(self.h, window)[at].view(np.int64)
        two = (sequences(self.h, window, C)[at] >> np.uint64(33)).astype(np.int32)
        return self.doc[at], (at - self.starts[self.doc[at]]).astype(np.int32), one, two


class LogIndex:
    """Sorted immutable runs of (fingerprint, doc_id)."""

    def __init__(self, fanout: int = 2) -> None:
        self.fanout, self.runs = fanout, []

    def all(self) -> DataFrame | None:
        out = None
        for run in self.runs:
            out = run if out is None else out.unionAll(run)
        return out

    def add(self, postings: DataFrame) -> DataFrame:
        """Make the batch a run; (fp, n) of the fingerprints that it has twice or that history has, n times so far."""
        run = stored(postings.repartitionByRange("fp", "doc_id").sortWithinPartitions("fp", "doc_id"), "run")
        own = run.groupBy("fp").agg(F.count(F.lit(1)).alias("n"))
        history = self.all()
        if history is None:
            again = own.where("n > 1").select("fp", "n")
        else:
            old = history.select("fp").groupBy("fp").agg(F.count(F.lit(1)).alias("old"))
            again = own.join(old.hint("merge"), "fp", "left").where("n > 1 OR old IS NOT NULL").select("fp", (F.col("n") + F.coalesce("old", F.lit(0))).alias("n"))
        again = stored(again, "again")
        self.runs.append(run)
        if len(self.runs) > self.fanout:
            self.compact()
        return again

    def compact(self) -> None:
        merged = stored(self.all().repartitionByRange("fp", "doc_id").sortWithinPartitions("fp", "doc_id"), "run")
        for run in self.runs:
            discard(run)
        self.runs = [merged]

    def close(self) -> None:
        for run in self.runs:
            discard(run)
        self.runs = []


def _profile(docs: DataFrame, window: int, gram: int) -> DataFrame:
    """doc_id, n_words, sha256 of the words, fingerprints."""

    def make():
        hashes = Hashes()

        def kernel(batch):
            found = [WORDS.findall(t) for t in byte_texts(batch)]
            doc, prints = Shard(found, hashes, window, gram).fingerprints()
            edges = np.searchsorted(doc, np.arange(len(found) + 1)).tolist()
            return {
                "doc_id": batch.column("doc_id"),
                "n_words": [len(w) for w in found],
                "sha": [hashlib.sha256(b" ".join(w)).hexdigest() for w in found],
                "fps": [prints[a:b] for a, b in zip(edges, edges[1:], strict=False)],
            }

        return kernel

    return map_text(empty_text(docs), "doc_id long, n_words long, sha string, fps array<long>", make)


def _windows(docs: DataFrame, window: int, gram: int) -> DataFrame:
    def make():
        hashes = Hashes()

        def kernel(batch):
            found = [WORDS.findall(t) for t in byte_texts(batch)]
            doc, start, one, two = Shard(found, hashes, window, gram).windows([np.array(x, np.int64) for x in batch.column("fps").to_pylist()], window)
            return {"h1": one, "h2": two, "doc_id": batch.column("doc_id").to_numpy(zero_copy_only=False)[doc], "start": start}

        return kernel

    return map_text(docs, "h1 long, h2 int, doc_id long, start int", make)


def _kept(docs: DataFrame, window: int) -> DataFrame:
    def make():
        def kernel(batch):
            gone, shas = [], []
            for text, starts in zip(byte_texts(batch), batch.column("starts").to_pylist(), strict=True):
                found = WORDS.findall(text)
                cover = np.zeros(len(found) + window + 1, np.int64)
                at = np.array([s for s in starts if s + window <= len(found)], np.int64)
                np.add.at(cover, at, 1)
                np.add.at(cover, at + window, -1)
                keep = np.cumsum(cover)[: len(found)] == 0
                gone.append(int((~keep).sum()))
                shas.append(hashlib.sha256(b" ".join(w for w, k in zip(found, keep.tolist(), strict=True) if k)).hexdigest())
            return {"doc_id": batch.column("doc_id"), "gone": gone, "kept": shas}

        return kernel

    return map_text(docs, "doc_id long, gone long, kept string", make)


def deduplicate(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, batches: int = 3, fanout: int = 2) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256. The documents enter the index in `batches` by ascending doc_id."""
    texts = empty_text(docs)
    profile = stored(_profile(docs, window, gram), "profile")
    first = profile.where("doc_id IS NOT NULL").groupBy("sha").agg(F.min("doc_id").alias("first_id"))
    meta = stored(profile.select("doc_id", "n_words", "sha").join(first, "sha", "left"), "meta")
    cuts = profile.approxQuantile("doc_id", [k / batches for k in range(1, batches)], 0.01) if batches > 1 else []
    originals = meta.where("doc_id = first_id").select("doc_id").distinct()
    postings = profile.join(originals, "doc_id", "left_semi").dropDuplicates(["doc_id", "sha"]).select("doc_id", F.explode("fps").alias("fp")).select("fp", "doc_id")
    index, again = LogIndex(fanout), None
    edges = [None, *sorted(set(cuts)), None]
    for low, high in zip(edges, edges[1:], strict=False):
        part = postings
        part = part if low is None else part.where(F.col("doc_id") > low)
        part = part if high is None else part.where(F.col("doc_id") <= high)
        found = index.add(part)
        again = found if again is None else again.unionAll(found)
    # a fingerprint of a two-hundredth of all postings would fill one task of the join; there are 200 of them at most
    every, many = index.all(), index.all().count() / 200
    hot = [r.fp for r in again.where(F.col("n") >= max(2, many)).select("fp").distinct().collect()]
    often = F.col("fp").isin(hot) if hot else F.lit(False)
    asked = every.where(often).unionAll(every.where(~often).join(again.where(~often).select("fp").distinct(), "fp", "left_semi"))
    asked = asked.groupBy("doc_id").agg(F.collect_set("fp").alias("fps"))
    asked = stored(asked, "asked")
    index.close()
    discard(profile)
    windows = stored(_windows(texts.join(asked, "doc_id"), window, gram), "windows")
    earliest = windows.groupBy("h1", "h2").agg(F.min(F.struct("doc_id", "start")).alias("e"), F.count(F.lit(1)).alias("n")).where("n > 1").select("h1", "h2", "e")
    earliest = stored(earliest, "earliest")  # by itself, so that the join can split the rows of a frequent window
    late = windows.join(earliest, ["h1", "h2"]).where("doc_id > e.doc_id OR doc_id = e.doc_id AND start > e.start")
    starts = stored(late.groupBy("doc_id").agg(F.collect_set("start").alias("starts")), "starts")
    discard(windows)
    changed = _kept(texts.join(starts, "doc_id"), window).dropDuplicates(["doc_id"])
    copy = F.coalesce(F.col("doc_id") > F.col("first_id"), F.lit(False)) & (F.col("n_words") >= window)
    return meta.join(changed, "doc_id", "left").select(
        "doc_id",
        "n_words",
        F.when(copy, F.col("n_words")).otherwise(F.coalesce("gone", F.lit(0))).cast("long").alias("n_removed"),
        F.when(copy, F.lit(NOTHING)).otherwise(F.coalesce("kept", "sha")).alias("kept_sha256"),
    )
