"""Benchmark decontamination with suffix arrays of the training text.

Every batch of documents is a shard: its words become numbers (0 for words of no benchmark item), and the suffixes that
begin with a word sequence of some item are sorted. Each test suffix is binary-searched in the shard's array; the range
found gives all places of its window. Shards are independent, so the text is read once and nothing of it is shuffled.
The benchmark travels with the tasks; it is taken in blocks of at most BLOCK_BYTES, whose findings are united per document.
Null or empty texts have no words, very long ones are read in full; an empty benchmark leaves all documents clean, an empty table
gives an empty result; equal items count one by one. Columns beside doc_id, item_id and text are not read.
"""

from __future__ import annotations

import hashlib
import re
from collections import defaultdict
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import byte_texts, empty_text, map_text, schema_of

WORDS = re.compile(rb"[0-9a-z\x80-\xff]+")
LOWER = bytes(c + 32 if 65 <= c < 91 else c for c in range(256))
BLOCK_BYTES = 32 << 20


def words(data: bytes) -> list[bytes]:
    return WORDS.findall(data.translate(LOWER))


class Suffixes:
    """The suffix array of one shard, kept to suffixes whose first words start some test window."""

    def __init__(self, ids: np.ndarray, depth: int, begins) -> None:
        self.ids = np.concatenate([ids, np.zeros(depth, ids.dtype)])
        self.at = begins(self.ids, len(ids))
        rows = self.ids[self.at[:, None] + np.arange(depth)].astype(">u4")
        self.keys = np.ascontiguousarray(rows).view(f"S{4 * depth}").reshape(-1)
        order = np.argsort(self.keys, kind="stable")
        self.at, self.keys = self.at[order], self.keys[order]

    def ranges(self, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return np.searchsorted(self.keys, low, "left"), np.searchsorted(self.keys, high, "right")


class Tests:
    """The benchmark's windows: `window` consecutive words, or all words of a shorter item. With `placed`, also where each
    window stands: words of all items are numbered on, with a gap after each item."""

    def __init__(self, items: list[tuple], window: int, placed: bool = False) -> None:
        self.vocabulary: dict[bytes, int] = {}
        self.depth = window
        owners: dict[tuple, set] = defaultdict(set)
        stands: dict[tuple, list[int]] = defaultdict(list)
        self.names, self.begin = [str(item) for item, _ in items], [0]
        for item, text in items:
            found = words((text or "").encode())
            ids = [self.vocabulary.setdefault(w, len(self.vocabulary) + 1) for w in found]
            for i in range(max(1, len(ids) - window + 1) if ids else 0):
                owners[tuple(ids[i : i + window])].add(item)
                if placed:
                    stands[tuple(ids[i : i + window])].append(self.begin[-1] + i)
            self.begin.append(self.begin[-1] + len(ids) + 1)
        self.windows = list(owners)
        self.stands = [np.array(stands[w], np.int64) for w in self.windows] if placed else []
        self.owners = [sorted(map(str, owners[w])) for w in self.windows]
        self.sizes = np.array([len(w) for w in self.windows], np.int64)
        pad = lambda w, fill: np.array(list(w) + [fill] * (window - len(w)), ">u4").tobytes()
        self.low = np.array([pad(w, 0) for w in self.windows], f"S{4 * window}")
        self.high = np.array([pad(w, 2**32 - 1) for w in self.windows], f"S{4 * window}")
        self.lead = int(min(self.sizes.min(initial=window), 3))
        self.bits = [np.zeros(1 << 22, bool) for _ in range(self.lead)]
        for w in self.windows:
            for j in range(self.lead):
                self.bits[j][self.mixed(np.array([w[: j + 1]]))] = True

    @staticmethod
    def mixed(rows: np.ndarray) -> np.ndarray:
        code = np.zeros(len(rows), np.uint64)
        for j in range(rows.shape[1]):
            code = (code + rows[:, j].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        return (code >> np.uint64(42)).astype(np.int64)

    def begins(self, ids: np.ndarray, n: int) -> np.ndarray:
        """Places where a window may begin: by a hashed look-up of one, two and three words (never misses one)."""
        at = np.flatnonzero(ids[:n])
        for j in range(1, self.lead):
            at = at[self.bits[j][self.mixed(ids[at[:, None] + np.arange(j + 1)])]]
        return at

    def found(self, shard: list[list[bytes]]) -> tuple[np.ndarray, int, np.ndarray, np.ndarray]:
        """(first word of each document, words in all, place of each hit, its window): each place at which a window occurs."""
        sizes = np.array([len(w) for w in shard], np.int64)
        starts = np.concatenate([[0], np.cumsum(sizes + 1)])  # a 0 after each document: no window crosses it
        ids = np.zeros(int(starts[-1]), np.int32)
        for s, found in zip(starts.tolist(), shard, strict=False):
            ids[s : s + len(found)] = np.fromiter(map(self.vocabulary.get, found, repeat(0)), np.int32, len(found))
        if not self.windows:
            return starts, len(ids), np.zeros(0, np.int64), np.zeros(0, np.int64)
        array = Suffixes(ids, self.depth, self.begins)
        lo, hi = array.ranges(self.low, self.high)
        which = np.repeat(np.arange(len(lo)), hi - lo)
        at = array.at[np.repeat(lo, hi - lo) + np.arange(len(which)) - np.repeat(np.cumsum(hi - lo) - (hi - lo), hi - lo)]
        return starts, len(ids), at, which

    def search(self, shard: list[list[bytes]]) -> tuple[list[list[tuple[int, int]]], list[set[str]]]:
        """Per document of the shard: its hit stretches (from, to) of words, merged, and the items whose windows occur."""
        hits: list[list[tuple[int, int]]] = [[] for _ in shard]
        items: list[set[str]] = [set() for _ in shard]
        starts, n, at, which = self.found(shard)
        if not len(which):
            return hits, items
        cover = np.zeros(n + 1, np.int64)
        np.add.at(cover, at, 1)
        np.add.at(cover, at + self.sizes[which], -1)
        edge = np.diff(np.concatenate([[0], (np.cumsum(cover) > 0).astype(np.int8)]))
        begin, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        doc = np.searchsorted(starts, begin, side="right") - 1
        for d, a, b in zip(doc.tolist(), (begin - starts[doc]).tolist(), (end - starts[doc]).tolist(), strict=True):
            hits[d].append((a, b))
        doc = np.searchsorted(starts, at, side="right") - 1
        for d, w in np.unique(np.column_stack([doc, which]), axis=0).tolist():
            items[d].update(self.owners[w])
        return hits, items

    def longest(self, shard: list[list[bytes]]) -> list[tuple[str, int, int, int]]:
        """(item, length, document of the shard, word) of the longest run of words that each item and a document share, at
        least one window long. Windows that follow one another in both text and item make one run; needs `placed`."""
        best = np.zeros(len(self.names), np.int64)
        where = np.zeros((len(self.names), 2), np.int64)
        starts, _, at, which = self.found(shard)
        order = np.lexsort((which, at))
        begin, ended, runs, last = np.array(self.begin), np.zeros(0, np.int64), np.zeros(0, np.int64), -2
        for place, w in zip(at[order].tolist(), which[order].tolist(), strict=True):
            stands, size = self.stands[w], int(self.sizes[w])
            run = np.ones(len(stands), np.int64)
            if size == self.depth:  # one such window a place; a shorter one is its whole item and goes no farther
                if place == last + 1:
                    i = np.minimum(np.searchsorted(ended, stands - 1), len(ended) - 1)
                    run += np.where(ended[i] == stands - 1, runs[i], 0)
                ended, runs, last = stands, run, place
            row = np.searchsorted(begin, stands, side="right") - 1
            length = run + size - 1
            more = np.flatnonzero(length > best[row])
            more = more[np.argsort(length[more], kind="stable")]  # the longest of an item is written last
            d = int(np.searchsorted(starts, place, side="right")) - 1
            best[row[more]] = length[more]
            where[row[more]] = np.column_stack([np.full(len(more), d), place - starts[d] - run[more] + 1])
        out: dict[str, tuple[int, int, int]] = {}
        for row in np.flatnonzero(best).tolist():
            d, a = where[row].tolist()
            out[self.names[row]] = max(out.get(self.names[row], (0, 0, 0)), (int(best[row]), -d, -a))
        return [(item, n, -d, -a) for item, (n, d, a) in sorted(out.items())]


def blocks(benchmark: DataFrame, limit: int) -> list[DataFrame]:
    """The benchmark, in as many parts of equal hash as keep each under the limit."""
    held = benchmark.select(F.col("item_id"), F.coalesce("text", F.lit("")).alias("text"))
    size = held.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = -(-size * 2 // limit) if size > limit else 1
    return [held] if n == 1 else [held.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k) for k in range(n)]


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = 10, limit: int = BLOCK_BYTES) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated."""
    parts = [_searched(docs, part, window) for part in blocks(benchmark, limit)]
    if len(parts) == 1:
        found = parts[0]
    else:
        both = parts[0]
        for part in parts[1:]:
            both = both.unionAll(part)
        found = both.groupBy("row", "doc_id").agg(F.max("n_words").alias("n_words"), F.flatten(F.collect_list("hits")).alias("hits"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("items"))
    covered = F.size(F.array_distinct(F.flatten(F.transform("hits", lambda h: F.sequence(h[0], h[1] - 1))))) if len(parts) > 1 else F.aggregate("hits", F.lit(0), lambda s, h: s + h[1] - h[0])
    return found.select(
        "doc_id",
        "n_words",
        covered.cast("long").alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", F.array_sort("items")), 256).alias("items_sha256"),
        (F.size("items") > 0).alias("contaminated"),
    )


def _searched(docs: DataFrame, part: DataFrame, window: int) -> DataFrame:
    held = [(r[0], r[1]) for r in part.collect()]

    def make():
        tests = Tests(held, window)

        def kernel(batch):
            shard = [words(t) for t in byte_texts(batch)]
            hits, items = tests.search(shard)
            return {"row": batch.column("row"), "doc_id": batch.column("doc_id"), "n_words": [len(w) for w in shard], "hits": [[list(h) for h in x] for x in hits], "items": [sorted(x) for x in items]}

        return kernel

    # the row's number keeps repeated rows apart where the findings of several blocks meet
    numbered = empty_text(docs).withColumn("row", F.monotonically_increasing_id())
    return map_text(numbered, "row long, doc_id long, n_words long, hits array<array<int>>, items array<string>", make)


def longest_matches(docs: DataFrame, benchmark: DataFrame, window: int = 10, limit: int = BLOCK_BYTES) -> DataFrame:
    """item_id, length, doc_id, word: the longest run of words that each item shares with a document, over all shards."""
    out = None
    for part in blocks(benchmark, limit):
        held = [(r[0], r[1]) for r in part.collect()]

        def make(held=held):
            tests = Tests(held, window, placed=True)

            def kernel(batch):
                ids, texts = batch.column("doc_id").to_pylist(), list(byte_texts(batch))
                order = sorted(range(len(ids)), key=lambda i: (ids[i] is not None, ids[i]))  # equal lengths: the smallest id
                found, ids = tests.longest([words(texts[i]) for i in order]), [ids[i] for i in order]
                return {"item_id": [f[0] for f in found], "length": [f[1] for f in found], "doc_id": [ids[f[2]] for f in found], "word": [f[3] for f in found]}

            return kernel

        one = map_text(empty_text(docs), "item_id string, length long, doc_id long, word long", make)
        out = one if out is None else out.unionAll(one)
    best = F.min(F.struct((-F.col("length")).alias("l"), "doc_id", "word")).alias("b")
    return out.groupBy("item_id").agg(best).select("item_id", (-F.col("b.l")).alias("length"), "b.doc_id", "b.word")


def clean(docs: DataFrame, benchmark: DataFrame, window: int = 10, limit: int = BLOCK_BYTES) -> DataFrame:
    """The rows without a hit, with all their columns; nothing is shuffled."""
    for part in blocks(benchmark, limit):
        docs = _without(docs, part, window)
    return docs


def _without(docs: DataFrame, part: DataFrame, window: int) -> DataFrame:
    held = [(r[0], r[1]) for r in part.collect()]

    def make():
        tests = Tests(held, window)

        def kernel(batch):
            keep = pa.array([not x for x in tests.search([words(t) for t in byte_texts(batch)])[1]], pa.bool_())
            return {name: batch.column(name).filter(keep) for name in batch.schema.names}

        return kernel

    return map_text(docs, schema_of(docs), make)
