"""Near-duplicates by min-max hashing.

Each of `permutations` linear permutations of the shingle hashes is evaluated once and gives two values, its minimum and
its maximum, both equal for two sets with the probability of their resemblance. Bands of `rows` values make bucket keys.
Sets that are equal are met by digest first, and only one document of each goes on. Links are looked for in steps that
never emit all pairs of a bucket: first every document is held against the first of its buckets that it meets most often;
then, in buckets that still hold several components, against members chosen anew each turn. What cross-component pairs are
then left are all looked at: pairs of small buckets by a join, those of larger ones inside tasks, which give only links.
Every link is confirmed on the full sets. Of pairs at the threshold of 0.8 the default of 64 bands of 8 values misses
8 in a million, and fast fewer above it.

A document's set: distinct sequences of `shingle` words; with fewer words, all of them as one; without words (or text)
the set is empty and linked with nothing; very long texts count in full. Rows with a null doc_id are linked with nothing; rows
that share a doc_id and a set share a component, of different texts under one doc_id the smallest in order is linked. An
empty table gives an empty result; columns beside doc_id and text are not read, whatever their names.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import byte_texts, discard, empty_text, map_text, stored
from .substring import WORDS, Hashes, joined, sequences

LOWER = bytes(c + 32 if 65 <= c < 91 else c for c in range(256))
PERMUTATIONS, ROWS = 256, 8


def shingles(text: bytes, size: int, hashes: Hashes) -> np.ndarray:
    """The document's set as sorted 64-bit hashes."""
    words = WORDS.findall(text.translate(LOWER))
    h = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    return np.unique(sequences(h, min(size, len(h)))) if len(h) else h


class Permutations:
    def __init__(self, count: int, rows: int, seed: int = 20) -> None:
        rng = np.random.default_rng(seed)
        self.a = rng.integers(0, 1 << 32, count, np.uint32) | np.uint32(1)
        self.b = rng.integers(0, 1 << 32, count, np.uint32)
        bands = 2 * count // rows
        self.order = rng.permutation(2 * count)[: bands * rows].reshape(bands, rows)
        self.salt = rng.integers(0, 1 << 63, bands, np.uint64)

    def signature(self, items: np.ndarray, step: int = 2048) -> np.ndarray:
        """Minima, then maxima, under each permutation."""
        x = (items >> np.uint64(32)).astype(np.uint32)
        low, high = np.full(len(self.a), 2**32 - 1, np.uint32), np.zeros(len(self.a), np.uint32)
        for i in range(0, len(x), step):
            part = x[i : i + step, None] * self.a + self.b
            low, high = np.minimum(low, part.min(axis=0)), np.maximum(high, part.max(axis=0))
        return np.concatenate([low, high])

    def keys(self, signature: np.ndarray) -> np.ndarray:
        key, values = self.salt, signature[self.order].astype(np.uint64)
        for j in range(values.shape[1]):
            key = joined(key, values[:, j])
        return key.view(np.int64)


def _profile(docs: DataFrame, shingle: int, permutations: int, rows: int) -> DataFrame:
    """doc_id, n_shingles, digest of the set, band keys."""

    def make():
        hashes, perms = Hashes(), Permutations(permutations, rows)

        def kernel(batch):
            sets = [shingles(t, shingle, hashes) for t in byte_texts(batch)]
            return {
                "doc_id": batch.column("doc_id"),
                "n_shingles": [len(s) for s in sets],
                "digest": [xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None for s in sets],
                "keys": [perms.keys(perms.signature(s)) if len(s) else None for s in sets],
            }

        return kernel

    return map_text(empty_text(docs), "doc_id long, n_shingles long, digest binary, keys array<long>", make)


def _sets(docs: DataFrame, shingle: int) -> DataFrame:
    def make():
        hashes = Hashes()
        return lambda batch: {"doc_id": batch.column("doc_id"), "items": [shingles(t, shingle, hashes).tobytes() for t in byte_texts(batch)]}

    return map_text(docs, "doc_id long, items binary", make)


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) with 100 * intersection >= percent * union, on full sets."""
    left = sets.select(F.col("doc_id").alias("a"), F.col("items").alias("x"))
    right = sets.select(F.col("doc_id").alias("b"), F.col("items").alias("y"))
    small, large = F.least(F.length("x"), F.length("y")), F.greatest(F.length("x"), F.length("y"))
    both = pairs.select("a", "b").join(left, "a").join(right, "b").where(100 * small >= percent * large)

    def make():
        def kernel(batch):
            ok = []
            for x, y in zip(batch.column("x").to_pylist(), batch.column("y").to_pylist(), strict=True):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                n = len(np.intersect1d(x, y, assume_unique=True))
                ok.append(100 * n >= percent * (len(x) + len(y) - n))
            return {"a": batch.column("a"), "b": batch.column("b"), "ok": ok}

        return kernel

    return map_text(both.select("a", "b", "x", "y"), "a long, b long, ok boolean", make, "x").where("ok").select("a", "b")


def components(edges: DataFrame) -> DataFrame:
    """id, comp (smallest id reachable) of all ids in edges (a, b).

    Every node keeps an edge to its smallest neighbour and hands its other smaller neighbours to that one, until each has
    one smaller neighbour; then paths are halved until they end at the roots.
    """
    now = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    while now.groupBy("a").count().where("count > 1").limit(1).count():
        least = now.groupBy("a").agg(F.min("b").alias("m"))
        ends = now.join(least, "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.greatest("b", "m").alias("a"), F.least("b", "m").alias("b")))).alias("e"))
        new = stored(ends.select("e.a", "e.b").where("a <> b").distinct(), "edges")
        discard(now)
        now = new
    while True:
        up = now.select(F.col("a").alias("b"), F.col("b").alias("top"))
        jumped = now.join(up, "b", "left")
        if not jumped.where("top IS NOT NULL").limit(1).count():
            break
        new = stored(jumped.select("a", F.coalesce("top", "b").alias("b")), "edges")
        discard(now)
        now = new
    roots = now.select(F.col("b").alias("id")).distinct().select("id", F.col("id").alias("comp"))
    return now.select(F.col("a").alias("id"), F.col("b").alias("comp")).unionAll(roots)


class _Linker:
    """The links found so far: components, pairs that were tried, and the rows of buckets that still hold several components."""

    def __init__(self, rows: DataFrame, sets: DataFrame, percent: int) -> None:
        self.rows, self.sets, self.percent = rows, sets, percent
        self.labels, self.tried, self.fresh = None, None, True

    def narrow(self) -> int:
        """Keep rows (key, id, n, comp, size, main, most) of buckets with several components, main the largest one, of `most` documents;
        the number of their cross-component pairs."""
        if self.labels is None:
            rows = self.rows.select("key", "id", "n", F.col("id").alias("comp"))
        else:
            rows = self.rows.select("key", "id", "n").join(self.labels, "id", "left").select("key", "id", "n", F.coalesce("comp", "id").alias("comp"))
        per = rows.groupBy("key", "comp").agg(F.count(F.lit(1)).alias("k"), F.min("n").alias("lo"), F.max("n").alias("hi"))
        top = F.max(F.struct("k", "comp"))
        sums = per.groupBy("key").agg(F.sum("k").alias("size"), F.sum(F.col("k") * F.col("k")).alias("q"), F.count(F.lit(1)).alias("comps"), F.min("lo").alias("lo"), F.max("hi").alias("hi"), top.alias("top"))
        sums = sums.where((F.col("comps") > 1) & ((F.col("size") > 2) | (100 * F.col("lo") >= self.percent * F.col("hi"))))
        sums = stored(sums.select("key", "size", (F.col("size") * F.col("size") - F.col("q")).alias("p"), F.col("top.comp").alias("main"), F.col("top.k").alias("most")), "mixed")
        total = sums.agg(F.sum("p")).first()[0] or 0
        old, self.rows = self.rows, stored(rows.join(sums.drop("p"), "key"), "rows")
        discard(old)
        discard(sums)
        return total // 2

    def link(self, pairs: DataFrame) -> None:
        """Confirm those of the pairs (a, b) that were not tried before, and merge components."""
        if self.tried is not None:
            pairs = pairs.join(self.tried, ["a", "b"], "left_anti")
        pairs = stored(pairs.select("a", "b"), "pairs")
        self.tried = pairs if self.tried is None else self.tried.unionAll(pairs)
        self.merge(stored(confirmed(pairs, self.sets, self.percent), "links"))

    def merge(self, good: DataFrame) -> None:
        """Take confirmed links, a stored table that is not needed after, into the components."""
        if self.labels is None:
            self.labels = stored(components(good), "labels")
            discard(good)
            return
        before = self.labels
        of = lambda c: self.labels.select(F.col("id").alias(c), F.col("comp").alias(f"c{c}"))
        raised = good.join(of("a"), "a", "left").join(of("b"), "b", "left").select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b")).where("a <> b")
        merged = components(raised).select(F.col("id").alias("comp"), F.col("comp").alias("top"))
        alone = merged.select(F.col("comp").alias("id"), F.col("comp")).join(self.labels, "id", "left_anti")
        self.labels = stored(self.labels.unionAll(alone.select("id", "comp")).join(merged, "comp", "left").select("id", F.coalesce("top", "comp").alias("comp")), "labels")
        discard(good)
        discard(before)

    def star(self, turn: int, tries: int = 3) -> None:
        """Every document against members of its buckets chosen by a hash of this turn: of each other component the `tries` met most."""
        heads = self.rows.groupBy("key").agg(F.min_by(F.struct(F.col("id").alias("c"), F.col("comp").alias("cc"), F.col("n").alias("m")), F.xxhash64("id", F.lit(turn))).alias("h"))
        heads = stored(heads.select("key", "h.c", "h.cc", "h.m"), "heads")
        met = self.rows.join(heads, "key").where("comp <> cc").where(100 * F.least("n", "m") >= self.percent * F.greatest("n", "m"))
        met = met.groupBy("id", "cc", "c").agg(F.count(F.lit(1)).alias("k"))  # a document has as many rows here as bands at most
        met = met.groupBy("id", "cc").agg(F.slice(F.sort_array(F.collect_list(F.struct("k", "c")), asc=False), 1, tries).alias("cs"))
        self.link(met.select("id", F.explode("cs").alias("x")).select(*_pair("id", "x.c")).distinct())
        discard(heads)

    def small(self, most: int) -> None:
        """All cross-component pairs of buckets of at most `most` documents."""
        rows = self.rows.where(F.col("size") <= most)
        x, y = rows.alias("x"), rows.alias("y")
        alike = 100 * F.least("x.n", "y.n") >= self.percent * F.greatest("x.n", "y.n")
        self.link(x.join(y, F.expr("x.key = y.key AND x.id < y.id AND x.comp <> y.comp")).where(alike).select(F.col("x.id").alias("a"), F.col("y.id").alias("b")).distinct())

    def large(self, few: int, chunk: int = 1024) -> bool:
        """Cross-component links of larger buckets, on full sets inside tasks; False if no such bucket is left.

        Of every document's buckets the largest is taken in a turn and is then done with, so that a set does not move once for
        each of its bands: what a turn links is out of the others. Documents of a bucket are cut into chunks, and a task holds
        two at most. Two chunks of the main component need not meet.
        """
        rows = self.rows.where(F.col("size") > few)
        turn = rows.groupBy("id").agg(F.max(F.struct("size", "key")).alias("m")).select("m.key").distinct()
        turn = stored(turn, "turn")
        if not turn.limit(1).count():
            return False
        now = rows.join(turn, "key").withColumn("others", F.ceil((F.col("size") - F.col("most")) / chunk).cast("int")).withColumn("mains", F.ceil(F.col("most") / chunk).cast("int"))
        deal = lambda n: F.pmod(F.xxhash64("id"), F.col(n)).cast("int")
        own = F.when(F.col("comp") == F.col("main"), F.col("others") + deal("mains")).otherwise(deal("others"))
        met = F.when(F.col("own") >= F.col("others"), F.sequence(F.lit(0), F.col("others") - 1)).otherwise(F.sequence(F.lit(0), F.col("others") + F.col("mains") - 1))
        part = F.explode(F.transform(met, lambda j: F.struct(F.least(j, F.col("own")).alias("i"), F.greatest(j, F.col("own")).alias("j"))))
        spread = now.withColumn("own", own).withColumn("part", part).select("key", "part", "id", "comp")
        percent = self.percent

        def run(pdf: pd.DataFrame) -> pd.DataFrame:
            found = cross_links(pdf["id"].tolist(), pdf["comp"].tolist(), [np.frombuffer(x, np.uint64) for x in pdf["items"]], percent)
            return pd.DataFrame(found, columns=["a", "b"], dtype="int64")

        held = spread.join(self.sets.withColumnRenamed("doc_id", "id"), "id")
        self.merge(stored(held.groupBy("key", "part").applyInPandas(run, "a long, b long").distinct(), "links"))
        old, self.rows = self.rows, stored(self.rows.where(F.col("size") > few).join(turn, "key", "left_anti"), "rows")
        discard(old)
        discard(turn)
        return True


def cross_links(ids: list[int], comps: list[int], sets: list[np.ndarray], percent: int) -> list[tuple[int, int]]:
    """Links that join the components of a few documents as far as any links do."""
    top = {c: c for c in comps}

    def root(c: int) -> int:
        while top[c] != c:
            top[c] = top[top[c]]
            c = top[c]
        return c

    sizes = np.array([len(s) for s in sets])
    flat, starts = np.concatenate(sets), np.cumsum(sizes) - sizes
    often = {c: comps.count(c) for c in top}
    most = max(often, key=often.get)
    out = []
    for i in sorted(range(len(ids)), key=lambda i: comps[i] == most):  # those of the largest component are met by the others
        if comps[i] == most and len(top) > 1 and i:
            break
        roots = np.array([root(c) for c in comps])
        own = sets[i]
        spot = np.minimum(np.searchsorted(own, flat), len(own) - 1)
        shared = np.add.reduceat((own[spot] == flat).astype(np.int64), starts)
        good = (100 * shared >= percent * (sizes + len(own) - shared)) & (roots != root(comps[i]))
        for j in np.flatnonzero(good).tolist():
            if root(comps[j]) != root(comps[i]):
                top[max(root(comps[i]), root(comps[j]))] = min(root(comps[i]), root(comps[j]))
                out.append((min(ids[i], ids[j]), max(ids[i], ids[j])))
    return out


def _pair(x, y):
    return F.least(x, y).alias("a"), F.greatest(x, y).alias("b")


def near_duplicates(docs: DataFrame, shingle: int = 2, percent: int = 80, permutations: int = PERMUTATIONS, rows: int = ROWS, turns: int = 2, few: int = 8) -> DataFrame:
    """doc_id, n_shingles, component_id, kept."""
    profile = stored(_profile(docs, shingle, permutations, rows), "profile")
    firsts = profile.where("doc_id IS NOT NULL AND digest IS NOT NULL").groupBy("digest").agg(F.min_by(F.struct("doc_id", "n_shingles", "keys"), "doc_id").alias("f"))
    firsts = stored(firsts.select("digest", F.col("f.doc_id").alias("id"), F.col("f.n_shingles").cast("int").alias("n"), F.col("f.keys").alias("keys")), "firsts")
    spread = firsts.select("id", "n", F.explode("keys").alias("key"))
    busy = spread.groupBy("key").agg(F.count(F.lit(1)).alias("size"), F.min(F.struct("id", "n")).alias("f"), F.max("n").alias("hi"), F.min("n").alias("lo")).where("size > 1")
    busy = busy.where((F.col("size") > 2) | (100 * F.col("lo") >= percent * F.col("hi")))
    busy = stored(busy.select("key", F.col("f.id").alias("c"), F.col("f.n").alias("m")), "busy")  # by itself, so that the join can split the rows of a full bucket
    met = stored(spread.join(busy, "key").select("key", "id", "n", "c", "m"), "buckets")
    discard(busy)
    involved = met.select(F.col("id").alias("doc_id")).distinct()
    sets = stored(_sets(empty_text(docs).join(involved, "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text")), shingle), "sets")
    linker = _Linker(met, sets, percent)
    alike = 100 * F.least("n", "m") >= percent * F.greatest("n", "m")
    first = met.where("id <> c").where(alike).groupBy("id", "c").agg(F.count(F.lit(1)).alias("k")).groupBy("id").agg(F.max_by("c", F.struct("k", -F.col("c"))).alias("c"))
    linker.link(first.select(*_pair("id", "c")).distinct())
    for turn in range(turns):
        if linker.narrow():
            linker.star(turn)
    if linker.narrow():
        linker.small(few)
        while linker.narrow() and linker.large(few):  # a document leaves one of its buckets each turn
            pass
    ids = firsts.select("digest", "id").join(linker.labels, "id", "left").select("digest", F.coalesce("comp", "id").alias("comp"))
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("comp", "doc_id")).alias("component_id")
    return profile.select("doc_id", "n_shingles", "digest").join(ids, "digest", "left").select("doc_id", "n_shingles", component).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))
