"""Sets (id, elem): exact resemblance and dot-product joins, and their signature counterparts.

Equal sets are collapsed first; pairs are pairs of representatives, with the sizes of their classes.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import PRIME, draw_permutations, permutation_maxima, set_signatures
from ..functions.metrics import RESEMBLANCE
from ..functions.params import collision, dot_to_resemblance


def classes(sets: DataFrame) -> DataFrame:
    """(id, rep): the smallest id with the same elements. Equality is by size and four 64-bit sums of hashes."""
    marks = [F.sum(F.xxhash64("elem", F.lit(s)).cast("decimal(38,0)")).alias(f"s{s}") for s in range(4)]
    marked = sets.groupBy("id").agg(F.count(F.lit(1)).alias("n"), *marks)
    keys = ["n", *[f"s{s}" for s in range(4)]]
    reps = marked.groupBy(*keys).agg(F.min("id").alias("rep"))
    return marked.join(reps, keys).select("id", "rep", "n")


def representatives(sets: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(membership, the sets of the representatives)."""
    member = classes(sets)
    return member, sets.join(member.where("id = rep").select("id"), "id", "left_semi")


def as_arrays(sets: DataFrame, scattered: bool = False) -> DataFrame:
    """(id, elems); scattered: a set's elements lie far apart, so they are moved as they are and not as lists of one."""
    return (sets.repartition("id") if scattered else sets).groupBy("id").agg(F.collect_set("elem").alias("elems"))


def verified(pairs: DataFrame, sets: DataFrame, threshold: float) -> DataFrame:
    """(a, b, shared, resemblance) of pairs (a, b) on the full sets."""
    whole = as_arrays(sets)
    both = pairs.join(whole.select(F.col("id").alias("a"), F.col("elems").alias("x")), "a").join(whole.select(F.col("id").alias("b"), F.col("elems").alias("y")), "b")
    shared = F.size(F.array_intersect("x", "y"))
    rows = both.select("a", "b", shared.cast("long").alias("shared"), (F.size("x") + F.size("y")).alias("total"))
    return rows.select("a", "b", "shared", (F.col("shared") / (F.col("total") - F.col("shared"))).alias("resemblance")).where(F.col("resemblance") >= threshold)


def resemblance_join(sets: DataFrame, threshold: float) -> DataFrame:
    """All pairs a < b of resemblance at least `threshold`, exactly.

    Two such sets share one of the rarest elements of each: of a set of n, the first n - ceil(threshold * n) + 1 in order
    of document frequency. Only those are joined, so frequent elements bring no pairs together.
    """
    often = sets.groupBy("elem").agg(F.count(F.lit(1)).alias("df"))
    ranked = sets.join(often, "elem").withColumn("rank", F.row_number().over(Window.partitionBy("id").orderBy("df", "elem")))
    size = sets.groupBy("id").agg(F.count(F.lit(1)).alias("n"))
    prefix = ranked.join(size, "id").where(F.col("rank") <= F.col("n") - F.ceil(F.col("n") * threshold - 1e-9) + 1).select("id", "elem", "n")
    x, y = prefix.alias("x"), prefix.alias("y")
    close = F.least("x.n", "y.n") >= threshold * F.greatest("x.n", "y.n") - 1e-9
    pairs = x.join(y, F.expr("x.elem = y.elem AND x.id < y.id")).where(close).select(F.col("x.id").alias("a"), F.col("y.id").alias("b")).distinct()
    return verified(pairs, sets, threshold)


def signature_join(sets: DataFrame, threshold: float, k: int, l: int, seed: int) -> DataFrame:  # noqa: E741
    """The same pairs, of those that share a bucket of the permutation-maxima index.

    A pair is taken in the first table in which it meets, so that many near copies are not listed once for each table; that
    table follows from the two rows of keys, which are small.
    """
    maxima = permutation_maxima(sets, draw_permutations(k, l, seed))
    keyed = maxima.select("id", F.array(*[F.xxhash64(*[f"m{t * k + i}" for i in range(k)]) for t in range(l)]).alias("keys"))
    size = sets.groupBy("id").agg(F.count(F.lit(1)).alias("n"))
    keyed = keyed.join(size, "id")
    spread = keyed.select("id", "n", "keys", F.posexplode("keys").alias("tbl", "key"))
    x, y = spread.alias("x"), spread.alias("y")
    close = F.least("x.n", "y.n") >= threshold * F.greatest("x.n", "y.n") - 1e-9
    first = F.array_position(F.zip_with("x.keys", "y.keys", lambda a, b: a == b), True) == F.col("x.tbl") + 1
    pairs = x.join(y, F.expr("x.tbl = y.tbl AND x.key = y.key AND x.id < y.id")).where(close & first).select(F.col("x.id").alias("a"), F.col("y.id").alias("b"))
    return verified(pairs, sets, threshold)


def meets(pairs: DataFrame, sets: DataFrame, settings: list[tuple[int, int, int]]) -> DataFrame:
    """pairs (a, b) with `met`: for each setting (k, l, seed), whether the permutation-maxima index puts both into one bucket. These
    are the pairs that `signature_join` finds, if they pass its threshold; only sets in a pair need keys, all settings in one pass.
    """
    held = pairs.select(F.explode(F.array("a", "b")).alias("id")).distinct()
    own = sets.join(held, "id", "left_semi")
    draws = [draw_permutations(k, n, seed) for k, n, seed in settings]
    maxima = permutation_maxima(own, [d for one in draws for d in one])
    keys, at = [], 0
    for k, n, _ in settings:
        keys.append(F.array(*[F.xxhash64(*[f"m{at + t * k + i}" for i in range(k)]) for t in range(n)]))
        at += k * n
    keyed = maxima.select("id", F.array(*keys).alias("keys"))
    both = pairs.join(keyed.select(F.col("id").alias("a"), F.col("keys").alias("x")), "a").join(keyed.select(F.col("id").alias("b"), F.col("keys").alias("y")), "b")
    shared = lambda x, y: F.exists(F.zip_with(x, y, lambda p, q: p == q), lambda same: same)
    return both.select("a", "b", F.zip_with("x", "y", shared).alias("met"))


def containment(queries: DataFrame, sets: DataFrame) -> DataFrame:
    """(qid, id, shared, share): how much of a query's set each set holds, for sets that share something."""
    n = queries.groupBy("id").agg(F.count(F.lit(1)).alias("n")).withColumnRenamed("id", "qid")
    asked = queries.withColumnRenamed("id", "qid")
    shared = asked.join(sets, "elem").groupBy("qid", "id").agg(F.count(F.lit(1)).alias("shared"))
    return shared.join(n, "qid").select("qid", "id", "shared", (F.col("shared") / F.col("n")).alias("share"))


def weight_groups(sets: DataFrame, base: float = 2.0) -> DataFrame:
    """(id, weight, grp): floor of the logarithm of the number of elements."""
    return sets.groupBy("id").agg(F.count(F.lit(1)).alias("weight")).withColumn("grp", F.floor(F.ln(F.col("weight")) / math.log(base) + 1e-12).cast("int"))


def dot_exact(queries: DataFrame, sets: DataFrame, least: int) -> DataFrame:
    """(qid, id, dot) of sets that share at least `least` elements with a query."""
    both = queries.withColumnRenamed("id", "qid").join(sets, "elem").where("qid <> id")
    return both.groupBy("qid", "id").agg(F.count(F.lit(1)).alias("dot")).where(F.col("dot") >= least)


#: The longest keys of a dot search.
DEEPEST = 8
#: Tables a word has bits of.
WORD = 62


def group_count(base: float) -> int:
    """Weight groups of sets of up to 2^40 elements."""
    return math.ceil(40 * math.log(2) / math.log(base))


def dot_plan(least: int, l: int, base: float = 2.0, success: float = 0.95) -> dict[tuple[int, int], int]:  # noqa: E741
    """Key length for each pair of weight groups that can share `least` elements; 0: even single hashes would miss too many."""
    plan, groups = {}, group_count(base)
    for g in range(groups):
        for h in range(g, groups):
            wide = [base ** (x + 1) for x in (g, h)]  # weights are below
            if min(wide) <= least:
                continue
            low = dot_to_resemblance(least, *(max(w - 1, least) for w in wide))
            plan[g, h] = plan[h, g] = max((k for k in range(1, DEEPEST + 1) if collision(low, k, l) >= success), default=0)
    return plan


def dot_postings(sets: DataFrame, plan: dict[tuple[int, int], int], l: int, seed: int, base: float = 2.0) -> DataFrame:  # noqa: E741
    """(elem, id, grp, b0, b1, ..., k2, k3, ...): a row for each element of a set, with the keys that begin with it.

    A key of k permutations names k elements of the set, so sets that meet in a bucket share its first element, and a bucket is a part
    of that element's postings. A row has the tables of keys of one permutation, as bits of words, and the hashes of longer keys by length.
    """
    import numpy as np
    import pyarrow as pa

    used, groups = sorted({k for k in plan.values() if k}), np.arange(group_count(base))
    of_group = {k: np.isin(groups, [g for (g, _), x in plan.items() if x == k]) for k in used}
    planned = np.isin(groups, [g for g, _ in plan])
    draws = draw_permutations(DEEPEST, l, seed)
    words, longer = (-(-l // WORD) if 1 in used else 0), [k for k in used if k > 1]
    names = ["elem", "id", "grp", *[f"b{i}" for i in range(words)], *[f"k{k}" for k in longer]]

    def maxima(flat, at, t, i):
        a, b = draws[t * DEEPEST + i]
        image = ((flat & 0xFFFFFFFF) * a + b) % PRIME
        return image, np.maximum.reduceat(image, at)

    def bits(flat, at, of):
        """Words of the tables whose keys of one permutation are an element."""
        out = np.zeros((words, len(flat)), np.int64)
        for t in range(l):
            image, top = maxima(flat, at, t, 0)
            out[t // WORD] |= (image == top[of]).astype(np.int64) << (t % WORD)
        return out

    def keys(flat, at, of, k):
        """How many keys of k permutations begin with an element, and the hash of table and maxima of each."""
        first, made = np.empty((len(flat), l), bool), np.empty((len(flat), l), np.int64)
        for t in range(l):
            image, top = maxima(flat, at, t, 0)
            first[:, t] = image == top[of]
            key = np.full(len(at), t + 1, np.uint64)
            for i in range(k):
                top = maxima(flat, at, t, i)[1] if i else top
                key = (key ^ top.astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
                key ^= key >> np.uint64(29)
            made[:, t] = key.view(np.int64)[of]
        return first.sum(axis=1), made[first]

    def run(batches):
        for batch in batches:
            lists = batch.column("elems")
            weight = lists.value_lengths().to_numpy()
            grp = np.floor(np.log(np.maximum(weight, 1)) / math.log(base) + 1e-12).astype(np.int32)
            keep = (weight > 0) & planned[grp]
            if not keep.any():
                continue
            flat = lists.flatten().to_numpy()[np.repeat(keep, weight)]
            ids, weight, grp = batch.column("id").to_numpy()[keep], weight[keep], grp[keep]
            of = np.repeat(np.arange(len(ids)), weight)
            columns = [pa.array(flat), pa.array(ids[of]), pa.array(grp[of])]

            def ours(k):
                own = of_group[k][grp]
                return own[of], (flat[own[of]], np.concatenate([[0], np.cumsum(weight[own])[:-1]]), np.repeat(np.arange(own.sum()), weight[own]))

            if words:
                mine, rows = ours(1)
                made = np.zeros((words, len(flat)), np.int64)
                if mine.any():
                    made[:, mine] = bits(*rows)
                columns += [pa.array(x) for x in made]
            for k in longer:
                mine, rows = ours(k)
                sizes, values = np.zeros(len(flat), np.int32), np.empty(0, np.int64)
                if mine.any():
                    sizes[mine], values = keys(*rows, k)
                offsets = pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32())
                columns.append(pa.ListArray.from_arrays(offsets, pa.array(values), mask=pa.array(sizes == 0)))
            yield pa.RecordBatch.from_arrays(columns, names=names)

    return as_arrays(sets, True).mapInArrow(run, "elem long, id long, grp int" + "".join(f", b{i} long" for i in range(words)) + "".join(f", k{k} array<long>" for k in longer))


def dot_pairs(queries: DataFrame, sets: DataFrame, least: int, l: int, seed: int, base: float = 2.0, success: float = 0.95) -> DataFrame:  # noqa: E741
    """(qid, id, dot, met) of sets that share elements with a query and may share `least`: how many they share, and whether they meet in
    a bucket of their weight groups.

    In a pair of groups a dot product of `least` is a resemblance of known size at least. Each such pair gets the longest keys
    that still find it with the chance `success` in l tables of one drawing; where even single hashes would not, all that share an
    element meet. So each pair of groups has a threshold, a key length and tables of its own. Repeated elements count once.
    """
    plan, groups = dot_plan(least, l, base, success), group_count(base)
    lengths = F.array(*[F.lit(plan.get((g, h), -1)) for g in range(groups) for h in range(groups)])
    x, y = dot_postings(queries, plan, l, seed, base), dot_postings(sets, plan, l, seed, base)
    both = x.alias("x").join(y.alias("y"), "elem").where("x.id <> y.id").withColumn("k", F.element_at(lengths, F.col("x.grp") * groups + F.col("y.grp") + 1))
    met = F.when(F.col("k") == 0, True)
    for name in x.columns[3:]:
        own, other = F.col(f"x.{name}"), F.col(f"y.{name}")
        same = own.bitwiseAND(other) != 0 if name[0] == "b" else F.coalesce(F.arrays_overlap(own, other), F.lit(False))
        met = met.when((F.col("k") == (1 if name[0] == "b" else int(name[1:]))) & same, True)
    rows = both.where("k >= 0").select(F.col("x.id").alias("qid"), F.col("y.id").alias("id"), met.otherwise(False).alias("met"))
    return rows.groupBy("qid", "id").agg(F.count(F.lit(1)).alias("dot"), F.max("met").alias("met"))


def dot_search(queries: DataFrame, sets: DataFrame, least: int, l: int, seed: int, base: float = 2.0, success: float = 0.95) -> DataFrame:  # noqa: E741
    """(qid, id, dot): dot products by resemblance within pairs of weight groups, counted over all shared elements."""
    return dot_pairs(queries, sets, least, l, seed, base, success).where(F.col("met") & (F.col("dot") >= least)).select("qid", "id", "dot")


def resemblance_locate(queries: DataFrame, sets: DataFrame, r1: float, r2: float, k: int, l: int, seed: int) -> DataFrame:  # noqa: E741
    """(qid, hit, id, resemblance): ball location under a similarity. A set at least r1 like the query makes it answer with the
    index's chance, and what it answers is at least r2 like it; r2 < r1."""
    every = sets.unionByName(queries).distinct()
    sigs = set_signatures(every, k, l, seed)
    asked = sigs.join(queries.select("id").distinct(), "id", "left_semi").withColumnRenamed("id", "qid")
    pairs = asked.join(sigs, ["tbl", "key"]).where("qid <> id").select("qid", "id").distinct()
    whole = as_arrays(every)
    both = pairs.join(whole.withColumnRenamed("elems", "x"), "id").join(whole.select(F.col("id").alias("qid"), F.col("elems").alias("y")), "qid")
    ok = both.select("qid", "id", RESEMBLANCE.column(F.col("x"), F.col("y")).alias("resemblance")).where(RESEMBLANCE.within(F.col("resemblance"), r2))
    best = ok.groupBy("qid").agg(F.max_by(F.struct("id", "resemblance"), F.struct("resemblance", -F.col("id"))).alias("b"))
    ids = queries.select(F.col("id").alias("qid")).distinct()
    return ids.join(best, "qid", "left").select("qid", F.col("b").isNotNull().alias("hit"), F.col("b.id").alias("id"), F.col("b.resemblance").alias("resemblance"))
