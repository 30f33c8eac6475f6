"""Cost and accuracy measures; each is one aggregation over its input and gives (metric, value) rows unless said otherwise."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _rows(df: DataFrame, **named: Column) -> DataFrame:
    one = df.agg(*[c.cast("double").alias(k) for k, c in named.items()])
    return one.select(F.explode(F.array(*[F.struct(F.lit(k).alias("metric"), F.col(k).alias("value")) for k in named])).alias("m")).select("m.*")


def space(index: DataFrame) -> DataFrame:
    return _rows(index, entries=F.count(F.lit(1)), buckets=F.count_distinct(*[c for c in index.columns if c != "id"]))


def entries(index: DataFrame) -> DataFrame:
    return _rows(index, entries=F.count(F.lit(1)))


def hash_evaluations(k: int, l: int, queries: DataFrame) -> DataFrame:  # noqa: E741
    return _rows(queries, hash_evaluations=F.count(F.lit(1)) * k * l)


def _each(candidates: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, n) of all queries; candidates are pairs, or counted already."""
    counts = candidates if "n" in candidates.columns else candidates.groupBy("qid").agg(F.count(F.lit(1)).alias("n"))
    return queries.select("qid").join(counts, "qid", "left")


def distance_count(candidates: DataFrame, queries: DataFrame) -> DataFrame:
    """Verifications in all and on average over all queries; candidates (qid, id), or their numbers (qid, n)."""
    per = _each(candidates, queries)
    return _rows(per, distances=F.sum(F.coalesce("n", F.lit(0))), distances_per_query=F.avg(F.coalesce("n", F.lit(0))))


def oracle_calls(rungs: int, queries: DataFrame, mode: str) -> DataFrame:
    each = rungs if mode == "onepass" else rungs.bit_length()
    return _rows(queries, calls=F.count(F.lit(1)) * each)


def blocks(candidates: DataFrame, size: int) -> DataFrame:
    """(qid, blocks): distinct (table, block) that a query reads when each table's buckets lie in key order in blocks of `size` entries."""
    return candidates.groupBy("qid").agg(F.count_distinct("tbl", F.floor(F.col("pos") / size)).alias("blocks"))


def collisions(pairs: DataFrame, near: float, far: float) -> DataFrame:
    """pairs (dist, shared): near pairs that collide, and far ones."""
    hit = F.col("shared") > 0
    return _rows(pairs, good=F.count_if(hit & (F.col("dist") <= near)), near=F.count_if(F.col("dist") <= near), bad=F.count_if(hit & (F.col("dist") > far)), far=F.count_if(F.col("dist") > far))


def compared(found: DataFrame, truth: DataFrame) -> DataFrame:
    return truth.select("qid", F.col("dist").alias("best")).join(found.select("qid", "dist"), "qid", "left")


def error(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Mean of dist / best - 1 over answered queries with a best above 0; the others are counted."""
    both = compared(found, truth)
    rel = F.when((F.col("best") > 0) & F.col("dist").isNotNull(), F.col("dist") / F.col("best") - 1)
    return _rows(both, error=F.avg(rel), missed=F.count_if(F.col("dist").isNull()), queries=F.count(F.lit(1)))


def guarantee_rate(found: DataFrame, truth: DataFrame, eps: float) -> DataFrame:
    both = compared(found, truth)
    return _rows(both, guarantee_rate=F.avg(F.coalesce((F.col("dist") <= (1 + eps) * F.col("best") + 1e-12).cast("double"), F.lit(0.0))))


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of the true (qid, id) that were found; precision of what was found."""
    both = truth.select("qid", "id").withColumn("t", F.lit(1)).join(found.select("qid", "id").withColumn("f", F.lit(1)), ["qid", "id"], "full")
    hit = F.count_if(F.col("t").isNotNull() & F.col("f").isNotNull())
    return _rows(both, recall=hit / F.nullif(F.count("t"), F.lit(0)), precision=hit / F.nullif(F.count("f"), F.lit(0)))


def contract(answers: DataFrame, truth: DataFrame, r: float, eps: float) -> DataFrame:
    """Queries with a centre within r that got no answer, and queries that got one with all centres beyond (1 + eps) r."""
    both = truth.select("qid", F.col("dist").alias("best")).join(answers.select("qid", "hit"), "qid")
    return _rows(both, missed=F.count_if((F.col("best") <= r) & ~F.col("hit")), false_hits=F.count_if((F.col("best") > (1 + eps) * r + 1e-12) & F.col("hit")))


def sensitivity(pairs: DataFrame, width: float) -> DataFrame:
    """(band, pairs, agree): empirical chance that one elementary hash agrees, by distance band; pairs (dist, agree 0/1)."""
    return pairs.groupBy(F.floor(F.col("dist") / width).cast("int").alias("band")).agg(F.count(F.lit(1)).alias("pairs"), F.avg("agree").alias("agree"))


def distortion(pairs: DataFrame) -> DataFrame:
    """pairs (dist, image): smallest and largest ratio, and their quotient."""
    ratio = F.col("image") / F.col("dist")
    one = pairs.where("dist > 0")
    return _rows(one, low=F.min(ratio), high=F.max(ratio), distortion=F.max(ratio) / F.min(ratio))


def spread(ratios: DataFrame) -> DataFrame:
    """The same from partial (low, high)."""
    return _rows(ratios, low=F.min("low"), high=F.max("high"), distortion=F.max("high") / F.min("low"))


def norm_concentration(lengths: DataFrame, beta: float) -> DataFrame:
    """ratios (ratio): mean of squared image length over squared length, and the shares beyond beta and under 1 / beta."""
    return _rows(lengths, mean=F.avg("ratio"), above=F.avg((F.col("ratio") >= beta).cast("double")), below=F.avg((F.col("ratio") <= 1 / beta).cast("double")))


def cells_per_ball(cells: DataFrame) -> DataFrame:
    return _rows(cells.groupBy("id").agg(F.count(F.lit(1)).alias("n")), mean=F.avg("n"), most=F.max("n"))


def speedup(candidates: DataFrame, queries: DataFrame, n: int) -> DataFrame:
    """Distances of brute force over distances of the method; candidates as in distance_count."""
    per = _each(candidates, queries)
    return _rows(per, speedup=F.lit(float(n)) / F.nullif(F.avg(F.coalesce("n", F.lit(0))), F.lit(0.0)))


def success_rate(runs: DataFrame) -> DataFrame:
    """runs (seed, ok): share of seeds that succeed."""
    return _rows(runs, success=F.avg(F.col("ok").cast("double")), runs=F.count(F.lit(1)))
