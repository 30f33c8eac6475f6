"""Point sets (id, v) and sets (id, elem) from the given tables. Rows with null or non-finite coordinates go to rejects()."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _sound(v: Column) -> Column:
    return v.isNotNull() & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) < float("inf")))


def validated(points: DataFrame, dim: int) -> DataFrame:
    """Rows of `dim` finite coordinates, -0.0 turned into 0.0."""
    kind = dict(points.dtypes)["v"]
    zero = F.transform("v", lambda x: x + 0.0).cast(kind)
    return points.where(_sound(F.col("v")) & (F.size("v") == dim) & F.col("id").isNotNull()).select("id", zero.alias("v"))


def rejects(points: DataFrame, dim: int) -> DataFrame:
    return points.where(~F.coalesce(_sound(F.col("v")) & (F.size("v") == dim), F.lit(False)) | F.col("id").isNull())


def embeddings(spark: SparkSession, sf_dir: str, dim: int = 64) -> DataFrame:
    rows = read(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("v"))
    return validated(rows, dim)


def emb_q(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Embeddings on the integer grid 0..32."""
    cell = lambda x: F.least(F.greatest(F.floor((x + 1) * 16), F.lit(0)), F.lit(32)).cast("int")
    return embeddings(spark, sf_dir).select("id", F.transform("v", cell).alias("v"))


def doc_hist(spark: SparkSession, sf_dir: str, bins: int = 64) -> DataFrame:
    """Per document the share, in whole percent, of characters by code point modulo 64, merged to `bins`; empty texts have none."""
    return doc_hists(spark, sf_dir, (bins,)).select("id", "v")


def doc_hists(spark: SparkSession, sf_dir: str, several: tuple[int, ...]) -> DataFrame:
    """(id, bins, v): doc_hist() for several numbers of bins, from one pass over the texts."""
    import numpy as np
    import pyarrow as pa

    def run(batches):
        for batch in batches:
            ids, rows = [], []
            for i, text in zip(batch.column("id").to_pylist(), batch.column("text").to_pylist(), strict=True):
                if text:
                    whole = np.bincount(np.frombuffer(text.lower().encode("utf-32-le"), np.uint32) % 64, minlength=64)
                    ids.append(i)
                    for bins in several:
                        n = whole.reshape(bins, 64 // bins).sum(axis=1)
                        rows.append((100 * n // n.sum()).astype(np.int32))
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.array(ids, np.int64), len(several))), pa.array(list(several) * len(ids), pa.int32()), pa.array(rows, pa.list_(pa.int32()))], names=["id", "bins", "v"])

    docs = read(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"), "text")
    return docs.mapInArrow(run, "id long, bins int, v array<int>")


def shingles(rows: DataFrame, w: int = 3) -> DataFrame:
    """Distinct w-word sequences of (id, text) as 64-bit hashes; fewer words make one. Texts without words have no set."""
    words = F.filter(F.split(F.lower("text"), r"\s+"), lambda x: x != "")
    grams = F.transform(F.sequence(F.lit(0), F.greatest(F.size("w") - w, F.lit(0))), lambda i: F.xxhash64(F.array_join(F.slice("w", i + 1, w), " ")))
    return rows.select("id", words.alias("w")).where(F.size("w") > 0).select("id", F.explode(F.array_distinct(grams)).alias("elem"))


def doc_shingles(spark: SparkSession, sf_dir: str, w: int = 3) -> DataFrame:
    return shingles(read(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"), "text"), w)


def bench_shingles(spark: SparkSession, sf_dir: str, w: int = 3) -> DataFrame:
    return shingles(read(spark, sf_dir, "benchmark").select(F.col("item_id").alias("id"), "text"), w)


def turn_shingles(spark: SparkSession, sf_dir: str, w: int = 3) -> DataFrame:
    return shingles(read(spark, sf_dir, "conversations").select((F.col("conv_id") * 100000 + F.col("turn")).alias("id"), "text"), w)


def page_shingles(spark: SparkSession, sf_dir: str, w: int = 3) -> DataFrame:
    text = F.regexp_replace(F.regexp_replace("html", r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " "), "<[^>]*>", " ")
    return shingles(read(spark, sf_dir, "pages").select(F.col("page_id").alias("id"), text.alias("text")), w)


def basket_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders and their parts, a part as often as it was ordered."""
    return read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("id"), F.col("l_partkey").alias("elem"))


def baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders as sets of parts."""
    return basket_lines(spark, sf_dir).distinct()


def part2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "part").select(F.col("p_partkey").alias("id"), F.array(F.col("p_size") / 50.0, (F.col("p_retailprice") - 900) / 1000).alias("v"))


def line4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per part: mean quantity, discount, tax and price, each scaled to its fixed range."""
    rows = read(spark, sf_dir, "lineitem").groupBy(F.col("l_partkey").alias("id"))
    return rows.agg(F.avg("l_quantity").alias("a"), F.avg(F.col("l_discount") + 0.0).alias("b"), F.avg(F.col("l_tax") + 0.0).alias("c"), F.avg("l_extendedprice").alias("d")).select("id", F.array(F.col("a") / 50, F.col("b") * 10, F.col("c") * 12.5, F.col("d") / 100000).alias("v"))


def cust1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("id"), F.array("c_acctbal").alias("v"))


#: The event types, in order.
EVENT_TYPES = ("click", "view", "purchase", "signup", "refund")


def user_day(spark: SparkSession, sf_dir: str, kinds: list[str] | None = None) -> DataFrame:
    """(id, user_id, day, v): counts of each user and day by event type, types in alphabetical order."""
    events = read(spark, sf_dir, "events")
    kinds = kinds or sorted(r[0] for r in events.select("event_type").distinct().limit(64).collect())
    rows = events.groupBy("user_id", F.to_date("ts").alias("day")).agg(F.array(*[F.count_if(F.col("event_type") == k).cast("int") for k in kinds]).alias("v"))
    return rows.select((F.col("user_id") * 100000 + F.datediff("day", F.lit("1970-01-01"))).alias("id"), "user_id", "day", "v")


def term_vectors(spark: SparkSession, sf_dir: str, dims: int = 4096) -> DataFrame:
    """(id, pos, value): word counts hashed to `dims` places."""
    docs = read(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"), F.explode(F.split(F.lower("text"), r"\s+")).alias("w")).where("w <> ''")
    return docs.groupBy("id", F.pmod(F.xxhash64("w"), F.lit(dims)).cast("int").alias("pos")).agg(F.count(F.lit(1)).cast("int").alias("value"))


def term_signs(terms: DataFrame, k: int = 64) -> DataFrame:
    """(id, v, norm): wide sparse vectors (id, pos, value) projected on k <= 64 random signs of each place, which a hash of the place
    draws; one aggregation, no matrix. norm: the squared length before."""
    bit = F.xxhash64("pos", F.lit(7))
    sums = [F.sum(F.col("value") * (1 - 2 * F.shiftright(bit, j).bitwiseAND(F.lit(1)))).alias(f"s{j}") for j in range(k)]
    rows = terms.groupBy("id").agg(*sums, F.sum(F.col("value") * F.col("value")).cast("double").alias("norm"))
    return rows.select("id", F.array(*[F.col(f"s{j}") / k**0.5 for j in range(k)]).alias("v"), "norm")


def split(points: DataFrame, every: int = 20) -> tuple[DataFrame, DataFrame]:
    """The stated queries (qid, qv), every row whose id divides by `every`, and all points."""
    return points.where(F.col("id") % every == 0).select(F.col("id").alias("qid"), F.col("v").alias("qv")), points
