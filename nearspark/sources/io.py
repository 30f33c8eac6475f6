"""Readers and writers around the index, and a data source that lists the drawn bits of a spec."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

#: Formats that points and tables come and go in.
FORMATS = ("parquet", "orc", "json", "csv")


def write_as(df: DataFrame, path: str, kind: str) -> None:
    """csv holds flat columns only; the header names them."""
    writer = df.write.mode("overwrite")
    (writer.option("header", True) if kind == "csv" else writer).format(kind).save(path)


def read_as(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if kind == "csv" else reader).format(kind).load(path)


class _Table(InputPartition):
    def __init__(self, tbl: int) -> None:
        self.tbl = tbl


class DrawReader(DataSourceReader):
    def __init__(self, text: str) -> None:
        self.text = text

    def partitions(self):
        from ..operators.index import IndexSpec

        return [_Table(t) for t in range(IndexSpec.from_json(self.text).l)]

    def read(self, partition):
        from ..functions.hashing import draw_bits
        from ..operators.index import IndexSpec

        spec = IndexSpec.from_json(self.text)
        bits = draw_bits(list(spec.ranges), spec.k, spec.l, spec.seed, spec.pad_to).tables[partition.tbl]
        for pos, (coord, threshold) in enumerate(bits):
            yield partition.tbl, pos, coord, threshold


class Draws(DataSource):
    """spark.read.format("index_draws").option("spec", spec.to_json()).load(): (tbl, pos, coord, threshold)."""

    @classmethod
    def name(cls) -> str:
        return "index_draws"

    def schema(self) -> str:
        return "tbl int, pos int, coord int, threshold int"

    def reader(self, schema):
        return DrawReader(self.options["spec"])


def sparse_signatures(sparse: DataFrame, draws: DataFrame) -> DataFrame:
    """(id, tbl, key) of sparse vectors (id, pos, value): only drawn coordinates are touched, absent ones count as 0.

    The key is a hash of the sorted list of drawn bits that are set, so that vectors with the same bits meet.
    """
    from pyspark.sql import functions as F

    ids, tables = sparse.select("id").distinct(), draws.select("tbl").distinct()
    on = sparse.join(draws.select("tbl", F.col("pos").alias("bit"), F.col("coord").alias("pos"), "threshold"), "pos").where("value >= threshold")
    keys = on.groupBy("id", "tbl").agg(F.xxhash64(F.array_join(F.array_sort(F.collect_set("bit")), ",")).alias("key"))
    every = ids.select("id", F.explode(F.lit([r.tbl for r in tables.collect()])).alias("tbl"))
    return every.join(keys, ["id", "tbl"], "left").select("id", "tbl", F.coalesce("key", F.lit(0)).alias("key"))
