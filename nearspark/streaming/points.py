"""Streams of events and of moving points: windows, deduplication, interval joins, index updates, closest pairs."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.index import IndexSpec


def events(spark: SparkSession, path: str, schema: str, files: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream. Watermarks need a timestamp with a zone, so ts is cast."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(stream: DataFrame, width: str = "1 hour", late: str = "2 hours") -> DataFrame:
    rows = stream.withWatermark("ts", late).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return rows.select(F.unix_seconds("w.start").alias("start"), "event_type", "n")


def sliding(stream: DataFrame, width: str = "1 hour", step: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    rows = stream.withWatermark("ts", late).groupBy(F.window("ts", width, step).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return rows.select(F.unix_seconds("w.start").alias("start"), "n")


def sessions(stream: DataFrame, gap: str = "2 hours", late: str = "2 hours") -> DataFrame:
    rows = stream.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return rows.select("user_id", F.unix_seconds("w.start").alias("start"), "n")


def deduplicated(stream: DataFrame, keys: list[str], late: str = "2 hours") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def enriched(stream: DataFrame, table: DataFrame, key: str) -> DataFrame:
    """Stream with a static table."""
    return stream.join(table, key, "left")


def followed(stream: DataFrame, first: str, then: str, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """(user_id, a, b): events of one kind with events of another in the time after; both sides' state is bounded by time."""
    a = stream.where(F.col("event_type") == first).select(F.col("user_id").alias("ua"), F.col("event_id").alias("a"), F.col("ts").alias("ta")).withWatermark("ta", late)
    b = stream.where(F.col("event_type") == then).select(F.col("user_id").alias("ub"), F.col("event_id").alias("b"), F.col("ts").alias("tb")).withWatermark("tb", late)
    return a.join(b, F.expr(f"ua = ub AND tb >= ta AND tb <= ta + INTERVAL {within}")).select(F.col("ua").alias("user_id"), "a", "b")


def index_log(points: DataFrame, spec: IndexSpec, path: str, checkpoint: str):
    """Start a query that appends each batch's inserts and deletes (id, v, op) to the index log at `path`.

    A batch that runs again overwrites its own folder, so that entries are never doubled; within a batch the last operation
    of an id, by its `seq`, wins.
    """

    def write(batch: DataFrame, number: int) -> None:
        last = batch.groupBy("id").agg(F.max_by(F.struct("v", "op"), "seq").alias("x")).select("id", "x.v", "x.op")
        rows = spec.signatures(last.select("id", "v")).join(last.select("id", "op"), "id").withColumn("version", F.lit(number).cast("long"))
        rows.select("tbl", "key", "id", "op", "version").write.mode("overwrite").parquet(f"{path}/batch={number}")

    return points.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def closest_log(points: DataFrame, radii: list[float], d: int, eps: float, path: str, checkpoint: str):
    """Start a query that appends each batch's inserts and deletes (id, v, op, seq), on all rungs, to the log at `path`;
    cluster.closest_now gives the closest pair after any of its batches. A batch that runs again overwrites its own folder."""
    from ..operators.cluster import rung_log

    def write(batch: DataFrame, number: int) -> None:
        last = batch.groupBy("id").agg(F.max_by(F.struct("v", "op"), "seq").alias("x")).select("id", "x.v", "x.op", F.lit(number).cast("long").alias("version"))
        rung_log(last, radii, d, eps).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return points.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def closest_in_cells(points: DataFrame, side: float, d: int, p: float = 1.0) -> DataFrame:
    """(cell, a, b, dist) of each cell that changed: its closest pair after inserts and deletes (id, v, op, seq).

    The state of a cell is its points; all cells of a rung together hold each point once.
    """
    import numpy as np

    def run(key, frames, state: GroupState):
        held = dict(zip(*state.get, strict=True)) if state.exists else {}
        rows = pd.concat(list(frames)).sort_values("seq")
        for i, v, op in rows[["id", "v", "op"]].itertuples(index=False):
            if op == "insert":
                held[int(i)] = [float(x) for x in v]
            else:
                held.pop(int(i), None)
        state.update((list(held), list(held.values())))
        ids = sorted(held)
        best = (None, None, None)
        for n, i in enumerate(ids[:-1]):
            rest = np.array([held[j] for j in ids[n + 1 :]])
            dist = (np.abs(rest - np.array(held[i])) ** p).sum(axis=1) ** (1 / p)
            k = int(dist.argmin())
            if best[2] is None or dist[k] < best[2]:
                best = (i, ids[n + 1 + k], float(dist[k]))
        yield pd.DataFrame({"cell": [key[0]], "a": pd.array([best[0]], "Int64"), "b": pd.array([best[1]], "Int64"), "dist": [best[2]]})

    cell = F.concat_ws(",", *[F.floor(F.col("v")[i] / side).cast("string") for i in range(d)])
    rows = points.select(cell.alias("cell"), "id", F.transform("v", lambda x: x.cast("double")).alias("v"), "op", "seq")
    return rows.groupBy("cell").applyInPandasWithState(run, "cell string, a long, b long, dist double", "ids array<long>, vs array<array<double>>", "update", GroupStateTimeout.NoTimeout)
