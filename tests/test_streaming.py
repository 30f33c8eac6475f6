"""Streams against their batch twins, late and repeated events, inserts and deletes."""

import pytest
from pyspark.sql import functions as F

from nearspark.operators.index import IndexSpec, apply_delta
from nearspark.plans.queries import relational
from nearspark.streaming import points as S

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


@pytest.fixture(scope="module")
def folder(spark, sf, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("events") / "in")
    spark.read.parquet(f"{sf}/events.parquet").repartitionByRange(3, "ts").sortWithinPartitions("ts").write.parquet(path)
    return path


def drained(stream, name, mode="complete"):
    stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.table(name)


def test_windows_match_twins(spark, sf, folder):
    got = drained(S.tumbling(S.events(spark, folder, SCHEMA, 10)), "tumble")
    assert got.exceptAll(relational.win_tumble_events(spark, sf)).count() == 0 and got.count() > 0
    got = drained(S.sliding(S.events(spark, folder, SCHEMA, 10)), "slide")
    assert got.exceptAll(relational.win_slide_events(spark, sf)).count() == 0
    got = drained(S.sessions(S.events(spark, folder, SCHEMA, 10)), "sessions")
    assert got.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions")).exceptAll(relational.win_session_events(spark, sf).select("user_id", "sessions")).count() == 0


def test_dedup_and_late(spark, folder, tmp_path):
    base = spark.read.parquet(folder)
    twice = str(tmp_path / "twice")
    base.unionAll(base).coalesce(1).write.parquet(twice)
    assert drained(S.deduplicated(S.events(spark, twice, SCHEMA, 10), ["event_id"]), "once", "append").count() == base.count()
    late = str(tmp_path / "late")
    base.orderBy("ts").coalesce(1).write.parquet(late)
    first, last = base.agg(F.min("ts"), F.max("ts")).first()
    import time

    for ts, kind in ((last, "end"), (first, "late")):  # lateness is judged by the watermark that the batch before worked with
        time.sleep(1.1)  # later files are read later
        spark.createDataFrame([(10**9, ts, 1, kind, 0.0, "{}")], SCHEMA).coalesce(1).write.mode("append").parquet(late)
    got = drained(S.tumbling(S.events(spark, late, SCHEMA, 1)), "late", "append")
    assert got.where("event_type = 'late'").count() == 0


def test_joins(spark, sf, folder):
    got = drained(S.followed(S.events(spark, folder, SCHEMA, 10), "click", "purchase"), "followed", "append")
    want = relational.interval_events(spark, sf)
    assert got.select("a", "b").exceptAll(want).count() == 0 and got.count() == want.count()
    users = spark.createDataFrame([(i, i % 2) for i in range(200)], "user_id long, half int")
    assert drained(S.enriched(S.events(spark, folder, SCHEMA, 10), users, "user_id"), "enriched", "append").where("half IS NULL").count() == 0


def moving(spark, path):
    return spark.readStream.schema("id long, v array<int>, op string, seq long").option("maxFilesPerTrigger", 1).parquet(path)


def test_moving_points(spark, tmp_path):
    import time

    rows = "id long, v array<int>, op string, seq long"
    path = str(tmp_path / "moves")
    spark.createDataFrame([(1, [0, 0], "insert", 1), (2, [1, 0], "insert", 2), (3, [3, 3], "insert", 3), (3, [3, 3], "insert", 4)], rows).coalesce(1).write.parquet(path)
    time.sleep(1.1)
    spark.createDataFrame([(2, [1, 0], "delete", 5), (4, [0, 2], "insert", 6)], rows).coalesce(1).write.mode("append").parquet(path)
    got = drained(S.closest_in_cells(moving(spark, path), 4.0, 2), "closest", "update")
    best = [(r.a, r.b, r.dist) for r in got.collect()]
    assert (1, 2, 1.0) in best and (1, 4, 2.0) in best
    spec = IndexSpec("bits", 3, 2, 5, None, ((1, 3), (1, 3)))
    log = str(tmp_path / "log")
    S.index_log(moving(spark, path), spec, log, str(tmp_path / "cp")).awaitTermination()
    alive = apply_delta(spark.read.parquet(log).select("tbl", "key", "id", "op", "version"))
    now = spark.createDataFrame([(1, [0, 0]), (3, [3, 3]), (4, [0, 2])], "id long, v array<int>")
    assert alive.exceptAll(spec.signatures(now).select("tbl", "key", "id")).count() == 0 and alive.count() == 6


def test_closest_pair_of_moving_points(spark, tmp_path):
    """One answer over all cells and rungs, also across borders of cells, after inserts and deletes of a stream."""
    import time

    from nearspark.operators import cluster

    rows, path = "id long, v array<int>, op string, seq long", str(tmp_path / "moves")
    spark.createDataFrame([(1, [0, 0], "insert", 1), (2, [4, 0], "insert", 2), (3, [40, 40], "insert", 3), (4, [41, 40], "insert", 4)], rows).coalesce(1).write.parquet(path)
    time.sleep(1.1)
    spark.createDataFrame([(4, [41, 40], "delete", 5), (5, [90, 90], "insert", 6)], rows).coalesce(1).write.mode("append").parquet(path)
    log, radii = str(tmp_path / "log"), [0.5 * 2**i for i in range(9)]
    S.closest_log(moving(spark, path), radii, 2, 1.0, log, str(tmp_path / "cp")).awaitTermination()
    keys = ["level", "c0", "c1", "id", "op", "version"]
    read = spark.read.parquet(log).select(*keys)
    points = [(1, [0, 0]), (2, [4, 0]), (3, [40, 40]), (4, [41, 40]), (5, [90, 90])]
    frame = lambda ids: spark.createDataFrame([p for p in points if p[0] in ids], "id long, v array<int>")
    first = cluster.closest_now(read.where("version = 0"), frame({1, 2, 3, 4}), 2).first()
    assert (first.a, first.b, first.dist) == (3, 4, 1.0)
    then = cluster.closest_now(read, frame({1, 2, 3, 5}), 2).first()
    assert (then.a, then.b, then.dist) == (1, 2, 4.0)
