"""The worked example of eight points in the plane, and closed forms."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import functions as F

from ...functions import embed, params
from ...operators import tree
from ...sources.points import read
from .. import costmodel

# The points of the example, the cell width, bits of a coordinate, and the drawn bit places of both signatures.
POINTS = (("C", 35, 42), ("Mo", 52, 10), ("T", 62, 77), ("B", 82, 65), ("D", 5, 45), ("O", 27, 35), ("A", 85, 15), ("Mi", 90, 5))
ASKED = ("q", 5, 55)
WIDTH, TOP = 12.5, 7
BITS = {3: ((2, 9, 13), (7, 10, 14), (1, 5, 11), (8, 12, 14)), 6: ((2, 5, 9, 11, 13, 14), (4, 7, 8, 10, 11, 13), (1, 3, 6, 7, 10, 14), (5, 7, 8, 10, 12, 13))}
COVER = (("C", "D", "O"), ("Mo", "A"), ("Mi",), ("T", "B"))

QUERIES, SQL = {}, {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


_VALUES = ", ".join(f"('{n}', {x}, {y})" for n, x, y in (*POINTS, ASKED))
_CODES = f"""p(name, x, y) AS (VALUES {_VALUES}),
cells AS (SELECT name, x, y, CAST(floor(x / {WIDTH}) AS INTEGER) AS cx, CAST(floor(y / {WIDTH}) AS INTEGER) AS cy FROM p),
codes AS (SELECT *, repeat('1', cx) || repeat('0', {TOP} - cx) || repeat('1', cy) || repeat('0', {TOP} - cy) AS code FROM cells)"""


def _signatures_sql(k: int) -> str:
    rows = []
    for t, places in enumerate(BITS[k]):
        value = " + ".join(f"{1 << (k - 1 - i)} * CAST(substr(code, {b}, 1) AS INTEGER)" for i, b in enumerate(places))
        rows.append(f"SELECT name, {t} AS tbl, CAST({value} AS BIGINT) AS key FROM codes")
    return f"sig{k} AS (" + " UNION ALL ".join(rows) + ")"


def example(spark):
    """The printed points, with the one that is asked."""
    return spark.createDataFrame([*POINTS, ASKED], "name string, x int, y int")


def parts(spark, sf_dir):
    """Parts in the same plane: size and price, both from 0 to 99."""
    price = F.least(F.greatest(F.floor(F.col("p_retailprice") - 900), F.lit(0)), F.lit(99))
    return read(spark, sf_dir, "part").select(F.col("p_partkey").alias("name"), (F.col("p_size") * 2 - 1).cast("int").alias("x"), price.cast("int").alias("y"))


_PART_CODES = f"""p(name, x, y) AS (SELECT p_partkey, CAST(p_size * 2 - 1 AS INTEGER), CAST(least(greatest(floor(p_retailprice - 900), 0), 99) AS INTEGER) FROM part),
cells AS (SELECT name, x, y, CAST(floor(x / {WIDTH}) AS INTEGER) AS cx, CAST(floor(y / {WIDTH}) AS INTEGER) AS cy FROM p),
every AS MATERIALIZED (SELECT *, repeat('1', cx) || repeat('0', {TOP} - cx) || repeat('1', cy) || repeat('0', {TOP} - cy) AS code FROM cells),
codes AS MATERIALIZED (SELECT min(name) AS name, arg_min(x, name) AS x, arg_min(y, name) AS y, cx, cy, code, count(*) AS n FROM every GROUP BY cx, cy, code)"""


def codes(rows):
    """Points (name, x, y) with their cells and unary codes."""
    cells = rows.withColumns({"cx": F.floor(F.col("x") / WIDTH).cast("int"), "cy": F.floor(F.col("y") / WIDTH).cast("int")})
    return cells.withColumn("code", embed.unary_code(F.array("cx", "cy"), TOP))


def classes(rows):
    """One point for each cell that is not empty, that of the smallest name, and the number of points there: equal codes meet alike
    in all tables, so pairs are pairs of these; ex_codes names the representative of each point."""
    first = F.min(F.struct("name", "x", "y"))
    return codes(rows).groupBy("cx", "cy", "code").agg(first.alias("f"), F.count(F.lit(1)).alias("n")).select("f.*", "cx", "cy", "code", "n")


def signatures(coded, k: int):
    key = lambda places: sum((F.substring("code", b, 1).cast("long") * (1 << (k - 1 - i)) for i, b in enumerate(places[1:], 1)), F.substring("code", places[0], 1).cast("long") * (1 << (k - 1)))
    return coded.select("name", F.posexplode(F.array(*map(key, BITS[k]))).alias("tbl", "key"))


@query(f"WITH {_PART_CODES} SELECT e.name, e.cx, e.cy, e.code, c.name AS rep FROM every e JOIN codes c USING (cx, cy)")
def ex_codes(spark, sf_dir):
    """Cells and unary codes of all parts, and the part that stands for all of its cell."""
    coded = codes(parts(spark, sf_dir))
    reps = F.broadcast(classes(parts(spark, sf_dir)).select("cx", "cy", F.col("name").alias("rep")))  # 64 cells at most
    return coded.join(reps, ["cx", "cy"]).select("name", "cx", "cy", "code", "rep")


@query(f"WITH {_PART_CODES.replace('codes AS MATERIALIZED', 'reps AS').replace('every AS MATERIALIZED', 'codes AS').replace('FROM every', 'FROM codes')}, {_signatures_sql(3)} SELECT tbl, key, name FROM sig3")
def ex_buckets_k3(spark, sf_dir):
    return signatures(codes(parts(spark, sf_dir)), 3).select("tbl", "key", "name")


@query(f"WITH {_PART_CODES.replace('codes AS MATERIALIZED', 'reps AS').replace('every AS MATERIALIZED', 'codes AS').replace('FROM every', 'FROM codes')}, {_signatures_sql(6)} SELECT tbl, key, name FROM sig6")
def ex_buckets_k6(spark, sf_dir):
    return signatures(codes(parts(spark, sf_dir)), 6).select("tbl", "key", "name")


def _shared_sql(k: int) -> str:
    return f"SELECT {k} AS k, x.name AS a, y.name AS b, count(*) AS shared FROM sig{k} x JOIN sig{k} y USING (tbl, key) WHERE x.name < y.name GROUP BY x.name, y.name"


def shared(coded, k: int):
    x, y = signatures(coded, k).alias("x"), signatures(coded, k).alias("y")
    pairs = x.join(y, F.expr("x.tbl = y.tbl AND x.key = y.key AND x.name < y.name"))
    return pairs.groupBy(F.lit(k).alias("k"), F.col("x.name").alias("a"), F.col("y.name").alias("b")).agg(F.count(F.lit(1)).alias("shared"))


@query(f"WITH {_PART_CODES}, {_signatures_sql(3)}, {_signatures_sql(6)} {_shared_sql(3)} UNION ALL {_shared_sql(6)}")
def ex_collisions(spark, sf_dir):
    """Buckets shared by the representatives of two cells, and so by all their points; those of one cell share all."""
    held = classes(parts(spark, sf_dir))
    return shared(held, 3).unionAll(shared(held, 6))


def votes(coded, asked):
    """(k, name, votes, place): points by the number of buckets that they share with the one asked, under both key lengths."""
    from pyspark.sql import Window

    out = None
    for k in BITS:
        own, held = signatures(asked, k).select("tbl", "key"), signatures(coded, k)
        one = held.join(F.broadcast(own), ["tbl", "key"]).groupBy(F.lit(k).alias("k"), "name").agg(F.count(F.lit(1)).alias("votes"))
        out = one if out is None else out.unionAll(one)
    return out.withColumn("place", F.rank().over(Window.partitionBy("k").orderBy(F.desc("votes"))))


def _asked_sql(k: int) -> str:
    return f"SELECT {k} AS k, name, count(*) AS votes FROM sig{k} JOIN ({_asked_rows(k)}) USING (tbl, key) GROUP BY name"


def _asked_rows(k: int) -> str:
    cx, cy = int(ASKED[1] // WIDTH), int(ASKED[2] // WIDTH)
    code = "1" * cx + "0" * (TOP - cx) + "1" * cy + "0" * (TOP - cy)
    return " UNION ALL ".join(f"SELECT {t} AS tbl, {int(''.join(code[b - 1] for b in places), 2)}::BIGINT AS key" for t, places in enumerate(BITS[k]))


@query(f"WITH {_PART_CODES}, {_signatures_sql(3)}, {_signatures_sql(6)}, s AS ({_asked_sql(3)} UNION ALL {_asked_sql(6)}) SELECT k, name, votes, CAST(rank() OVER (PARTITION BY k ORDER BY votes DESC) AS INTEGER) AS place FROM s")
def ex_query_vote(spark, sf_dir):
    """The vote of the cells' representatives for the asked place."""
    return votes(classes(parts(spark, sf_dir)), codes(spark.createDataFrame([ASKED], "name string, x int, y int")))


_PAIRS = "FROM codes x JOIN codes y ON x.name < y.name"


def _pairs(coded):
    return coded.alias("x").join(coded.alias("y"), F.expr("x.name < y.name"))


@query(f"WITH {_PART_CODES} SELECT x.name AS a, y.name AS b, round(sqrt(pow(x.x - y.x, 2) + pow(x.y - y.y, 2)), 6) AS raw, round(sqrt(pow(x.cx - y.cx, 2) + pow(x.cy - y.cy, 2)), 6) AS cells, CAST(abs(x.cx - y.cx) + abs(x.cy - y.cy) AS BIGINT) AS hamming {_PAIRS}")
def ex_distance(spark, sf_dir):
    """Distances of the cells' representatives: in the plane, between cells and between codes."""
    return gaps(classes(parts(spark, sf_dir)))


def gaps(coded):
    gap = lambda c: F.pow(F.col(f"x.{c}") - F.col(f"y.{c}"), F.lit(2.0))
    ham = F.abs(F.col("x.cx") - F.col("y.cx")) + F.abs(F.col("x.cy") - F.col("y.cy"))
    return _pairs(coded).select(F.col("x.name").alias("a"), F.col("y.name").alias("b"), F.round(F.sqrt(gap("x") + gap("y")), 6).alias("raw"), F.round(F.sqrt(gap("cx") + gap("cy")), 6).alias("cells"), ham.cast("long").alias("hamming"))


def _far_sql(k: int) -> str:
    bits = [b for places in BITS[k] for b in places]
    return " + ".join(f"CASE WHEN substr(x.code, {b}, 1) <> substr(y.code, {b}, 1) THEN 1 ELSE 0 END" for b in bits)


@query(f"WITH {_CODES} SELECT x.name AS a, y.name AS b, CAST({_far_sql(3)} AS BIGINT) AS k3, CAST({_far_sql(6)} AS BIGINT) AS k6, round(sqrt(pow(x.cx - y.cx, 2) + pow(x.cy - y.cy, 2)), 6) AS cells {_PAIRS}")
def ex_signature_vs_distance(spark, sf_dir):
    far = lambda k: F.expr(_far_sql(k)).cast("long")
    gap = lambda c: F.pow(F.col(f"x.{c}") - F.col(f"y.{c}"), F.lit(2.0))
    return _pairs(codes(example(spark))).select(F.col("x.name").alias("a"), F.col("y.name").alias("b"), far(3).alias("k3"), far(6).alias("k6"), F.round(F.sqrt(gap("cx") + gap("cy")), 6).alias("cells"))


@query(f"WITH {_PART_CODES}, r AS (SELECT sqrt(max(pow(x.cx - y.cx, 2) + pow(x.cy - y.cy, 2))) / 3 AS r FROM codes x, codes y), b AS (SELECT x.cx, x.cy, CAST(sum(y.n) AS BIGINT) AS in_ball FROM codes x, codes y, r WHERE sqrt(pow(x.cx - y.cx, 2) + pow(x.cy - y.cy, 2)) <= r GROUP BY x.cx, x.cy) SELECT e.name, in_ball, CASE WHEN in_ball <= 3 / 8.0 * (SELECT count(*) FROM every) THEN 1 ELSE 0 END AS ok FROM every e JOIN b USING (cx, cy)")
def ex_cluster(spark, sf_dir):
    """For every part the number of parts within a third of the diameter of all cells, and whether that is at most three eighths."""
    held = classes(parts(spark, sf_dir)).select("cx", "cy", "n").collect()  # 64 cells at most
    balls = in_balls(np.array([[r.cx, r.cy] for r in held], float), np.array([r.n for r in held]))
    table = F.broadcast(spark.createDataFrame([(r.cx, r.cy, int(b)) for r, b in zip(held, balls, strict=True)], "cx int, cy int, in_ball long"))
    most = sum(r.n for r in held) * 3 / 8
    return codes(parts(spark, sf_dir)).join(table, ["cx", "cy"]).select("name", "in_ball", F.when(F.col("in_ball") <= most, 1).otherwise(0).alias("ok"))


def in_balls(cells: np.ndarray, n: np.ndarray) -> list[int]:
    """How many points (n of each cell) lie within a third of the diameter of each cell."""
    r = tree.diameter(cells) / 3
    return [int(n[tree.distances(cells, c, 2) <= r].sum()) for c in cells]


@query()
def ex_cover(spark, sf_dir):
    """(cover_set, name): the set of every part in a cover of all cells, grown from the smallest name; parts of a cell are together."""
    held = sorted(classes(parts(spark, sf_dir)).select("name", "cx", "cy").collect())  # 64 cells at most
    cells = np.array([[r.cx, r.cy] for r in held], float)
    sets = tree.grow_cover(cells, np.arange(len(cells)), 1.9, 2.4)
    rows = [(i, held[j].cx, held[j].cy) for i, own in enumerate(sets) for j in own]
    table = F.broadcast(spark.createDataFrame(rows, "cover_set int, cx int, cy int"))
    return codes(parts(spark, sf_dir)).join(table, ["cx", "cy"]).select("cover_set", "name")


_SETTINGS = ((2.0, 4.0), (0.5, 4.0), (2.0, 1.0), (0.5, 1.0))


@query(f"WITH {_PART_CODES}, z AS (SELECT cx, CAST(sum(n) AS BIGINT) AS n FROM codes GROUP BY cx), s(eps, cap) AS (VALUES " + ", ".join(f"(CAST({e} AS DOUBLE), CAST({b} AS DOUBLE))" for e, b in _SETTINGS) + "), pl AS (SELECT *, 1 - 1 / 14.0::DOUBLE AS p1, 1 - (1 + eps) / 14 AS p2 FROM s, z) SELECT cx, n, eps, cap, round(ln(n / cap) / ln(1 / p2), 6) AS exact_k, round(pow(n / cap, ln(1 / p1) / ln(1 / p2)), 6) AS exact_l, CAST(greatest(1, round(ln(n / cap) / ln(1 / p2))) AS BIGINT) AS k, CAST(greatest(1, round(pow(n / cap, ln(1 / p1) / ln(1 / p2)))) AS BIGINT) AS l FROM pl")
def ex_params(spark, sf_dir):
    """The rule for buckets of a capacity, for the parts of each column of cells."""
    sizes = classes(parts(spark, sf_dir)).groupBy("cx").agg(F.sum("n").alias("n")).collect()  # 8 columns at most
    plans = [(r.cx, r.n, e, b, params.plan_b(r.n, *params.bits(1, 1 + e, 14), b)) for r in sizes for e, b in _SETTINGS]
    return spark.createDataFrame([(c, n, e, b, round(p.exact_k, 6), round(p.exact_l, 6), p.k, p.l) for c, n, e, b, p in plans], "cx int, n long, eps double, cap double, exact_k double, exact_l double, k long, l long")


_COSTS = ((2.0, 0.5), (16.0, 0.5), (64.0, 1.0), (64.0, 2.0))
_MANY = "n AS (SELECT l_linenumber AS line, CAST(count(l_extendedprice) AS DOUBLE) AS n FROM lineitem GROUP BY l_linenumber)"


@query(f"WITH {_MANY}, s AS (SELECT line, n, d, e FROM n, (VALUES " + ", ".join(f"(CAST({d} AS DOUBLE), CAST({e} AS DOUBLE))" for d, e in _COSTS) + ") v(d, e)) " + " UNION ALL ".join(f"SELECT line, '{p}' AS problem, '{s}' AS structure, n, d, e, round({t}, 6) AS log_time, round({m}, 6) AS log_space FROM s" for p, s, t, m in costmodel.MODELS))
def cost_models(spark, sf_dir):
    """Cost models for as many points as there are priced line items of each line number."""
    sizes = read(spark, sf_dir, "lineitem").groupBy(F.col("l_linenumber").alias("line")).agg(F.count("l_extendedprice").cast("double").alias("n"))
    settings = sizes.select("line", "n", F.explode(F.array(*[F.struct(F.lit(d).alias("d"), F.lit(e).alias("e")) for d, e in _COSTS])).alias("s")).select("line", "n", "s.*")
    return costmodel.models(settings).withColumns({"log_time": F.round("log_time", 6), "log_space": F.round("log_space", 6)})


@query()
def planner_choices(spark, sf_dir):
    rows = []
    for q, n, d, e, p in ((50, 1000, 64, 1.0, 2.0), (10**6, 10**9, 2, 0.5, 2.0), (10**6, 10**9, 64, 1.0, 1.0), (10**6, 10**9, 64, 0.5, float("inf"))):
        c = costmodel.choose(q, n, d, e, p)
        rows.append((float(q), float(n), d, e, c.method, c.explain()))
    return spark.createDataFrame(rows, "queries double, points double, d int, eps double, method string, reasons string")


@query("WITH n AS (SELECT count(*) AS n FROM (SELECT DISTINCT p_size, p_retailprice FROM part)), s(d, eps) AS (VALUES (2, 0.5::DOUBLE), (3, 0.5), (8, 0.5), (4, 0.25)), c AS (SELECT d, eps, pow(2 * gamma(1.5), d) / gamma(1 + d / 2.0) * pow(1 + eps, d) / pow(eps / sqrt(d), d) AS cells FROM s) SELECT d, eps, round(cells, 4) AS cells, n, round(log10(cells * n), 6) AS log_stored FROM c, n")
def cells_bounds(spark, sf_dir):
    """Cells that a ball can meet, and a grid of balls around all different parts of the plane stores at most."""
    rows = [(d, e, c, math.log10(c)) for d, e in ((2, 0.5), (3, 0.5), (8, 0.5), (4, 0.25)) for c in [params.cells_bound(d, e)]]
    bounds = F.broadcast(spark.createDataFrame([(d, e, round(c, 4), x) for d, e, c, x in rows], "d int, eps double, cells double, log double"))
    n = read(spark, sf_dir, "part").select("p_size", "p_retailprice").distinct().agg(F.count(F.lit(1)).alias("n"))
    return n.join(bounds).select("d", "eps", "cells", "n", F.round(F.col("log") + F.log10("n"), 6).alias("log_stored"))


@query("WITH s(n, eps) AS (VALUES (500, 0.25::DOUBLE), (1000000, 0.25), (500, 0.49), (1000000, 0.49)) SELECT n, eps, CAST(ceil(9 * ln(n) / (pow(eps, 2) - 2 * pow(eps, 3) / 3)) + 1 AS BIGINT) AS k FROM s")
def projected_dims(spark, sf_dir):
    return spark.createDataFrame([(n, e, params.projected_dim(n, e)) for n, e in ((500, 0.25), (10**6, 0.25), (500, 0.49), (10**6, 0.49))], "n int, eps double, k long")
