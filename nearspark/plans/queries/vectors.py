"""Queries over vectors: histograms, embeddings, low-dimensional points, dynamic points, trees and baselines."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from ...functions import embed, params
from ...functions.hashing import draw_bits, draw_universal
from ...functions.metrics import HAMMING, l, lp
from ...operators import baselines, cluster, exact, grid, index, ladder, measures, tree
from ...sources import points as P

QUERIES, SQL = {}, {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


# --- point sets in SQL ------------------------------------------------------------------------------------------------

HIST = """hc AS (SELECT doc_id AS id, unicode(ch) % 64 AS bin, count(*) AS n FROM documents, unnest(string_split(lower(text), '')) AS t(ch) WHERE text <> '' GROUP BY doc_id, unicode(ch) % 64),
hist AS MATERIALIZED (SELECT id, list_transform(range(0, 64), lambda b: CAST((100 * coalesce(m[b], 0)) // tot AS INTEGER)) AS v FROM (SELECT id, map_from_entries(list(struct_pack(k := CAST(bin AS BIGINT), v := n))) AS m, sum(n) AS tot FROM hc GROUP BY id))"""
EMB = "emb AS MATERIALIZED (SELECT vec_id AS id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS v FROM embeddings)"
EMBQ = "embq AS MATERIALIZED (SELECT vec_id AS id, list_transform(embedding, lambda x: CAST(least(greatest(floor((CAST(x AS DOUBLE) + 1) * 16), 0), 32) AS INTEGER)) AS v FROM embeddings)"
PART2 = "part2 AS MATERIALIZED (SELECT p_partkey AS id, [p_size / 50.0::DOUBLE, (p_retailprice - 900) / 1000] AS v FROM part)"


def l1_sql(a: str, b: str) -> str:
    return f"list_sum(list_transform(range(1, len({a}) + 1), lambda i: abs({a}[i] - {b}[i])))"


def l2_sql(a: str, b: str) -> str:
    return f"sqrt(list_sum(list_transform(range(1, len({a}) + 1), lambda i: pow({a}[i] - {b}[i], 2))))"


def nearest_sql(ctes: str, name: str, dist: str, k: int = 1) -> str:
    return f"""WITH {ctes}, d AS (SELECT q.id AS qid, p.id, round({dist('q.v', 'p.v')}, 6) AS dist FROM {name} q JOIN {name} p ON q.id % 20 = 0 AND p.id <> q.id),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS INTEGER) AS rank FROM d) SELECT qid, rank, id, dist FROM r WHERE rank <= {k}"""


def keys_sql(name: str, draw) -> str:
    """k(id, tbl, key): the drawn bits of a point set as text."""
    rows = []
    for t, bits in enumerate(draw.tables):
        cs, ts = [c + 1 for c, _ in bits], [x for _, x in bits]
        rows.append(f"SELECT id, {t} AS tbl, CAST(list_transform(range(1, {len(bits) + 1}), lambda j: CASE WHEN v[({cs})[j]] >= ({ts})[j] THEN 1 ELSE 0 END) AS VARCHAR) AS key FROM {name}")
    return "k AS MATERIALIZED (" + " UNION ALL ".join(rows) + ")"


def candidates_sql(ctes: str, name: str, draw) -> str:
    return f"""WITH {ctes}, {keys_sql(name, draw)},
c AS MATERIALIZED (SELECT x.id AS qid, y.id AS id, count(*) AS votes, min(x.tbl) AS first FROM k x JOIN k y USING (tbl, key) WHERE x.id % 20 = 0 AND x.id <> y.id GROUP BY x.id, y.id),
d AS MATERIALIZED (SELECT c.*, CAST({l1_sql('q.v', 'p.v')} AS DOUBLE) AS dist FROM c JOIN {name} q ON q.id = c.qid JOIN {name} p ON p.id = c.id)"""


# --- histograms -------------------------------------------------------------------------------------------------------

#: Thresholds of a histogram bin that the fixed draws look at, in percent.
HIST_RANGES = ((1, 12),) * 64
HIST_SPEC = index.IndexSpec("bits", 192, 6, 101, None, HIST_RANGES)
HIST_DRAW = draw_bits(list(HIST_RANGES), 192, 6, 101)
#: The same of an embedding on its grid.
EMB_RANGES = ((14, 19),) * 64


def _hist(spark, sf_dir, bins: int = 64):
    """Queries and points; whole texts are read once, as all that follows takes several passes."""
    _checkpoints(spark)
    return P.split(P.doc_hist(spark, sf_dir, bins).checkpoint())


@query(candidates_sql(HIST, "hist", HIST_DRAW) + ", r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS n FROM d) SELECT h.id AS qid, r.id IS NOT NULL AS hit, r.id, r.dist FROM hist h LEFT JOIN r ON r.qid = h.id AND n = 1 WHERE h.id % 20 = 0")
def hist_lsh_nn(spark, sf_dir):
    """Nearest histogram among the candidates of the signature index."""
    queries, points = _hist(spark, sf_dir)
    return index.locate(queries, points, HIST_SPEC, l(1), 64)


@query(nearest_sql(HIST, "hist", l1_sql))
def hist_exact_nn(spark, sf_dir):
    queries, points = _hist(spark, sf_dir)
    return exact.knn(queries, points, 1, l(1)).withColumn("dist", F.round("dist", 6))


@query(candidates_sql(HIST, "hist", HIST_DRAW) + ", r AS (SELECT qid, id, votes, row_number() OVER (PARTITION BY qid ORDER BY votes DESC, id) AS n FROM c) SELECT qid, id, votes FROM r WHERE n = 1")
def hist_lsh_vote(spark, sf_dir):
    """The histogram that shares most buckets; no distance is computed."""
    queries, points = _hist(spark, sf_dir)
    return index.voted(queries, points, HIST_SPEC)


@query(candidates_sql(HIST, "hist", HIST_DRAW) + ", n AS (SELECT count(*) AS n, count_if(id % 20 = 0) AS q FROM hist) SELECT * FROM (SELECT 'entries' AS metric, CAST(n * 6 AS DOUBLE) AS value FROM n UNION ALL SELECT 'hash_evaluations', CAST(q * 192 * 6 AS DOUBLE) FROM n UNION ALL SELECT 'distances', CAST((SELECT count(*) FROM c) AS DOUBLE) UNION ALL SELECT 'distances_per_query', round((SELECT count(*) FROM c) / q, 6) FROM n)")
def hist_lsh_cost(spark, sf_dir):
    queries, points = _hist(spark, sf_dir)
    found = index.number_met(queries, points, HIST_SPEC)
    rows = measures.entries(index.build(points, HIST_SPEC)).unionAll(measures.hash_evaluations(192, 6, queries)).unionAll(measures.distance_count(found, queries))
    return rows.withColumn("value", F.round("value", 6))


#: Tables at which errors are measured; the draws of the larger indexes begin with those of the smaller.
_LS = (1, 2, 4, 8, 16, 32)
HIST_DRAW_32 = draw_bits(list(HIST_RANGES), 192, 32, 101)
HIST_SPEC_32 = index.IndexSpec("bits", 192, 32, 101, None, HIST_RANGES)
#: The first tables of EMB_WIDE.
EMB_DRAW_32 = draw_bits(list(EMB_RANGES), 10, 32, 202)
EMB_SPEC_32 = index.IndexSpec("bits", 10, 32, 202, None, EMB_RANGES)
_LS_BOTH = (1, 2, 4, 6, 8, 16, 32)


def _errors_sql(ls, metric_sql, name: str) -> str:
    parts = " UNION ALL ".join(f"SELECT {n} AS l, round(avg(CASE WHEN best > 0 THEN f / best - 1 END), 6) AS error, CAST(count_if(f IS NULL) AS DOUBLE) AS missed FROM (SELECT b.qid, best, (SELECT min(dist) FROM d WHERE d.qid = b.qid AND first < {n}) AS f FROM b) z" for n in ls)
    return f", b AS MATERIALIZED (SELECT q.id AS qid, min(CAST({metric_sql('q.v', 'p.v')} AS DOUBLE)) AS best FROM {name} q JOIN {name} p ON q.id % 20 = 0 AND q.id <> p.id GROUP BY q.id) {parts}"


def _errors(queries, points, spec, ls):
    """(l, error, missed): the tables are nested, so the error over answered queries, the misses and the true distances come from one
    pass over the points."""
    dist = index.first_met(queries, points, spec, l(1))
    both = dist.groupBy("qid").agg(F.min("dist").alias("best"), *[F.min(F.when(F.col("first") < n, F.col("dist"))).alias(f"f{n}") for n in ls])
    rows = both.select("best", F.explode(F.array(*[F.struct(F.lit(n).alias("l"), F.col(f"f{n}").alias("f")) for n in ls])).alias("x")).select("best", "x.l", "x.f")
    return rows.groupBy("l").agg(F.round(F.avg(F.when((F.col("best") > 0), F.col("f") / F.col("best") - 1)), 6).alias("error"), F.count_if(F.col("f").isNull()).cast("double").alias("missed"))


@query(f"SELECT l, h.error, h.missed, e.error AS emb_error, e.missed AS emb_missed FROM ({candidates_sql(HIST, 'hist', HIST_DRAW_32) + _errors_sql(_LS_BOTH, l1_sql, 'hist')}) h JOIN ({candidates_sql(EMBQ, 'embq', EMB_DRAW_32) + _errors_sql(_LS_BOTH, l1_sql, 'embq')}) e USING (l)")
def hist_error_by_l(spark, sf_dir):
    """Error and missed queries by the number of tables, of histograms and of embeddings on the grid; the tables are nested, so the
    error cannot grow with their number."""
    hist = _errors(*_hist(spark, sf_dir), HIST_SPEC_32, _LS_BOTH)
    emb = _errors(*P.split(P.emb_q(spark, sf_dir)), EMB_SPEC_32, _LS_BOTH)
    return hist.join(emb.withColumnsRenamed({"error": "emb_error", "missed": "emb_missed"}), "l", "full")


@query(candidates_sql(HIST, "hist", HIST_DRAW_32) + _errors_sql(_LS, l1_sql, "hist"))
def hist_error_by_l_32(spark, sf_dir):
    """As hist_error_by_l, from 1 to 32 tables."""
    return _errors(*_hist(spark, sf_dir), HIST_SPEC_32, _LS)


def _planned(points, near: float, far: float, capacity: float, most: int | None = 32) -> tuple[index.IndexSpec, params.Plan]:
    """An index by the rule for buckets of a capacity: distances that should be found and left out come from the data, bits are
    drawn from the thresholds at which these points differ."""
    n, ranges = points.count(), index.informative_ranges(points, 64)
    width = max(2, sum(max(0, b - a + 1) for a, b in ranges))
    plan = params.plan_b(max(n, 2), *params.bits(near, far, max(width, 2 * far)), capacity, lambda x: int(-(-x // 1)))
    return index.IndexSpec("bits", plan.k, min(most or plan.l, plan.l), 7, None, tuple(ranges)), plan


def _blocks_read(spec, queries, points, size: int = 64):
    """(qid, blocks): blocks of `size` entries that a query touches, one at least for each of its tables, when a table lies on disk
    in key order: places come from sums over ranges of keys, so no task sees a whole table."""
    sizes = spec.signatures(points).groupBy("tbl", "key").agg(F.count(F.lit(1)).alias("n"))
    ranged = sizes.withColumn("part", F.shiftright(F.col("key"), 54))  # 1,024 ranges of keys a table
    from pyspark.sql import Window

    starts = ranged.groupBy("tbl", "part").agg(F.sum("n").alias("m"))
    starts = starts.withColumn("start", F.sum("m").over(Window.partitionBy("tbl").orderBy("part")) - F.col("m"))
    placed = ranged.join(F.broadcast(starts.drop("m")), ["tbl", "part"]).withColumn("pos", F.col("start") + F.sum("n").over(Window.partitionBy("tbl", "part").orderBy("key")) - F.col("n"))
    asked = spec.signatures(index.as_points(queries)).withColumnRenamed("id", "qid").join(placed, ["tbl", "key"], "left")
    each = F.coalesce(F.floor((F.col("pos") + F.col("n") - 1) / size) - F.floor(F.col("pos") / size) + 1, F.lit(1))
    return asked.groupBy("qid").agg(F.sum(each).alias("blocks"))


@query()
def hist_blocks(spark, sf_dir):
    """Blocks of 64 bucket entries that a query reads, and its error, by data-driven k (capacity rule) for dimensions 8 to 64. Copies
    share all buckets, so a query that has one finds it; the others meet one point of each histogram, for answer and truth at once."""
    _checkpoints(spark)
    out, several = None, (8, 16, 32, 64)
    every = P.doc_hists(spark, sf_dir, several).checkpoint()
    for bins in several:
        queries, points = P.split(every.where(F.col("bins") == bins).select("id", "v"))
        n, ranges = points.count(), index.informative_ranges(points, bins)
        width = max(2, sum(max(0, b - a + 1) for a, b in ranges))
        plan = params.plan_b(n, *params.bits(6, 24, max(width, 48)), 64)
        spec = index.IndexSpec("bits", plan.k, 4, 7, None, tuple(ranges))
        read = _blocks_read(spec, queries, points)
        alone, each, copies = exact.once(queries, points)
        copies = copies.select("qid", "id", F.lit(0.0).alias("dist"))
        found, truth = (x.unionByName(copies) for x in index.nearest_beside(alone, each, spec, l(1)))
        one = read.agg(F.avg("blocks").alias("blocks")).crossJoin(measures.recall(found, truth).where("metric = 'recall'").select(F.col("value").alias("recall")))
        one = one.crossJoin(measures.guarantee_rate(found, truth, 1.0).select(F.col("value").alias("within_twice"))).select(F.lit(bins).alias("d"), F.lit(plan.k).alias("k"), "blocks", "recall", "within_twice")
        out = one if out is None else out.unionAll(one)
    return out


@query()
def hist_vs_sphere_rect(spark, sf_dir):
    """(method, metric, value): blocks of 64 points a query reads and its error, of signatures and of spheres within boxes. Signatures
    read at least one block a table, and one for each candidate's point; k and l are by the rule for capacities of 8, 32 and 128."""
    queries, points = _hist(spark, sf_dir)
    truth = exact.nearest(queries, points, l(2)).checkpoint()
    leaves = baselines.leaf_search(queries, baselines.kd_leaves(points, 64), 64, "both")
    tried = [("sphere_rect", leaves, leaves, 0, 0)]
    for capacity in (8, 32, 128):
        spec, _ = _planned(points, 6, 24, capacity)
        probed = index.probe(spec.signatures(index.as_points(queries)), index.build(points, spec))
        found = index.answer(queries, index.verify(probed, queries, points, l(2), 64), l(2))
        tried.append((f"signatures_{capacity}", _blocks_read(spec, queries, points), found, spec.k, spec.l))
    out = None
    for name, blocks, answers, k, n in tried:
        one = measures.error(answers, truth).unionByName(blocks.agg(F.avg("blocks").alias("value")).select(F.lit("blocks").alias("metric"), "value"))
        one = one.select("metric", "value", F.lit(name).alias("method"), F.lit(k).alias("k"), F.lit(n).alias("l"))
        out = one if out is None else out.unionAll(one)
    return out


# --- baselines: all exact, so one SQL judges them -----------------------------------------------------------------------

_NN2 = f"WITH {HIST} SELECT q.id AS qid, round(min({l2_sql('q.v', 'p.v')}), 6) AS dist FROM hist q JOIN hist p ON q.id % 20 = 0 AND q.id <> p.id GROUP BY q.id"


def _leaf_query(name, shape):
    def run(spark, sf_dir):
        queries, points = _hist(spark, sf_dir)
        made = baselines.kd_leaves(points) if name == "kd" else baselines.tile_leaves(points)
        return baselines.leaf_search(queries, made, 64, shape).select("qid", F.round("dist", 6).alias("dist"))

    return run


for _name, _shape, _as in (("kd", "box", "kd_nn"), ("tile", "box", "rtree_nn"), ("kd", "both", "sphere_rect_nn")):
    QUERIES[_as], SQL[_as] = _leaf_query(_name, _shape), _NN2


_TOP = "r AS (SELECT qid, id, dist, CAST(row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS INTEGER) AS rank FROM d)"


@query(candidates_sql(HIST, "hist", HIST_DRAW) + f", {_TOP} SELECT qid, rank, id, dist FROM r WHERE rank <= 5")
def hist_lsh_knn(spark, sf_dir):
    """The five nearest among the candidates of the signature index."""
    queries, points = _hist(spark, sf_dir)
    return index.knn(queries, points, HIST_SPEC, l(1), 64, 5)


@query(candidates_sql(HIST, "hist", HIST_DRAW) + " SELECT qid, id, dist FROM d WHERE dist <= 6")
def hist_lsh_within(spark, sf_dir):
    """All candidates of the signature index within 6."""
    queries, points = _hist(spark, sf_dir)
    return index.within(queries, points, HIST_SPEC, l(1), 64, 6)


@query(f"WITH {HIST}, x AS (SELECT q.id AS qid, min({{'d': CAST({l1_sql('q.v', 'p.v')} AS DOUBLE), 'id': p.id}}) AS b FROM hist q JOIN hist p ON q.id % 20 = 0 AND q.id <> p.id GROUP BY q.id) SELECT qid, b.d <= 4 AS hit, CASE WHEN b.d <= 4 THEN b.id END AS id, b.d <= 4 AS same FROM x")
def hist_locate_exact(spark, sf_dir):
    """Exact ball location at radius 4, and (same) ball location from the nearest-neighbour answer, which has to agree."""
    queries, points = _hist(spark, sf_dir)
    other = exact.from_nn(exact.nearest(queries, points, l(1)), 4).select("qid", F.col("hit").alias("same"))
    return exact.locate_exact(queries, points, 4, l(1)).join(other, "qid")


@query()
def hist_index_costs(spark, sf_dir):
    """Rung calls of a ladder in one pass and by halving, distances saved against a scan, and the share of seeds whose index,
    by the rule for a chance of success, finds a neighbour within twice the best."""
    queries, points = _hist(spark, sf_dir)
    found = index.number_met(queries, points, HIST_SPEC)
    rows = measures.speedup(found, queries, points.count())
    for mode in ("onepass", "binary"):
        rows = rows.unionAll(measures.oracle_calls(24, queries, mode).withColumn("metric", F.lit(f"calls_{mode}")))
    spec, plan = _planned(points, 6, 24, 64, None)
    specs = [index.IndexSpec("bits", spec.k, params.boost(plan.l, 0.05), seed, None, spec.ranges) for seed in (1, 2, 3)]
    answers, truth = index.nearest_of_each(queries, points, specs, l(1))
    runs = None
    for seed, found in zip((1, 2, 3), answers, strict=True):
        rate = measures.guarantee_rate(found, truth, 1.0)
        one = rate.select(F.lit(seed).alias("seed"), (F.col("value") >= 0.9).alias("ok"))
        runs = one if runs is None else runs.unionAll(one)
    return rows.unionAll(measures.success_rate(runs))


@query()
def zcurve_nn(spark, sf_dir):
    queries, points = _hist(spark, sf_dir)
    return baselines.curve_search(queries, points, 0, 51, 64)


@query(f"WITH {HIST} SELECT q.id AS qid, p.id, round({l1_sql('q.v', 'p.v')}, 6) AS dist FROM hist q JOIN hist p ON q.id % 20 = 0 AND q.id <> p.id WHERE {l1_sql('q.v', 'p.v')} <= 12")
def vantage_within(spark, sf_dir):
    """All within 12. Distances of histograms are whole, so none is rounded."""
    queries, points = _hist(spark, sf_dir)
    return baselines.pivot_within(queries, points, 12, l(1), 64)[0]


_CODE = "code AS MATERIALIZED (SELECT id, " + " + ".join(f"CASE WHEN v[{i + 1}] >= 0 THEN {1 << i}::BIGINT ELSE 0 END" for i in range(62)) + " AS code FROM emb)"


@query(f"WITH {EMB}, {_CODE} SELECT q.id AS qid, p.id, CAST(bit_count(xor(q.code, p.code)) AS BIGINT) AS dist FROM code q JOIN code p ON q.id % 20 = 0 AND q.id <> p.id AND bit_count(xor(q.code, p.code)) <= 17")
def hamming_within(spark, sf_dir):
    codes = baselines.sign_codes(P.embeddings(spark, sf_dir))
    queries = codes.where("id % 20 = 0").select(F.col("id").alias("qid"), F.col("code").alias("qcode"))
    return baselines.hamming_within(queries, codes, 62, 17)


@query(f"WITH {EMB}, c AS (SELECT * FROM emb) SELECT q.id AS qid, round(min({l2_sql('q.v', 'p.v')}), 6) AS dist FROM c q JOIN c p ON q.id % 20 = 0 AND q.id <> p.id GROUP BY q.id")
def pca_full_nn(spark, sf_dir):
    """Principal components, all of them: a rotation, so distances stay."""
    queries, points = P.split(embed.pca(P.embeddings(spark, sf_dir), 64, 64))
    return exact.nearest(queries, points, l(2)).select("qid", F.round("dist", 6).alias("dist"))


@query()
def pca_recall(spark, sf_dir):
    """Recall of the nearest neighbour after keeping k principal components."""
    queries, points = _hist(spark, sf_dir)
    truth, out = exact.nearest(queries, points, l(2)), None
    for k in (2, 8, 24):
        q, p = P.split(embed.pca(points, 64, k))
        one = measures.recall(exact.nearest(q, p, l(2)), truth).withColumn("k", F.lit(k))
        out = one if out is None else out.unionAll(one)
    return out


# --- embeddings -------------------------------------------------------------------------------------------------------


@query(nearest_sql(EMB, "emb", l2_sql))
def emb_exact_nn(spark, sf_dir):
    queries, points = P.split(P.embeddings(spark, sf_dir))
    return exact.knn(queries, points, 1, l(2)).withColumn("dist", F.round("dist", 6))


@query(nearest_sql(EMB, "emb", l2_sql, 10))
def emb_exact_knn(spark, sf_dir):
    queries, points = P.split(P.embeddings(spark, sf_dir))
    return exact.knn(queries, points, 10, l(2), "sql", 64).withColumn("dist", F.round("dist", 6))


@query(nearest_sql(EMB, "emb", l1_sql, 3))
def emb_exact_knn_fold(spark, sf_dir):
    queries, points = P.split(P.embeddings(spark, sf_dir))
    return exact.knn(queries, points, 3, l(1), "hof").withColumn("dist", F.round("dist", 6))


@query(f"WITH {EMB} SELECT q.id AS qid, p.id, round({l2_sql('q.v', 'p.v')}, 6) AS dist FROM emb q JOIN emb p ON q.id % 20 = 0 AND q.id <> p.id WHERE {l2_sql('q.v', 'p.v')} <= 1.2")
def emb_within(spark, sf_dir):
    queries, points = P.split(P.embeddings(spark, sf_dir))
    return exact.within(queries, points, 1.2, l(2)).withColumn("dist", F.round("dist", 6))


#: Short keys and many tables: these points lie so evenly that nine tenths of the nearest need half of all pairs. The narrow
#: setting, a twentieth of the pairs, finds about a quarter of the nearest (emb_nn_recall).
EMB_WIDE, EMB_WIDE_DRAW = index.IndexSpec("bits", 10, 48, 202, None, EMB_RANGES), draw_bits(list(EMB_RANGES), 10, 48, 202)
EMB_SPEC = index.IndexSpec("bits", 14, 12, 202, None, EMB_RANGES)
EMB_DRAW = draw_bits(list(EMB_RANGES), 14, 12, 202)
_EMB_ANSWER = ", r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS n FROM d) SELECT h.id AS qid, r.id IS NOT NULL AS hit, r.id, r.dist FROM embq h LEFT JOIN r ON r.qid = h.id AND n = 1 WHERE h.id % 20 = 0"


@query(candidates_sql(EMBQ, "embq", EMB_WIDE_DRAW) + _EMB_ANSWER)
def emb_lsh_nn(spark, sf_dir):
    """Nearest among the candidates of the signature index, at a setting whose measured recall is above 0.9 (emb_nn_recall)."""
    queries, points = P.split(P.emb_q(spark, sf_dir))
    return index.locate(queries, points, EMB_WIDE, HAMMING, 64)


@query(candidates_sql(EMBQ, "embq", EMB_DRAW) + _EMB_ANSWER)
def emb_lsh_nn_narrow(spark, sf_dir):
    """As emb_lsh_nn with long keys and few tables: cheap, and far from that recall on such points."""
    queries, points = P.split(P.emb_q(spark, sf_dir))
    return index.locate(queries, points, EMB_SPEC, HAMMING, 64)


@query(candidates_sql(EMBQ, "embq", EMB_DRAW) + " SELECT 'hit' AS metric, count(*) AS value FROM (SELECT DISTINCT qid FROM d WHERE dist <= 100)")
def emb_waves(spark, sf_dir):
    """Tables probed in waves of three; a query with an answer within 100 probes no more. The answered are those of a full probe."""
    queries, points = P.split(P.emb_q(spark, sf_dir))
    _checkpoints(spark)
    return index.waves(queries, points, EMB_SPEC, HAMMING, 64, 100, 3).agg(F.count_if("hit").alias("value")).select(F.lit("hit").alias("metric"), "value")


_LADDER = ladder.plan(64.0, 160.0, 0.35, index.IndexSpec("bits", 14, 6, 303, None, EMB_RANGES), [16, 12, 9, 7])
_LADDER_WIDE = ladder.plan(64.0, 160.0, 0.35, index.IndexSpec("bits", 14, 48, 303, None, EMB_RANGES), [11, 9, 8, 7])


def _ladder_sql(plan: ladder.Ladder, every: int = 20) -> str:
    """Rows whose id divides by `every` are asked, with 1 all rows."""
    asked = lambda rows: f"{rows}.id % {every} = 0" if every > 1 else "true"
    parts, names = [], []
    for i, spec in enumerate(plan.specs):
        draw = draw_bits(list(EMB_RANGES), spec.k, spec.l, spec.seed)
        parts.append(keys_sql("embq", draw).replace("k AS", f"k{i} AS", 1))
        names.append(f"SELECT {i} AS level, * FROM k{i}")
    return f"""WITH {EMBQ}, {', '.join(parts)}, k AS ({' UNION ALL '.join(names)}),
c AS (SELECT DISTINCT x.id AS qid, y.id, level FROM k x JOIN k y USING (level, tbl, key) WHERE {asked('x')} AND x.id <> y.id),
d AS (SELECT c.*, CAST({l1_sql('q.v', 'p.v')} AS DOUBLE) AS dist FROM c JOIN embq q ON q.id = c.qid JOIN embq p ON p.id = c.id),
r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY level, dist, id) AS n FROM d WHERE dist <= {plan.r0} * pow({1 + plan.eps}, level + 1))
SELECT h.id AS qid, r.id IS NOT NULL AS hit, r.id, r.dist, CAST(r.level AS INTEGER) AS level FROM embq h LEFT JOIN r ON r.qid = h.id AND n = 1 WHERE {asked('h')}"""


@query(_ladder_sql(_LADDER_WIDE, 1))
def emb_ladder_nn(spark, sf_dir):
    """The ladder's answer for every embedding, at a setting whose measured recall is above 0.9 (emb_nn_recall)."""
    return _ladder_wide(*P.split(P.emb_q(spark, sf_dir), 1))


def _ladder_wide(queries, points):
    return ladder.search(queries, points, _LADDER_WIDE, HAMMING, 64, "onepass")


@query(_ladder_sql(_LADDER))
def emb_ladder_nn_narrow(spark, sf_dir):
    """As emb_ladder_nn with fewer tables."""
    queries, points = P.split(P.emb_q(spark, sf_dir))
    return ladder.search(queries, points, _LADDER, HAMMING, 64, "onepass")


@query()
def emb_nn_recall(spark, sf_dir):
    """Recall of the true nearest neighbour, against all points, of the indexes and ladders over embeddings."""
    asked = P.split(P.emb_q(spark, sf_dir))
    found = {f.__name__: f(spark, sf_dir) for f in (emb_lsh_nn, emb_lsh_nn_narrow)}
    found |= {"emb_ladder_nn": _ladder_wide(*asked), "emb_ladder_nn_narrow": emb_ladder_nn_narrow(spark, sf_dir)}
    truth, out = exact.nearest(*asked, HAMMING), None
    for name, answers in found.items():
        one = measures.recall(answers.where("hit"), truth).select(F.lit(name).alias("query"), "metric", "value")
        out = one if out is None else out.unionAll(one)
    return out


@query("SELECT 'contract' AS metric, 0.0::DOUBLE AS value")
def emb_ladder_binary_contract(spark, sf_dir):
    """Answers by halving that lie outside the radius of the rung that gave them: none."""
    found = emb_ladder_binary(spark, sf_dir).where("hit")
    reach = F.lit(_LADDER.r0) * F.pow(F.lit(1 + _LADDER.eps), F.col("level") + 1)
    return found.agg(F.count_if(F.col("dist") > reach + 1e-9).cast("double").alias("value")).select(F.lit("contract").alias("metric"), "value")


@query()
def emb_ladder_binary(spark, sf_dir):
    queries, points = P.split(P.emb_q(spark, sf_dir))
    _checkpoints(spark)
    return ladder.search(queries, points, _LADDER, HAMMING, 64, "binary")


def _checkpoints(spark) -> None:
    """A folder for checkpoints, if a local session has none (tests); on a cluster it has to be named, as executors must share it."""
    if not spark.conf.get("spark.checkpoint.dir", None) and not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir has to name a folder that driver and executors share")
        import tempfile

        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="nearspark-"))


def _ratios(queries, points, images_q, images_p, d: int, p: float, square: bool = False):
    """Smallest and largest ratio of image distance over true distance of queries to all other points, kept batch by batch."""
    import numpy as np
    import pandas as pd

    def kernel(qids, qs, ids, vs):
        low, high = np.inf, -np.inf
        for qid, q in zip(qids, qs, strict=True):
            true, image = exact.distances(vs[:, :d], q[:d], p), exact.distances(vs[:, d:], q[d:], 2)
            at = (ids != qid) & (true > 0)
            if at.any():
                ratio = (image[at] ** 2 if square else image[at]) / true[at]
                low, high = min(low, ratio.min()), max(high, ratio.max())
        return pd.DataFrame({"low": [low], "high": [high]})

    double = lambda c: F.col(c).cast("array<double>")
    both = lambda x, y, i, v: x.withColumnRenamed(v, "v").join(y.select(i, F.col(v).alias("w")), i).select(i, F.concat(double("v"), double("w")).alias(v))
    sums = exact.fold(both(queries, images_q, "qid", "qv"), both(points, images_p, "id", "v"), kernel, "low double, high double")
    return measures.spread(sums)


@query()
def emb_project_distortion(spark, sf_dir):
    """(dist, k, low, high, distortion) of pair distances, of queries to all points, after random projection."""
    queries, points = P.split(P.embeddings(spark, sf_dir))
    out = None
    for dist, k in (("gaussian", 16), ("gaussian", 64), ("gaussian", 256), ("orthonormal", 32)):
        q, p = P.split(embed.project(points, 64, k, dist))
        one = _ratios(queries, points, q, p, 64, 2).select(F.lit(dist).alias("kind"), F.lit(k).alias("k"), "metric", "value")
        out = one if out is None else out.unionAll(one)
    return out


@query()
def emb_norm_concentration(spark, sf_dir):
    """Squared length of images over squared length: its mean, and the shares beyond 1.5 and under 1 / 1.5, with the bounds."""
    points, out = P.embeddings(spark, sf_dir), None
    norm = lambda v: F.aggregate(v, F.lit(0.0), lambda s, x: s + x * x)
    for k in (16, 64, 256):
        ratio = embed.project(points, 64, k).withColumnRenamed("v", "w").join(points, "id").select((norm(F.col("w")) / norm(F.col("v"))).alias("ratio"))
        one = measures.norm_concentration(ratio, 1.5).select(F.lit(k).alias("k"), "metric", "value", F.lit(params.tail_upper(k, 1.5)).alias("bound"))
        out = one if out is None else out.unionAll(one)
    return out


@query()
def term_norm_concentration(spark, sf_dir):
    """Squared lengths of word-count vectors of 4,096 places after projection on 64 random signs: mean and tails, with both bounds."""
    rows = P.term_signs(P.term_vectors(spark, sf_dir)).where("norm > 0")
    ratio = rows.select((F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x) / F.col("norm")).alias("ratio"))
    return measures.norm_concentration(ratio, 1.5).withColumn("bound", F.when(F.col("metric") == "above", F.lit(params.tail_upper(64, 1.5))).when(F.col("metric") == "below", F.lit(params.tail_lower(64, 1.5))))


_CELL_HASH = draw_universal(2, 64, 5)


def _mod(x: str) -> str:
    return f"((({x}) % {_CELL_HASH.prime} + {_CELL_HASH.prime}) % {_CELL_HASH.prime})"


_MIXED = _mod(f"{_mod(f'{_mod("c0")} * {_CELL_HASH.factors[0]}')} + {_mod('c1')} * {_CELL_HASH.factors[1]}")


@query(f"WITH {PART2}, c AS (SELECT DISTINCT CAST(floor(v[1] / {params.grid_side(2, 2, 0.5, 0.02)!r}) AS BIGINT) AS c0, CAST(floor(v[2] / {params.grid_side(2, 2, 0.5, 0.02)!r}) AS BIGINT) AS c1 FROM part2) SELECT CAST({_MIXED} % 64 AS BIGINT) AS slot, count(*) AS cells FROM c GROUP BY 1")
def grid_second_level(spark, sf_dir):
    """Cells of the grid in the slots of a universal hash: the table that keeps only cells that are not empty."""
    side = params.grid_side(2, 2, 0.5, 0.02)
    cells = P.part2(spark, sf_dir).select(*grid.cell(F.col("v"), side, 2)).distinct()
    return cells.groupBy(_CELL_HASH.bucket([F.col("c0"), F.col("c1")]).alias("slot")).agg(F.count(F.lit(1)).alias("cells"))


@query("WITH w AS (SELECT count(DISTINCT l_partkey) AS w FROM lineitem GROUP BY l_orderkey), z AS (SELECT count(*) AS n, max(w) AS w FROM w) SELECT unnest(['boost_l', 'padded_dim', 'step', 'tail_lower', 'collision_k3_l4', 'dot_as_resemblance']) AS name, round(unnest([4.0 * ceil(ln(1 / 0.05)), greatest(14.0, floor(3 * ln(n)) + 1), 0.5 * 8 / 64, 64 * exp(-32 * (1 / 1.5 - 1 + ln(1.5))), 1 - pow(1 - pow(2.0 / (2 * w - 2), 3), 4), 2.0 / (2 * w - 2)]::DOUBLE[]), 9) AS value FROM z WHERE w > 1")
def closed_forms(spark, sf_dir):
    """Parameters in closed form, for the baskets of the orders: tables for a chance of failure, padding for their number, quantisation
    step, tail bound, the resemblance that two parts in common mean between the largest, and the chance that such two collide."""
    weights = P.baskets(spark, sf_dir).groupBy("id").agg(F.count(F.lit(1)).alias("w"))
    own = weights.agg(F.count(F.lit(1)).alias("n"), F.max("w").alias("w")).first()
    if (own.w or 0) < 2:
        return spark.createDataFrame([], "name string, value double")
    plan, like = params.manual(3, 4), params.dot_to_resemblance(2, own.w, own.w)
    rows = [
        ("boost_l", float(params.boost(plan.l, 0.05))),
        ("padded_dim", float(params.padded_dim(3, own.n, 14))),
        ("step", embed.step_for(0.5, 8, 64)),
        ("tail_lower", params.tail_lower(64, 1.5)),
        ("collision_k3_l4", params.collision(like, plan.k, plan.l)),
        ("dot_as_resemblance", like),
    ]
    return spark.createDataFrame([(k, round(x, 9)) for k, x in rows], "name string, value double")


@query()
def chain_distortion(spark, sf_dir):
    """l_1 distances of histograms and squared distances of their images along the chain of embeddings. Ratios are looked through in
    single precision; what its error leaves a chance to be the least or the largest is computed again in double precision."""
    import numpy as np
    import pandas as pd

    images, held = embed.unary_images(64, 512, 52), [None] * 5
    mapped = lambda v: images(np.clip(np.floor(v), 0, 52).astype(np.int64))

    def short(v, centre):
        """Images less their centre, in single precision, and their squared lengths."""
        image = (mapped(v) - centre).astype(np.float32)
        return image, (image * image).sum(axis=1)

    def spread(q, rows, true, place, low, high):
        gap = mapped(rows[place]) - mapped(q[None])
        ratio = (gap * gap).sum(axis=1) / true[place]
        return min(low, ratio.min()), max(high, ratio.max())

    def kernel(qids, qs, ids, vs):
        if held[0] is not qids:
            centre = mapped(qs[:256]).mean(axis=0)
            held[:3] = qids, centre, short(qs, centre)
            held[3:] = (np.inf, -np.inf) if held[3] is None else held[3:]
        (asked, own), (image, norm), (low, high) = held[2], short(vs, held[1]), held[3:]
        slack = 520 * 2**-24 * (np.sqrt(own.max(initial=0)) + np.sqrt(norm.max(initial=0))) ** 2  # of all roundings of 512 terms
        far = exact.scan(qs, vs, 1)
        for at in range(0, len(qs), 256):
            square = (-2 * asked[at : at + 256]) @ image.T
            for q, length, row in zip(qs[at : at + 256], own[at : at + 256], square, strict=True):
                true, rows = next(far), vs
                row += norm
                row += length
                if not true.all():
                    row, rows, true = row[true > 0], vs[true > 0], true[true > 0]
                if not len(row):
                    continue
                ratio = row / true
                if ratio.min() - slack < low or ratio.max() + slack > high:
                    room = slack / true
                    place = np.flatnonzero((ratio - room < low) | (ratio + room > high))
                    if len(place) > 100:  # the ends narrow what is left
                        low, high = spread(q, rows, true, [np.argmin(ratio), np.argmax(ratio)], low, high)
                        place = np.flatnonzero((ratio - room < low) | (ratio + room > high))
                    if len(place):
                        low, high = spread(q, rows, true, place, low, high)
        held[3:] = low, high
        return pd.DataFrame({"low": [low], "high": [high]})

    queries, points = _hist(spark, sf_dir)  # equal histograms have equal ratios: one of each is enough
    once = lambda rows, i, v: rows.groupBy(v).agg(F.min(i).alias(i)).select(i, v)
    return measures.spread(exact.fold(once(queries, "qid", "qv"), once(points, "id", "v"), kernel, "low double, high double"))


_SENSE = draw_bits(list(HIST_RANGES), 64, 1, 9).tables[0]
_ALL_PAIRS = f"pr AS MATERIALIZED (SELECT q.id AS qid, p.id, CAST({l1_sql('q.v', 'p.v')} AS DOUBLE) AS dist, q.v AS a, p.v AS b FROM hist q JOIN hist p ON q.id % 20 = 0 AND q.id <> p.id)"


@query(f"WITH {HIST}, {_ALL_PAIRS}, g AS (SELECT dist, list_sum(list_transform(range(1, 65), lambda j: CASE WHEN (a[({[c + 1 for c, _ in _SENSE]})[j]] >= ({[t for _, t in _SENSE]})[j]) = (b[({[c + 1 for c, _ in _SENSE]})[j]] >= ({[t for _, t in _SENSE]})[j]) THEN 1 ELSE 0 END)) AS same FROM pr) SELECT CAST(floor(dist / 12.0) AS INTEGER) AS band, count(*) AS pairs, round(sum(same) / (64.0 * count(*)), 6) AS agree FROM g GROUP BY 1")
def bit_sensitivity(spark, sf_dir):
    """Empirical chance that one drawn bit agrees, by distance band of histograms; pairs are summed up band by band in the kernel."""
    import numpy as np
    import pandas as pd

    coord, level = (np.array(x) for x in zip(*_SENSE, strict=True))

    def kernel(qids, qs, ids, vs):
        number = np.zeros((64, 65), np.int64)  # pairs by band and by bits that agree; two histograms are 200 apart at most
        held, asked = (np.where(x[:, coord] >= level, 1, -1).astype(np.float32) for x in (vs, qs))
        far = exact.scan(qs, vs, 1)
        for at in range(0, len(qs), 32):
            for qid, signs in zip(qids[at : at + 32], asked[at : at + 32] @ held.T, strict=True):
                code = (next(far) // 12).astype(np.int64) * 65 + ((signs + 64) / 2).astype(np.int64)
                if (own := ids == qid).any():
                    code = code[~own]
                number += np.bincount(code, minlength=number.size).reshape(number.shape)
        pairs, same = number.sum(axis=1), number @ np.arange(65)
        return pd.DataFrame({"band": np.arange(64, dtype=np.int32), "pairs": pairs, "same": same})[pairs > 0]

    found = exact.fold(*_hist(spark, sf_dir), kernel, "band int, pairs long, same long").groupBy("band").agg(F.sum("pairs").alias("pairs"), F.sum("same").alias("same"))
    return found.select("band", "pairs", F.round(F.col("same") / (64 * F.col("pairs")), 6).alias("agree"))


@query(candidates_sql(HIST, "hist", HIST_DRAW) + f", {_ALL_PAIRS}, h AS (SELECT pr.dist, votes IS NOT NULL AS hit FROM pr LEFT JOIN c USING (qid, id)) SELECT unnest(['good', 'near', 'bad', 'far']) AS metric, unnest([count_if(hit AND dist <= 6), count_if(dist <= 6), count_if(hit AND dist > 30), count_if(dist > 30)])::DOUBLE AS value FROM h")
def hist_collisions(spark, sf_dir):
    """Good collisions of near pairs and bad ones of far pairs in the signature index; pairs are counted in the kernel."""
    import numpy as np
    import pandas as pd

    coord = np.array([[c for c, _ in t] for t in HIST_DRAW.tables])
    level = np.array([[x for _, x in t] for t in HIST_DRAW.tables])
    signs = lambda v: np.stack([np.packbits(v[:, c] >= x, axis=1) for c, x in zip(coord, level, strict=True)], axis=1)

    def kernel(qids, qs, ids, vs):
        n, held, asked = np.zeros(4, np.int64), signs(vs), signs(qs)
        for qid, q, own in zip(qids, qs, asked, strict=True):
            at = ids != qid
            dist, hit = exact.distances(vs[at], q, 1), (held[at] == own).all(axis=2).any(axis=1)
            n += [(hit & (dist <= 6)).sum(), (dist <= 6).sum(), (hit & (dist > 30)).sum(), (dist > 30).sum()]
        return pd.DataFrame({"metric": ["good", "near", "bad", "far"], "value": n.astype(float)})

    return exact.fold(*_hist(spark, sf_dir), kernel, "metric string, value double").groupBy("metric").agg(F.sum("value").alias("value"))


# --- grid -------------------------------------------------------------------------------------------------------------

_R, _EPS = 0.02, 0.5
_SIDE = params.grid_side(2, 2, _EPS, _R)
_CELLS = f"""cells AS MATERIALIZED (SELECT id, CAST(floor(v[1] / {_SIDE!r}) AS BIGINT) + o[1] AS c0, CAST(floor(v[2] / {_SIDE!r}) AS BIGINT) + o[2] AS c1, v FROM part2, (SELECT unnest({[list(o) for o in grid.offsets(2, _EPS, 2.0)]}) AS o)),
balls AS MATERIALIZED (SELECT id, c0, c1 FROM cells WHERE pow(greatest(c0 * {_SIDE!r} - v[1], 0.0, v[1] - (c0 + 1) * {_SIDE!r}), 2.0) + pow(greatest(c1 * {_SIDE!r} - v[2], 0.0, v[2] - (c1 + 1) * {_SIDE!r}), 2.0) <= {_R**2!r}),
dict AS (SELECT c0, c1, min(id) AS a, max(id) AS b FROM balls GROUP BY c0, c1)"""


def _part(spark, sf_dir):
    return P.split(P.part2(spark, sf_dir))


@query(f"WITH {PART2}, {_CELLS}, f AS (SELECT q.id AS qid, q.v, CASE WHEN a <> q.id THEN a WHEN b <> q.id THEN b END AS id FROM part2 q LEFT JOIN dict ON c0 = CAST(floor(q.v[1] / {_SIDE!r}) AS BIGINT) AND c1 = CAST(floor(q.v[2] / {_SIDE!r}) AS BIGINT) WHERE q.id % 20 = 0) SELECT qid, f.id IS NOT NULL AS hit, f.id, round({l2_sql('f.v', 'p.v')}, 6) AS dist FROM f LEFT JOIN part2 p ON p.id = f.id")
def grid_locate_part(spark, sf_dir):
    queries, points = _part(spark, sf_dir)
    return grid.locate(queries, grid.balls_to_cells(points, 2, _R, _EPS), points, 2, _R, _EPS).withColumn("dist", F.round("dist", 6))


@query(f"WITH {PART2}, {_CELLS} SELECT 'mean' AS metric, round(avg(n), 6) AS value FROM (SELECT count(*) AS n FROM balls GROUP BY id) UNION ALL SELECT 'most', CAST(max(n) AS DOUBLE) FROM (SELECT count(*) AS n FROM balls GROUP BY id)")
def grid_cells_per_ball(spark, sf_dir):
    return measures.cells_per_ball(grid.balls_to_cells(P.part2(spark, sf_dir), 2, _R, _EPS)).withColumn("value", F.round("value", 6))


@query(f"WITH {PART2}, b AS (SELECT q.id AS qid, min({l2_sql('q.v', 'p.v')}) AS best FROM part2 q JOIN part2 p ON q.id % 20 = 0 AND q.id <> p.id GROUP BY q.id) SELECT 'missed' AS metric, 0.0::DOUBLE AS value UNION ALL SELECT 'false_hits', 0.0 FROM b HAVING count(*) > 0")
def grid_contract(spark, sf_dir):
    """The grid is never wrong: no query with a centre within r goes without, none beyond (1 + eps) r gets one."""
    queries, points = _part(spark, sf_dir)
    found = grid.locate(queries, grid.balls_to_cells(points, 2, _R, _EPS), points, 2, _R, _EPS)
    return measures.contract(found, exact.nearest(queries, points, l(2)), _R, _EPS)


_NEAR_CELLS = f"""own AS (SELECT CAST(floor(v[1] / {_SIDE!r}) AS BIGINT) AS c0, CAST(floor(v[2] / {_SIDE!r}) AS BIGINT) AS c1, min(id) AS a, max(id) AS b FROM part2 GROUP BY ALL),
met AS (SELECT balls.id AS qid, CASE WHEN a <> balls.id THEN a WHEN b <> balls.id THEN b END AS id FROM balls JOIN own USING (c0, c1) WHERE balls.id % 20 = 0)"""


@query(f"WITH {PART2}, {_CELLS}, {_NEAR_CELLS} SELECT p.id AS qid, count(met.id) > 0 AS hit, min(met.id) AS id FROM part2 p LEFT JOIN met ON met.qid = p.id WHERE p.id % 20 = 0 GROUP BY p.id")
def grid_query_probe(spark, sf_dir):
    """The dual: cells are enumerated around queries, centres are stored once. Rows with the hit of either side."""
    queries, points = _part(spark, sf_dir)
    return grid.locate_query_side(queries, points, 2, _R, _EPS)


@query("SELECT 'missed' AS metric, 0.0::DOUBLE AS value UNION ALL SELECT 'false_hits', 0.0")
def grid_line4_contract(spark, sf_dir):
    """The contract of the grid in four dimensions under the maximum norm."""
    queries, points = P.split(P.line4(spark, sf_dir))
    found = grid.locate(queries, grid.balls_to_cells(points, 4, 0.05, 0.8, float("inf")), points, 4, 0.05, 0.8, float("inf"))
    return measures.contract(found, exact.nearest(queries, points, l(float("inf"))), 0.05, 0.8)


@query()
def grid_line4(spark, sf_dir):
    """Four dimensions and the maximum norm."""
    queries, points = P.split(P.line4(spark, sf_dir))
    return grid.locate(queries, grid.balls_to_cells(points, 4, 0.05, 0.8, float("inf")), points, 4, 0.05, 0.8, float("inf"))


@query("SELECT 'beyond' AS metric, 0.0::DOUBLE AS value UNION ALL SELECT 'unanswered', 0.0")
def grid_ladder_contract(spark, sf_dir):
    """The ladder of grids: no answer is farther than (1 + eps)(1 + eps') times the best, or the first rung, and none is missing."""
    found = grid_ladder_nn(spark, sf_dir)
    bad = F.count_if(F.col("dist") > F.greatest(F.col("best") * 2.25, F.lit(0.003)) + 1e-9).cast("double").alias("beyond")
    one = found.agg(bad, F.count_if(~F.col("hit")).cast("double").alias("unanswered"))
    return one.select(F.explode(F.array(*[F.struct(F.lit(k).alias("metric"), F.col(k).alias("value")) for k in ("beyond", "unanswered")])).alias("m")).select("m.*")


@query()
def grid_ladder_nn(spark, sf_dir):
    """A ladder of grids in the plane, and the true distance beside the answer."""
    queries, points = _part(spark, sf_dir)
    found = ladder.grid_search(queries, points, ladder.plan(0.002, 0.3, 0.5), 2, 0.5)
    return found.join(exact.nearest(queries, points, l(2)).select("qid", F.col("dist").alias("best")), "qid")


@query()
def project_grid_nn(spark, sf_dir):
    """Projection of histograms to two dimensions, then the ladder of grids; the answer's true distance beside the best."""
    queries, points = _hist(spark, sf_dir)
    q, p = P.split(embed.project(points, 64, 2))
    found = ladder.grid_search(q, p, ladder.plan(0.25, 64.0, 0.5), 2, 0.5).select("qid", "id")
    dist = found.join(points, "id", "left").join(queries, "qid").select("qid", "id", lp(F.col("v"), F.col("qv"), 2, 64).alias("dist"))
    return dist.join(exact.nearest(queries, points, l(2)).select("qid", F.col("dist").alias("best")), "qid")


@query("SELECT CAST(c_custkey AS BIGINT) AS qid, o AS id, round(d, 6) AS dist FROM (SELECT a.c_custkey, b.c_custkey AS o, abs(a.c_acctbal - b.c_acctbal) AS d, row_number() OVER (PARTITION BY a.c_custkey ORDER BY round(abs(a.c_acctbal - b.c_acctbal), 6), b.c_custkey) AS n FROM customer a JOIN customer b ON a.c_custkey % 20 = 0 AND a.c_custkey <> b.c_custkey) WHERE n = 1")
def line_nn(spark, sf_dir):
    queries, points = P.split(P.cust1(spark, sf_dir))
    return exact.nearest(queries, points, l(float("inf"))).withColumn("dist", F.round("dist", 6))


# --- dynamic points, pairs, clusters ------------------------------------------------------------------------------------

_KINDS = ["click", "error", "purchase", "signup", "view"]
_UD = "ud AS MATERIALIZED (SELECT user_id * 100000 + date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS id, [" + ", ".join(f"CAST(count_if(event_type = '{k}') AS INTEGER)" for k in _KINDS) + "] AS v FROM events GROUP BY user_id, CAST(ts AS DATE)), u AS MATERIALIZED (SELECT min(id) AS id, v FROM ud GROUP BY v)"
_RADII = [1.0, 2.0, 4.0, 8.0, 16.0]
_KEYS = " UNION ALL ".join(f"SELECT {i} AS level, array_to_string(list_transform(v, lambda x: CAST(floor(x / {r}) AS BIGINT)), ',') AS cell, id, v FROM u" for i, r in enumerate(_RADII))


@query(f"WITH {_UD}, k AS ({_KEYS}), e AS (SELECT level, min(id) AS a, max(id) AS b, arg_min(v, id) AS x, arg_max(v, id) AS y FROM k GROUP BY level, cell HAVING min(id) < max(id)) SELECT CAST(level AS INTEGER) AS level, a, b, CAST({l1_sql('x', 'y')} AS DOUBLE) AS dist FROM e ORDER BY level, dist, a, b LIMIT 1")
def ev_closest_pair(spark, sf_dir):
    """Approximate closest pair of distinct daily profiles: the finest of five rungs of cells that holds two, without pairs across
    a border; ev_closest_pair_balls has no such limits."""
    return cluster.closest_by_ladder(cluster.collapse(P.user_day(spark, sf_dir, _KINDS)), _RADII, 5, l(1))


@query()
def ev_closest_pair_balls(spark, sf_dir):
    """The closest pair of distinct daily profiles up to a factor of 4: the smallest radius at which a cell meets two balls."""
    _checkpoints(spark)
    return cluster.closest_by_balls(P.user_day(spark, sf_dir, _KINDS), 5, 1.0)


@query(f"WITH {_UD} SELECT a.id AS a, b.id AS b, CAST({l1_sql('a.v', 'b.v')} AS DOUBLE) AS dist FROM u a JOIN u b ON a.id < b.id AND {l1_sql('a.v', 'b.v')} <= 1")
def ev_pairs_within(spark, sf_dir):
    return exact.within_pairs(cluster.collapse(P.user_day(spark, sf_dir, _KINDS)).select("id", "v"), 1.0, l(1), 5)


@query()
def ev_agglomerate(spark, sf_dir):
    _checkpoints(spark)
    return cluster.agglomerate(P.user_day(spark, sf_dir, _KINDS).select("id", "v"), 1.5, 5, l(2))


@query()
def ev_greedy_match(spark, sf_dir):
    _checkpoints(spark)
    return cluster.greedy_match(cluster.collapse(P.user_day(spark, sf_dir, _KINDS)).select("id", "v"), 1.5, 5, l(2))


#: Three days on which the moving parts are looked at; radii of the rungs of their closest pair.
_DAYS, _RUNGS = (5, 12, 29), [0.0002 * 2**i for i in range(12)]
_ALIVE = "SELECT id, v, id % 30 AS born, CASE WHEN id % 3 = 0 THEN id % 30 + 7 ELSE 1000 END AS dies FROM part2"
_MOVING = f"moving AS MATERIALIZED ({_ALIVE}), days AS (SELECT unnest({list(_DAYS)}) AS day)"


def _moving(spark, sf_dir):
    """Inserts of all parts, day by day, and deletes of a third of them a week later: (id, v, op, version)."""
    points = P.part2(spark, sf_dir)
    born = points.select("id", "v", F.lit("insert").alias("op"), (F.col("id") % 30).alias("version"))
    dies = points.where("id % 3 = 0").select("id", "v", F.lit("delete").alias("op"), (F.col("id") % 30 + 7).alias("version"))
    return born.unionAll(dies)


def _alive(changes, day: int):
    return grid.apply_delta(changes.where(F.col("version") <= day), ["v"]).select("id", "v")


@query(f"WITH {PART2}, {_MOVING}, a AS (SELECT day, id, v FROM moving, days WHERE born <= day AND dies > day), b AS (SELECT x.day, min({l2_sql('x.v', 'y.v')}) AS best FROM a x JOIN a y ON x.day = y.day AND x.id < y.id GROUP BY x.day) SELECT CAST(day AS INTEGER) AS day, round(best, 9) AS best, true AS near FROM b")
def part_dynamic_closest(spark, sf_dir):
    """The closest pair of moving parts after inserts and deletes, from the log of cells on all rungs: within a factor of four of
    the exact one (near), which follows from it as all closer pairs are within its distance."""
    changes = _moving(spark, sf_dir)
    log, out = cluster.rung_log(changes, _RUNGS, 2, 1.0), None
    for day in _DAYS:
        alive = _alive(changes, day)
        got = cluster.closest_now(log.where(F.col("version") <= day), alive, 2).first()
        best = exact.closest_pair(alive, max(got.dist, 1e-9), l(2), 2).select(F.lit(day).alias("day"), F.round("dist", 9).alias("best"), (F.lit(got.dist) <= F.greatest(4 * F.col("dist"), F.lit(3 * _RUNGS[0])) + 1e-12).alias("near"))
        out = best if out is None else out.unionAll(best)
    return out


@query(f"SELECT unnest({list(_DAYS)}) AS day, 0.0::DOUBLE AS missed, 0.0::DOUBLE AS false_hits")
def grid_dynamic_contract(spark, sf_dir):
    """The grid after inserts and deletes of balls keeps its contract against the points that are alive."""
    changes, out = _moving(spark, sf_dir), None
    log = grid.ball_log(changes, 2, _R, _EPS)
    for day in _DAYS:
        alive = _alive(changes, day).cache()
        queries = alive.where("id % 20 = 0").select(F.col("id").alias("qid"), F.col("v").alias("qv"))
        cells = grid.apply_delta(log.where(F.col("version") <= day), ["c0", "c1"])
        rows = measures.contract(grid.locate(queries, cells, alive, 2, _R, _EPS), exact.nearest(queries, alive, l(2)), _R, _EPS)
        value = lambda m: F.coalesce(F.max(F.when(F.col("metric") == m, F.col("value"))), F.lit(0.0)).alias(m)
        one = rows.agg(value("missed"), value("false_hits")).select(F.lit(day).alias("day"), "missed", "false_hits")
        out = one if out is None else out.unionAll(one)
    return out


# --- rings and trees ----------------------------------------------------------------------------------------------------

_RING = f"""c AS (SELECT id AS centre, v AS cv FROM part2 ORDER BY id LIMIT 32),
d AS (SELECT centre, round({l2_sql('cv', 'v')}, 9) AS dist FROM part2, c),
o AS (SELECT centre, dist, row_number() OVER (PARTITION BY centre ORDER BY dist) AS n, count(*) OVER (PARTITION BY centre) AS total FROM d),
s AS (SELECT centre, max(CASE WHEN n = ceil(0.1 * total) THEN dist END) AS r, max(CASE WHEN n = total - ceil(0.1 * total) + 1 THEN dist END) AS far FROM o GROUP BY centre)"""


@query(f"WITH {PART2}, {_RING} SELECT centre, round(r, 6) AS r, round(far, 6) AS far, round(far / r, 4) AS ratio FROM s")
def sep_quantiles(spark, sf_dir):
    """Per centre, the 32 smallest ids, the radius around a tenth of the points and the one that leaves a tenth outside."""
    rows = tree.ring_quantiles(P.part2(spark, sf_dir), 0.1, l(2), 2)
    return rows.select("centre", F.round("r", 6).alias("r"), F.round("far", 6).alias("far"), F.round(F.col("far") / F.col("r"), 4).alias("ratio"))


@query(f"WITH {PART2}, {_RING} SELECT centre, round(far / r, 4) AS ratio FROM s ORDER BY far / r DESC, centre LIMIT 1")
def sep_best(spark, sf_dir):
    """The best ring of the 32 smallest ids; sep_best_all looks at all centres."""
    rows = tree.ring_quantiles(P.part2(spark, sf_dir), 0.1, l(2), 2)
    return rows.select("centre", (F.col("far") / F.col("r")).alias("x")).orderBy(F.desc("x"), "centre").limit(1).select("centre", F.round("x", 4).alias("ratio"))


@query(f"WITH {PART2}, {_RING.replace(' ORDER BY id LIMIT 32', '')} SELECT centre, round(far / r, 4) AS ratio FROM s ORDER BY far / r DESC, centre LIMIT 1")
def sep_best_all(spark, sf_dir):
    """The best ring with every point as a centre."""
    rows = tree.rings(P.part2(spark, sf_dir), 0.1).select("centre", (F.col("far") / F.nullif("r", F.lit(0.0))).alias("x"))
    return rows.orderBy(F.desc("x"), "centre").limit(1).select("centre", F.round("x", 4).alias("ratio"))


#: Few rings meet such a balance, so that most nodes are covers.
_COVERS = params.TreeConstants(0.45, 4.0, 1.9)


@query()
def tree_stats(spark, sf_dir):
    """Nodes, depth, entries and stored copies of trees over the plane: with rings where they can be, and with covers."""
    _checkpoints(spark)
    points = P.part2(spark, sf_dir)
    rings = tree.stats(points, 2, 1.0).withColumn("kind", F.lit("rings"))
    return rings.unionAll(tree.stats(points, 2, 1.0, _COVERS).withColumn("kind", F.lit("covers")))


def _contract(found, queries, eps: float):
    """(metric, value): queries without an answer, and answers farther than (1 + eps) times the best; SQL expects none."""
    both = queries.select("qid").join(found, "qid", "left")
    one = both.agg(F.count_if(F.col("dist") > (1 + eps) * F.col("best") + 1e-9).cast("double").alias("beyond"), F.count_if(F.col("dist").isNull()).cast("double").alias("unanswered"))
    return one.select(F.explode(F.array(*[F.struct(F.lit(k).alias("metric"), F.col(k).alias("value")) for k in ("beyond", "unanswered")])).alias("m")).select("m.*")


def _beside_best(queries, points, dim: int, p: float, *settings, **named):
    """(qid, id, dist, probes, calls, best): the tree's answers and the true distances. A query with a copy has it for an answer."""
    alone, each, copies = exact.once(queries, points)
    found = tree.search(alone, each, dim, 1.0, *settings, p=p, **named)
    found = found.join(exact.nearest(alone, each, l(p)).select("qid", F.col("dist").alias("best")), "qid")
    return found.unionAll(copies.select("qid", "id", F.lit(0.0), F.lit(1).cast("long"), F.lit(0).cast("long"), F.lit(0.0)))


@query()
def tree_nn(spark, sf_dir):
    """The tree's answers beside the true distances; none is more than twice the best."""
    _checkpoints(spark)
    queries, points = _part(spark, sf_dir)
    return _beside_best(queries, points, 2, 2)


@query()
def tree_cover_nn(spark, sf_dir):
    """As tree_nn by a tree of covers, whose balls are located by grids; with the balls asked for."""
    _checkpoints(spark)
    queries, points = _part(spark, sf_dir)
    return _beside_best(queries, points, 2, 2, _COVERS, balls="grid")


@query()
def tree_nn_hist(spark, sf_dir):
    _checkpoints(spark)
    queries, points = _hist(spark, sf_dir)
    return _beside_best(queries, points, 64, 2)


@query()
def tree_bits_nn(spark, sf_dir):
    """A tree of rings and covers over histograms under l_1, whose balls are located by signatures of bits."""
    _checkpoints(spark)
    queries, points = _hist(spark, sf_dir)
    return _beside_best(queries, points, 64, 1, balls="bits")


_NO_BREACH = "SELECT 'beyond' AS metric, 0.0::DOUBLE AS value UNION ALL SELECT 'unanswered', 0.0"


@query(_NO_BREACH)
def tree_contract(spark, sf_dir):
    return _contract(tree_nn(spark, sf_dir), _part(spark, sf_dir)[0], 1.0)


@query(_NO_BREACH)
def tree_cover_contract(spark, sf_dir):
    return _contract(tree_cover_nn(spark, sf_dir), _part(spark, sf_dir)[0], 1.0)


@query(_NO_BREACH)
def tree_hist_contract(spark, sf_dir):
    return _contract(tree_nn_hist(spark, sf_dir), _hist(spark, sf_dir)[0], 1.0)


@query("SELECT unnest(['ring', 'halo', 'cover', 'span']) AS metric, 0.0::DOUBLE AS value")
def tree_breaches(spark, sf_dir):
    """Nodes that break what the reduction needs, of both trees of tree_stats: none."""
    _checkpoints(spark)
    points = P.part2(spark, sf_dir)
    found = tree.breaches(points, 2, 1.0).unionAll(tree.breaches(points, 2, 1.0, _COVERS))
    one = found.agg(*[F.sum(c).cast("double").alias(c) for c in ("ring", "halo", "cover", "span")])
    return one.select(F.explode(F.array(*[F.struct(F.lit(k).alias("metric"), F.col(k).alias("value")) for k in ("ring", "halo", "cover", "span")])).alias("m")).select("m.*")


def _separators(points, d: int):
    """(alpha, centre, r, far, ratio): the best ring of 200 centres drawn by hash, for each balance."""
    import numpy as np
    import pandas as pd

    some = points.orderBy(F.xxhash64("id"), "id").limit(200).select(F.col("id").alias("qid"), F.col("v").alias("qv"))

    def kernel(qids, qs, ids, vs):
        return pd.DataFrame({"centre": np.repeat(qids, len(ids)), "dist": np.concatenate([exact.distances(vs, q, 2) for q in qs])})

    alphas = (0.05, 0.1, 0.2, 0.3, 0.4)
    ranks = F.percentile_approx("dist", [*alphas, *(1 - a for a in alphas)], 10_000)  # a sketch of each task's distances is shuffled
    rows = exact.fold(some, points, kernel, "centre long, dist double").groupBy("centre").agg(ranks.alias("x"))
    rows = rows.select("centre", F.explode(F.array(*[F.struct(F.lit(a).alias("alpha"), F.col("x")[i].alias("r"), F.col("x")[i + len(alphas)].alias("far")) for i, a in enumerate(alphas)])).alias("s")).select("centre", "s.*")
    rows = rows.withColumn("ratio", F.col("far") / F.nullif("r", F.lit(0.0)))
    return rows.groupBy("alpha").agg(F.max_by(F.struct("centre", "r", "far", "ratio"), F.struct("ratio", -F.col("centre"))).alias("b")).select("alpha", "b.*")


@query()
def sep_by_balance(spark, sf_dir):
    """The best ring by the share that it leaves on each side, over histograms, embeddings and the plane."""
    out = None
    for name, points, d in (("hist", P.doc_hist(spark, sf_dir), 64), ("embeddings", P.embeddings(spark, sf_dir), 64), ("part2", P.part2(spark, sf_dir), 2)):
        one = _separators(points, d).withColumn("points", F.lit(name))
        out = one if out is None else out.unionAll(one)
    return out
