"""Contracts, invariants and monotone behaviour of the methods."""

import math

import numpy as np
import pandas as pd
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from nearspark.functions import embed, hashing, params
from nearspark.functions.metrics import l
from nearspark.operators import baselines, cluster, exact, grid, index, ladder, measures, sets, tree
from nearspark.plans import costmodel
from nearspark.plans.queries import vectors as V
from nearspark.sources import io, points


def frame(spark, rows, name="id", v="v"):
    return spark.createDataFrame([(int(i), [float(x) for x in p]) for i, p in rows], f"{name} long, {v} array<double>")


def asked(spark, rows):
    return frame(spark, rows, "qid", "qv")


def cloud(n, d, seed=0, spread=1.0):
    return list(enumerate(np.random.default_rng(seed).normal(size=(n, d)) * spread))


@pytest.mark.parametrize("p", [1, 2, 3, math.inf])
def test_kernels_agree(spark, p):
    pts = cloud(60, 3)
    q, f = asked(spark, pts[:7]), frame(spark, pts)
    want = [tuple(r) for r in exact.knn(q, f, 3, l(p)).withColumn("dist", exact.F.round("dist", 6)).orderBy("qid", "rank").collect()]
    for kernel in ("sql", "hof"):
        got = exact.knn(q, f, 3, l(p), kernel, 3).withColumn("dist", exact.F.round("dist", 6)).orderBy("qid", "rank").collect()
        assert [tuple(r) for r in got] == want


@pytest.mark.parametrize("p", [1.0, 2.0, math.inf])
@pytest.mark.parametrize("d", [1, 2, 3])
def test_grid_is_never_wrong(spark, p, d):
    pts = cloud(150, d, 1)
    q = [(1000 + i, x) for i, x in cloud(60, d, 2)]
    edge = [(2000, pts[0][1] + np.eye(d)[0] * 0.3), (2001, pts[1][1])]  # at exactly r, and on a centre
    f, a = frame(spark, pts), asked(spark, q + edge)
    truth = exact.nearest(a, f, l(p))
    got = grid.locate(a, grid.balls_to_cells(f, d, 0.3, 0.5, p), f, d, 0.3, 0.5, p)
    assert {r.metric: r.value for r in measures.contract(got, truth, 0.3 - 1e-9, 0.5).collect()} == {"missed": 0, "false_hits": 0}
    assert got.where("hit AND dist > 0.45 + 1e-9").count() == 0
    dual = grid.locate_query_side(a, f, d, 0.3, 0.5, p)
    assert {r.metric: r.value for r in measures.contract(dual, truth, 0.3 - 1e-9, 0.5).collect()} == {"missed": 0, "false_hits": 0}


def test_grid_refuses_many_dimensions():
    with pytest.raises(ValueError):
        grid.offsets(16, 0.5, 2.0)


def test_signature_routes_agree(spark):
    pts = spark.createDataFrame([(i, [int(x) for x in v]) for i, v in enumerate(np.random.default_rng(3).integers(0, 9, (200, 6)))], "id long, v array<int>")
    draw = hashing.draw_bits([(1, 8)] * 6, 10, 3, 4, pad_to=60)
    one = hashing.bit_signatures(pts, draw)
    two = hashing._bits_by_kernel(pts, draw)
    pairs = lambda s: {(r.a, r.b, r.tbl) for r in s.alias("x").join(s.alias("y"), exact.F.expr("x.tbl = y.tbl AND x.key = y.key AND x.id < y.id")).selectExpr("x.id a", "y.id b", "x.tbl tbl").collect()}
    assert pairs(one) == pairs(two)


def test_sensitivity_of_bits(spark):
    """The chance that a bit agrees is 1 - distance / bits."""
    a, b = [3, 0, 8, 5], [5, 1, 2, 5]
    draw = hashing.draw_bits([(1, 8)] * 4, 4000, 1, 5).tables[0]
    agree = sum((a[c] >= t) == (b[c] >= t) for c, t in draw) / len(draw)
    assert abs(agree - (1 - 9 / 32)) < 0.03


def test_success_meets_the_rule(spark):
    """Rule A's chance that a near point shares a bucket is above one half; more tables only help."""
    p1, p2 = params.bits(3, 12, 64)
    plan = params.plan_a(500, p1, p2)
    assert params.collision(p1, plan.k, plan.l) > 0.5
    assert params.collision(p1, plan.k, 2 * plan.l) > params.collision(p1, plan.k, plan.l)
    assert params.collision(p2, plan.k, plan.l) < params.collision(p1, plan.k, plan.l)


def test_capacities(spark):
    sig = spark.createDataFrame([(i, 0, i % 3) for i in range(30)], "id long, tbl int, key long")
    assert index.buckets(sig, None).count() == 30 and index.buckets(sig, 1).count() == 3 and index.buckets(sig, 4).count() == 12
    assert [r.id for r in index.buckets(sig, 1).orderBy("id").collect()] == [0, 1, 2]


def test_save_load_and_updates(spark, tmp_path):
    pts = spark.createDataFrame([(i, [i % 5, i % 7]) for i in range(40)], "id long, v array<int>")
    spec = index.IndexSpec("bits", 5, 3, 8, None, ((1, 6), (1, 6)))
    index.save(index.build(pts, spec), spec, str(tmp_path / "ix"))
    loaded, again = index.load(spark, str(tmp_path / "ix"))
    assert again == spec and loaded.exceptAll(index.build(pts, again)).count() == 0
    log = index.delta(spec.signatures(pts), "insert", 1).unionAll(index.delta(spec.signatures(pts.where("id < 10")), "delete", 2))
    alive = index.apply_delta(log)
    assert alive.select("id").distinct().count() == 30
    assert index.apply_delta(index.compact(log)).exceptAll(alive).count() == 0
    spark.dataSource.register(io.Draws)
    listed = spark.read.format("index_draws").option("spec", spec.to_json()).load()
    assert {(r.tbl, r.pos, r.coord, r.threshold) for r in listed.collect()} == {(t, i, c, x) for t, b in enumerate(hashing.draw_bits(list(spec.ranges), 5, 3, 8).tables) for i, (c, x) in enumerate(b)}


def test_sparse_signatures(spark):
    dense = spark.createDataFrame([(i, [int(x) for x in v]) for i, v in enumerate(np.random.default_rng(6).integers(0, 4, (60, 5)))], "id long, v array<int>")
    spec = index.IndexSpec("bits", 4, 2, 9, None, ((1, 3),) * 5)
    spark.dataSource.register(io.Draws)
    draws = spark.read.format("index_draws").option("spec", spec.to_json()).load()
    sparse = dense.select("id", exact.F.posexplode("v").alias("pos", "value")).where("value > 0").unionAll(spark.createDataFrame([(999, 0, 0)], "id long, pos int, value int"))
    a = io.sparse_signatures(sparse, draws).where("id <> 999")
    b = spec.signatures(dense).join(sparse.select("id").distinct(), "id", "left_semi")
    groups = lambda s: {frozenset(r.ids) for r in s.groupBy("tbl", "key").agg(exact.F.collect_set(exact.F.concat_ws(":", "tbl", "id")).alias("ids")).collect()}
    assert groups(a) == groups(b)


def test_ladder_modes(spark):
    pts = cloud(120, 2, 7)
    q, f = asked(spark, [(500 + i, x) for i, x in cloud(20, 2, 8)]), frame(spark, pts)
    made = ladder.plan(0.01, 8.0, 0.5)
    got = ladder.grid_search(q, f, made, 2, 0.5).join(exact.nearest(q, f, l(2)).withColumnRenamed("dist", "best"), "qid")
    assert got.where("NOT hit").count() == 0
    assert got.where("dist > greatest(best * 1.5 * 1.5, 0.015) + 1e-9").count() == 0


@settings(max_examples=25, deadline=None)
@given(st.integers(0, 10**6), st.integers(20, 120), st.sampled_from([0.5, 1.0, 2.0]))
def test_tree_answers_are_within_the_slack(seed, n, eps):
    rng = np.random.default_rng(seed)
    pts = np.concatenate([rng.normal(size=(n // 2, 2)) * 0.05 + rng.normal(size=2) * 4, rng.normal(size=(n - n // 2, 2))])
    made = tree.LocalTree(pts, eps, leaf=4)
    for q in rng.normal(size=(15, 2)) * 3:
        at, dist = made.search(q)
        best = tree.distances(pts, q, 2).min()
        assert dist <= (1 + eps) * best + 1e-9 and abs(tree.distances(pts[[at]], q, 2)[0] - dist) < 1e-12
    for i in range(0, n, 7):  # a point as a query leaves itself out
        at, dist = made.search(pts[i], i)
        assert at != i and dist <= (1 + eps) * np.delete(tree.distances(pts, pts[i], 2), i).min() + 1e-9


COVERS = tree.TreeConstants(0.45, 4.0, 1.9)


def clumps(seed, n, d=2, spread=0.01, wide=1.0):
    """Points in small clumps on a wide field: covers with sets of several points."""
    rng = np.random.default_rng(seed)
    return np.repeat(rng.uniform(0, wide, (n // 4, d)), 4, axis=0) + rng.normal(0, spread, (n // 4 * 4, d))


@pytest.mark.parametrize("balls", ["grid", "scan"])
def test_covers_answer_by_balls(balls):
    """Trees with covers: answers within the slack, balls asked for as often as halving needs, nodes as the reduction wants them."""
    for seed in range(6):
        pts = clumps(seed, 160, spread=1e-4)
        made = tree.LocalTree(pts, 1.0, COVERS, leaf=6, balls=balls)
        what = made.stats()
        assert what["covers"] > 0 and made.breaches() == {"ring": 0, "halo": 0, "cover": 0, "span": 0}
        assert what["stored"] < 3
        rng = np.random.default_rng(100 + seed)
        asked_for = [*rng.uniform(-1, 2, (30, 2)), *(pts[::9] + rng.normal(0, 1e-5, (len(pts[::9]), 2))), *rng.uniform(-40, 40, (5, 2))]
        for q in asked_for:
            made.calls = 0
            _, dist = made.search(q)
            assert dist <= 2 * tree.distances(pts, q, 2).min() + 1e-9
            assert made.calls <= (what["depth"] + 1) * (2 + math.ceil(math.log2(what["rungs"] + 1)))
        for i in range(0, len(pts), 13):
            at, dist = made.search(pts[i], i)
            assert at != i and dist <= 2 * np.delete(tree.distances(pts, pts[i], 2), i).min() + 1e-9


def test_covers_by_signatures():
    """Integers under l_1: signatures find the neighbour within the slack for most queries, and never one that is not there."""
    rng = np.random.default_rng(3)
    pts = np.repeat(rng.integers(0, 60, (60, 12)), 3, axis=0) + rng.integers(0, 2, (180, 12))
    made = tree.LocalTree(pts.astype(float), 1.0, COVERS, leaf=6, p=1, balls="bits")
    assert made.stats()["covers"] > 0
    ok = 0
    for i in range(0, 180, 2):
        at, dist = made.search(pts[i].astype(float), i)
        best = np.delete(np.abs(pts - pts[i]).sum(axis=1), i).min()
        assert at != i and np.abs(pts[at] - pts[i]).sum() == dist
        ok += dist <= 2 * best + 1e-9
    assert ok >= 0.9 * 90


def test_ball_oracles_keep_the_contract():
    rng = np.random.default_rng(8)
    pts = rng.uniform(0, 1, (200, 2))
    for kind in ("grid", "scan"):
        balls = tree.BALLS[kind](pts, 0.05, 0.4, 2)
        for q in rng.uniform(-0.1, 1.1, (200, 2)):
            dist = tree.distances(pts, q, 2)
            at = balls.locate(q, -1)
            assert at >= 0 if dist.min() <= 0.05 else at < 0 or dist[at] <= 0.07 + 1e-12


def test_decide_and_slack():
    rng = np.random.default_rng(4)
    for _ in range(20):
        pts = rng.normal(size=(60, 2)) * rng.choice([0.01, 1, 5])
        kind, i, r, shell = tree.decide(pts, 0.4, 4.0)
        if kind == "ring":
            assert tree.is_separator(tree.distances(pts, pts[i], 2), r, 0.4, 0.4, 4.0)
        else:
            assert len(shell) >= (1 - 2 * 0.4) * len(pts) - 1 and tree.is_cluster(pts[shell], pts, 1 / 8, 1.0)[0]
    sets = tree.grow_cover(pts, np.arange(60), 1.9, 0.05)
    assert tree.is_cover(sets, pts, np.arange(60), 60, 1.0, 0.0, 0.05) == {"covers": True, "halo": True, "size": True, "radius": True}
    assert (1 + tree.split_slack(0.5)) ** 2 == pytest.approx(1.5)


def test_ring_or_cluster():
    rng = np.random.default_rng(4)
    apart = np.concatenate([rng.normal(size=(40, 2)) * 0.01, rng.normal(size=(60, 2)) * 0.01 + 50])
    found = tree.find_separator(apart, 0.2, 4.0)
    assert found and tree.is_separator(tree.distances(apart, apart[found[0]], 2), found[1], 0.2, 0.2, 4.0)
    even = np.array([[math.cos(t), math.sin(t)] for t in np.arange(60) / 60 * 2 * math.pi])
    assert tree.find_separator(even, 0.45, 4.0) is None
    assert tree.best_ring(np.arange(10.0), 0.6) == (math.inf, 0.0)
    assert tree.is_cluster(even, even, 0.1, 0.3)[0]


def test_cover_claims():
    pts = np.random.default_rng(5).uniform(size=(80, 2))
    made = tree.grow_cover(pts, np.arange(80), 1.9, 0.05)
    assert sorted(np.concatenate(made).tolist()) == list(range(80))
    # the greedy test looks at what is left; against all points a halo can be larger
    cells = np.array([[2, 3], [4, 0], [4, 6], [6, 5], [0, 3], [2, 2], [6, 1], [7, 0]])
    assert set(tree.halo(cells, np.array([7]), 2.4).tolist()) == {6, 7}


def test_distributed_tree(spark):
    rng = np.random.default_rng(9)
    pts = list(enumerate(np.concatenate([rng.normal(size=(150, 2)) * 0.02, rng.normal(size=(250, 2)) * 0.02 + 9])))
    f = frame(spark, pts)
    q = asked(spark, [(5000 + i, x) for i, (_, x) in enumerate(pts[::40])] + [(6000, [4.0, 4.0])] + pts[::50])
    got = tree.search(q, f, 2, 1.0, local=100).join(exact.nearest(q, f, l(2)).withColumnRenamed("dist", "best").select("qid", "best"), "qid")
    assert got.count() == q.count() and got.where("dist > 2 * best + 1e-9").count() == 0
    forest = tree.grow(f, 2, 1.0, local=100)
    assert forest.splits
    again = tree.search(q, None, 2, 1.0, forest=forest)  # built once, searched again
    assert again.count() == q.count()


def test_embeddings(spark):
    f = frame(spark, cloud(40, 8, 11))
    with pytest.raises(ValueError):
        embed.lp_to_l1(f, 8, math.inf, 4)
    with pytest.raises(ValueError):
        embed.chain(f, 8, 3, 4, 1.0, 0.0, 3)
    codes = embed.quantise(f, 0.5, -4.0, 16).select(embed.unary_code(exact.F.col("v"), 16).alias("c"), "v").collect()
    a, b = codes[0], codes[1]
    assert sum(x != y for x, y in zip(a.c, b.c, strict=True)) == sum(abs(x - y) for x, y in zip(a.v, b.v, strict=True))
    full = embed.pca(f, 8, 8)
    near = lambda g: [(r.qid, r.id) for r in exact.nearest(*points.split(g, 5), l(2)).orderBy("qid").collect()]
    assert near(full) == near(f)
    wide = {r.metric: r.value for r in measures.norm_concentration(embed.project(f, 8, 2000).join(f.withColumnRenamed("v", "w"), "id").selectExpr("aggregate(v, 0D, (s, x) -> s + x * x) / aggregate(w, 0D, (s, x) -> s + x * x) AS ratio"), 1.3).collect()}
    assert abs(wide["mean"] - 1) < 0.05 and wide["above"] <= params.tail_upper(2000, 1.3) + 1e-9


def test_l1_images(spark):
    f = frame(spark, cloud(30, 4, 12))
    q, pts = points.split(f, 7)
    iq, ip = points.split(embed.lp_to_l1(f, 4, 2, 4000), 7)
    got = {r.metric: r.value for r in measures.distortion(exact.within(q, pts, 99, l(2)).join(exact.within(iq, ip, 1e9, l(1)).withColumnRenamed("dist", "image"), ["qid", "id"])).collect()}
    assert 0.9 < got["low"] and got["high"] < 1.1


def test_resemblance_join_is_exact(spark):
    rng = np.random.default_rng(13)
    base = rng.integers(0, 400, (12, 30))
    rows = [(i, int(e)) for i in range(60) for e in set(np.where(rng.random(30) < 0.85, base[i % 12], rng.integers(0, 400, 30)).tolist())]
    s = spark.createDataFrame(rows, "id long, elem long")
    own = {}
    for i, e in rows:
        own.setdefault(i, set()).add(e)
    want = {(a, b) for a in own for b in own if a < b and len(own[a] & own[b]) >= 0.5 * len(own[a] | own[b])}
    got = {(r.a, r.b) for r in sets.resemblance_join(s, 0.5).collect()}
    assert got == want and want
    assert {(r.a, r.b) for r in sets.signature_join(s, 0.5, 2, 40, 1).collect()} <= want


def test_dot_is_resemblance_in_a_weight_group():
    assert params.dot_to_resemblance(6, 10, 10) == pytest.approx(6 / 14)


def test_components(spark):
    edges = [(i, i + 1) for i in range(30)] + [(100, 50), (50, 75), (200, 201)]
    got = {r.id: r.cluster for r in cluster.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(31)) and got[100] == got[75] == 50 and got[201] == 200


def test_agglomerate_and_match(spark):
    pts = [(0, [0.0]), (1, [0.1]), (2, [5.0]), (3, [5.2]), (4, [50.0]), (5, [0.0])]
    for local in (0, 100):
        got = {r.id: r.cluster for r in cluster.agglomerate(frame(spark, pts), 1.0, 1, l(2), local=local).collect()}
        assert got[0] == got[1] == got[5] and got[2] == got[3] and len(set(got.values())) == 3
    pairs = {(r.a, r.b) for r in cluster.greedy_match(cluster.collapse(frame(spark, pts)).select("id", "v"), 1.0, 1, l(2)).collect()}
    assert pairs == {(0, 1), (2, 3)}


def test_ties_do_not_depend_on_size_or_order(spark):
    """Integer points tie everywhere: one task, all rounds over tables and shuffled rows merge the same."""
    from pyspark.sql import functions as F

    a, b = [0, 5, -7, 2**40, 123456789], [1, -9, 2**62, 7, 987654321]
    pair = spark.createDataFrame(list(zip(a, b, strict=True)), "a long, b long").select("a", "b", F.xxhash64("a", "b").alias("h")).collect()
    assert [r.h for r in pair] == cluster._pair_hash([r.a for r in pair], [r.b for r in pair]).tolist()
    rows = [(i, p) for i, p in enumerate(np.random.default_rng(5).integers(0, 9, (60, 2)))]
    found = []
    for local, own in ((100, rows), (100, rows[::-1]), (0, rows)):
        found.append({r.id: r.cluster for r in cluster.agglomerate(frame(spark, own), 1.5, 2, l(2), local=local).collect()})
    assert found[0] == found[1] == found[2] and 1 < len(set(found[0].values())) < 60


def test_matching_beyond_64_rounds(spark):
    """A chain of growing gaps gives one pair a round."""
    at = np.cumsum(1 + 0.01 * np.arange(132))
    got = cluster.greedy_match(frame(spark, [(i, [x]) for i, x in enumerate(at)]), 4.0, 1, l(2))
    assert {(r.a, r.b) for r in got.collect()} == {(i, i + 1) for i in range(0, 132, 2)}


def test_edge_cases(spark):
    none = frame(spark, [])
    q = asked(spark, [(0, [0.0, 0.0])])
    assert exact.nearest(q, none, l(2)).count() == 0
    spec = index.IndexSpec("bits", 2, 2, 1, 1, ((0, 1), (0, 1)))
    assert index.locate(q, none, spec, l(1), 2).collect()[0].hit is False
    same = frame(spark, [(i, [1.0, 1.0]) for i in range(1, 6)])
    assert exact.knn(asked(spark, [(1, [1.0, 1.0])]), same, 10, l(2)).count() == 4  # k above n, all ties
    assert tree.LocalTree(np.ones((50, 2)), 1.0).search(np.zeros(2))[1] == pytest.approx(math.sqrt(2))
    bad = spark.createDataFrame([(1, [1.0, float("nan")]), (2, [1.0, None]), (3, None), (4, [1.0]), (5, [-0.0, 2.0]), (None, [1.0, 1.0])], "id long, v array<double>")
    assert [r.id for r in points.validated(bad, 2).collect()] == [5] and str(points.validated(bad, 2).first().v[0]) == "0.0"
    assert points.rejects(bad, 2).count() == 5
    assert points.shingles(spark.createDataFrame([(1, ""), (2, "one"), (3, None)], "id long, text string")).count() == 1


def test_error_falls_with_tables(spark, sf):
    from nearspark.plans.queries.vectors import hist_error_by_l

    rows = hist_error_by_l(spark, sf).orderBy("l").collect()
    assert all(a.missed >= b.missed for a, b in zip(rows, rows[1:], strict=False))


def test_planner():
    assert costmodel.choose(10, 1000, 64, 1.0).method == "exact"
    assert costmodel.choose(10**7, 10**8, 2, 0.5, storage=1e12).method == "grid"
    assert costmodel.choose(10**7, 10**10, 64, 1.0, 1.0).method == "hash"
    assert "norm" in costmodel.choose(10**7, 10**10, 64, 0.5, math.inf).explain()


@pytest.mark.parametrize("kind", io.FORMATS)
def test_formats(spark, tmp_path, kind):
    rows = spark.createDataFrame([(1, "a", 0.5), (2, None, -1.0)], "id long, s string, x double")
    io.write_as(rows, str(tmp_path / kind), kind)
    assert sorted(map(tuple, io.read_as(spark, str(tmp_path / kind), kind, "id long, s string, x double").collect()), key=str) == sorted(map(tuple, rows.collect()), key=str)


def test_recall_of_embedding_indexes(spark, sf):
    found = {r.query: r.value for r in V.emb_nn_recall(spark, sf).where("metric = 'recall'").collect()}
    assert found["emb_lsh_nn"] >= 0.9 and found["emb_ladder_nn"] >= 0.9 and len(found) == 4


def test_hamming_within_spread_bits(spark):
    """Codes that differ in each of 16 equal blocks, or in 17 evenly spread bits, are within 17."""
    wide = sum(1 << 4 * i for i in range(16))
    codes = spark.createDataFrame([(1, 0), (2, wide), (3, wide | 2), (4, (1 << 62) - 1), (5, wide | 6)], "id long, code long")
    got = baselines.hamming_within(codes.where("id = 1").selectExpr("id AS qid", "code AS qcode"), codes, 62, 17)
    assert sorted((r.id, r.dist) for r in got.collect()) == [(2, 16), (3, 17)]


def test_closest_pair_across_borders(spark, sf):
    """Within the stated factor of the true closest pair: across a border of all cells, far apart, very near, and none."""
    for rows in ([(0, [15.9]), (1, [16.1]), (2, [40.0])], [(0, [-900.0]), (1, [900.0]), (5, [-900.0])], [(0, [1e-4]), (1, [-1e-4]), (2, [1.0])]):
        got = cluster.closest_by_balls(frame(spark, rows), 1).collect()
        best = exact.closest_pair(cluster.collapse(frame(spark, rows)).select("id", "v"), 2000.0, l(2), 1).first().dist
        assert len(got) == 1 and best <= got[0].dist + 1e-12 and got[0].dist <= 4 * best + 1e-12
    assert cluster.closest_by_balls(frame(spark, [(0, [1.0]), (1, [1.0])]), 1).count() == 0
    days = cluster.collapse(points.user_day(spark, sf, V._KINDS)).select("id", "v")
    assert V.ev_closest_pair_balls(spark, sf).first().dist <= 4 * exact.closest_pair(days, 100.0, l(1), 5).first().dist


def test_rings_around_late_ids(spark):
    """A ring whose inner points all have later ids than any prefix: 40 in the middle, 340 on a far circle."""
    at = np.random.default_rng(3).normal(size=(40, 2)) * 0.01
    angle = np.linspace(0, 2 * math.pi, 340, endpoint=False)
    rows = [*enumerate(np.column_stack([np.cos(angle), np.sin(angle)]) * 100), *((1000 + i, v) for i, v in enumerate(at))]
    pts = frame(spark, rows)
    best = tree.rings(pts, 0.1).selectExpr("centre", "far / r AS x").orderBy("x", ascending=False).first()
    assert best.centre >= 1000 and best.x > 1000
    assert tree.ring_quantiles(pts, 0.1, l(2), 2).selectExpr("far / r AS x").orderBy("x", ascending=False).first().x < 10  # the first ids show none
    everywhere = {r.centre: (r.r, r.far) for r in tree.rings(pts, 0.1).collect()}
    assert all(everywhere[r.centre] == pytest.approx((r.r, r.far)) for r in tree.ring_quantiles(pts, 0.1, l(2), 2).collect())
    assert tree.rings(frame(spark, []), 0.1).count() == 0


def test_dots_by_weight_groups(spark):
    """Every pair of weight groups has its own threshold; what is found is true, and nearly all is found, heavy sets with light ones too."""
    rng = np.random.default_rng(2)
    rows = [(i, int(e)) for i in range(120) for e in rng.choice(60, size=int(rng.choice([2, 5, 12, 30])), replace=False)]
    s = spark.createDataFrame(rows, "id long, elem long")
    q = s.where("id % 6 = 0")
    for least in (2, 6, 14):
        want = {(r.qid, r.id, r.dot) for r in sets.dot_exact(q, s, least).collect()}
        got = {(r.qid, r.id, r.dot) for r in sets.dot_search(q, s, least, 24, 1).collect()}
        assert got <= want and len(got) >= 0.9 * len(want) and want


def test_fold_meets_every_pair_once(spark):
    """Groups of queries, lanes of points: each pair once, whatever the sizes; own ids and empty sides."""
    pts = spark.createDataFrame([(i, [float(i), 0.0]) for i in range(700)], "id long, v array<double>").repartition(7)
    qs = pts.where("id % 3 = 0").select(pts.id.alias("qid"), pts.v.alias("qv"))
    count = lambda qids, q, ids, v: pd.DataFrame({"n": [len(qids) * len(ids)]})
    assert exact.fold(qs, pts, count, "n long", block=50).groupBy().sum("n").first()[0] == 234 * 700
    got = exact.knn(qs, pts, 2, l(2)).where("qid = 300").orderBy("rank").collect()
    assert [(r.id, r.dist) for r in got] == [(299, 1.0), (301, 1.0)]
    assert exact.knn(qs.limit(0), pts, 2, l(2)).count() == 0 and exact.within(qs, pts.limit(0), 3.0).count() == 0
