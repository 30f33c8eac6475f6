"""What keeps queries whole on larger tables: pairs are not moved, tables are read by tasks."""

import numpy as np
import pytest

from nearspark.functions import embed, params
from nearspark.functions.metrics import l
from nearspark.operators import exact, index, ladder, measures, tree
from nearspark.plans import queries as own
from nearspark.sources import points

#: Queries over full buckets of drawn bits.
IN_KERNELS = ["hist_lsh_knn", "hist_lsh_vote", "hist_lsh_cost", "hist_error_by_l_32", "hist_error_by_l", "hist_index_costs", "emb_ladder_nn", "emb_ladder_nn_narrow", "emb_ladder_binary", "emb_ladder_binary_contract", "emb_nn_recall", "hist_blocks"]


@pytest.mark.parametrize("name", IN_KERNELS)
def test_no_pair_is_moved(spark, sf, monkeypatch, name):
    def moved(*_, **__):
        raise AssertionError("pairs of buckets were joined")

    for module, attribute in ((index, "probe"), (index, "verify"), (ladder, "_verified")):
        monkeypatch.setattr(module, attribute, moved)
    found = own.QUERIES[name](spark, sf)
    assert "Join [tbl" not in found._jdf.queryExecution().toString() and found.count() > 0


@pytest.mark.parametrize("top", [3, 30, 30_000])
@pytest.mark.parametrize("p", [1, 2, float("inf")])
def test_scan_of_whole_numbers(top, p):
    rng = np.random.default_rng(top)
    vs, qs = rng.integers(-(top if top == 30 else 0), top, (5000, 8)).astype(float), rng.integers(0, top, (40, 8)).astype(float)
    for q, dist in zip(qs, exact.scan(qs, vs, p), strict=True):
        assert np.array_equal(dist, exact.distances(vs, q, p))
    assert len(list(exact.scan(qs, vs[:0], p))) == 40


def test_vantage_prunes_in_kernel(spark, sf):
    """Only answers leave the kernel: pairs in bins of the first pivot are not joined."""
    assert "Join [bin" not in own.QUERIES["vantage_within"](spark, sf)._jdf.queryExecution().toString()


def test_vantage_asks_spans_of_whole_numbers(spark, sf):
    """No distance is rounded row by row, and spans of a scan are those of its whole rows."""
    assert "round(" not in own.QUERIES["vantage_within"](spark, sf)._jdf.queryExecution().toString()
    rng = np.random.default_rng(5)
    vs, qs, low = rng.integers(0, 4, (9000, 8)).astype(float), rng.integers(0, 4, (30, 8)).astype(float), rng.integers(0, 5000, 30)
    for p, shift in ((1, 0), (1, 1), (2, 0), (1, 0.5)):
        high = low + rng.integers(0, 4000, 30)
        for q, a, b, dist in zip(qs, low, high, exact.scan(qs - shift, vs - shift, p, (low, high)), strict=True):
            assert np.array_equal(dist, exact.distances(vs[a:b], q, p))


def test_ints_are_moved_as_ints(spark, sf):
    assert "array<double>" not in own.QUERIES["bit_sensitivity"](spark, sf)._jdf.queryExecution().toString()


def test_images_are_made_in_the_kernel(spark, sf):
    """Images of 512 coordinates are not joined to their points."""
    assert "Join" not in own.QUERIES["chain_distortion"](spark, sf)._jdf.queryExecution().toString()


def test_hist_blocks_reads_texts_once(spark, sf, monkeypatch):
    """One pass over the texts for all four numbers of bins; answers and truth of one pass over the points are those of two."""
    seen, read = [], points.read
    monkeypatch.setattr(points, "read", lambda *a: (seen.append(a[2]), read(*a))[1])
    found = {r.d: r for r in own.QUERIES["hist_blocks"](spark, sf).collect()}
    assert seen == ["documents"] and sorted(found) == [8, 16, 32, 64]
    for bins in (8, 64):
        queries, all_of = points.split(points.doc_hist(spark, sf, bins))
        ranges = index.informative_ranges(all_of, bins)
        spec = index.IndexSpec("bits", found[bins].k, 4, 7, None, tuple(ranges))
        answers, truth = index.locate(queries, all_of, spec, l(1), bins), exact.nearest(queries, all_of, l(1))
        recall = measures.recall(answers, truth).where("metric = 'recall'").first().value
        rate = measures.guarantee_rate(answers, truth, 1.0).first().value
        assert (found[bins].recall, found[bins].within_twice) == pytest.approx((recall, rate), rel=1e-12)


def test_ratios_are_looked_through_in_single_precision(spark, sf, monkeypatch):
    """No product of images in double precision; the least and the largest ratio are still those of all pairs."""
    made, rows = embed.unary_images, np.unique(np.array([r.v for r in points.doc_hist(spark, sf).collect()]), axis=0)
    asked = np.unique(np.array([r.v for r in points.doc_hist(spark, sf).where("id % 20 = 0").collect()]), axis=0)
    images = made(64, 512, 52)
    all_of, low, high = images(np.minimum(rows, 52)), np.inf, -np.inf
    for q, image in zip(asked, images(np.minimum(asked, 52)), strict=True):
        true, square = np.abs(rows - q).sum(axis=1), ((all_of - image) ** 2).sum(axis=1)
        ratio = square[true > 0] / true[true > 0]
        low, high = min(low, ratio.min()), max(high, ratio.max())

    class Single(np.ndarray):
        def __array_ufunc__(self, ufunc, method, *inputs, **named):
            assert ufunc is not np.matmul or all(x.dtype == np.float32 for x in inputs)
            plain = [np.asarray(x) if isinstance(x, Single) else x for x in inputs]
            named["out"] = tuple(np.asarray(x) for x in named.get("out", ())) or None
            got = getattr(ufunc, method)(*plain, **named)
            return got.view(Single) if isinstance(got, np.ndarray) else got

    monkeypatch.setattr(embed, "unary_images", lambda *a: (lambda f: lambda x: f(x).view(Single))(made(*a)))
    found = {r.metric: r.value for r in own.QUERIES["chain_distortion"](spark, sf).collect()}
    assert found["low"] == pytest.approx(low, rel=1e-12) and found["high"] == pytest.approx(high, rel=1e-12)


#: Queries whose figures come from a given table.
READ = ["cells_bounds", "closed_forms", "cost_models", "ex_buckets_k3", "ex_buckets_k6", "ex_cluster", "ex_codes", "ex_collisions", "ex_cover", "ex_distance", "ex_params", "ex_query_vote"]


@pytest.mark.parametrize("name", READ)
def test_a_table_is_read(spark, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        own.QUERIES[name](spark, "/nowhere").count()


@pytest.mark.parametrize("balls, p, whole", [("scan", 2, True), ("scan", 1, False), ("grid", 2, False), ("bits", 1, True)])
def test_search_of_many_is_that_of_each(balls, p, whole):
    rng = np.random.default_rng(3)
    rows = np.concatenate([rng.normal(c, 1, (150, 2)) for c in (0, 60, 1000)]) * (10 if whole else 1)
    rows = np.abs(np.rint(rows)) if whole else rows
    made = tree.LocalTree(rows, 1.0, params.TreeConstants(0.45, 4.0, 1.9), 16, p, balls=balls)
    at, dist, probes, calls = made.search_many(rows, np.arange(len(rows)))
    for i, q in enumerate(rows):
        made.probes = made.calls = 0
        assert (*made.search(q, i), made.probes, made.calls) == (at[i], dist[i], probes[i], calls[i])


#: Trees of which only queries without a copy are asked.
TREES = ["tree_nn", "tree_cover_nn", "tree_nn_hist", "tree_cover_contract", "tree_hist_contract"]


@pytest.mark.parametrize("name", TREES)
def test_copies_are_not_searched(spark, tmp_path, sf, name):
    """Every part and document twice, under other keys: each query has its copy, and asks no tree."""
    from pyspark.sql import functions as F

    for table, key in (("part", "p_partkey"), ("documents", "doc_id")):
        rows = spark.read.parquet(f"{sf}/{table}.parquet")
        rows.unionAll(rows.withColumn(key, F.col(key) + 10_000_000)).write.parquet(f"{tmp_path}/{table}.parquet")
    rows = own.QUERIES[name](spark, str(tmp_path)).toPandas()
    if "dist" in rows:
        assert len(rows) and (rows["dist"] == 0).all() and (rows["calls"] == 0).all() and (rows["qid"] != rows["id"]).all()
    else:
        assert (rows["value"] == 0).all()


def test_success_needs_no_buckets(spark, sf, monkeypatch):
    """Which true pairs an index finds follows from their own keys: no bucket is joined, and the sets are joined once."""
    from nearspark.operators import sets
    from nearspark.sources import points

    pairs = sets.resemblance_join(points.doc_shingles(spark, sf), 0.7).select("a", "b").persist()
    settings = [(6, 8, 1), (3, 12, 2)]
    met = {(r.a, r.b): r.met for r in sets.meets(pairs, points.doc_shingles(spark, sf), settings).collect()}
    for i, (k, n, seed) in enumerate(settings):
        found = {(r.a, r.b) for r in sets.signature_join(points.doc_shingles(spark, sf), 0.7, k, n, seed).collect()}
        assert {p for p, m in met.items() if m[i]} == found
    assert len(met) == pairs.count() > 0

    def joined(*_, **__):
        raise AssertionError("buckets of all sets were joined")

    monkeypatch.setattr(sets, "signature_join", joined)
    assert own.QUERIES["minhash_success"](spark, sf).count() == 4


@pytest.mark.parametrize("name", ["basket_dot_lsh", "basket_dot_contract"])
def test_baskets_move_no_maxima(spark, sf, name, monkeypatch):
    """Keys are made of gathered sets and moved with the elements they begin with: no basket's maxima are aggregated."""
    from nearspark.operators import sets

    def moved(*_, **__):
        raise AssertionError("maxima of all baskets were aggregated")

    monkeypatch.setattr(sets, "permutation_maxima", moved)
    assert {r.metric: r.value for r in own.QUERIES[name](spark, sf).collect()}["precision"] == 1.0


def test_dots_meet_in_buckets(spark):
    """What meets is what shares a key of its pair of weight groups, by the maxima themselves; repeated elements count once."""
    from nearspark.functions.hashing import draw_permutations, permutation_maxima
    from nearspark.operators import sets

    rng = np.random.default_rng(4)
    rows = [(i, int(e)) for i in range(90) for e in rng.choice(40, size=int(rng.choice([1, 2, 3, 6, 20])), replace=False) - 15]
    s = spark.createDataFrame(rows + rows[:200], "id long, elem long")
    held = {}
    for i, e in rows:
        held.setdefault(i, set()).add(e)
    for least, n in ((2, 24), (2, 70), (6, 24)):
        plan = sets.dot_plan(least, n)
        maxima = {r.id: r for r in permutation_maxima(s, draw_permutations(sets.DEEPEST, n, 5)).collect()}

        def met(a, b):
            k = plan[tuple(int(np.log2(len(held[x]))) for x in (a, b))]
            same = lambda t, i: maxima[a][f"m{t * sets.DEEPEST + i}"] == maxima[b][f"m{t * sets.DEEPEST + i}"]
            return k == 0 or any(all(same(t, i) for i in range(k)) for t in range(n))

        dots = {(a, b): len(held[a] & held[b]) for a in held for b in held if a % 5 == 0 and a != b}
        want = {(*p, d, met(*p)) for p, d in dots.items() if d >= least}
        got = {tuple(r) for r in sets.dot_pairs(s.where("id % 5 = 0"), s, least, n, 5).where(f"dot >= {least}").collect()}
        assert got == want and want


def test_balls_by_bits_are_asked_for_together():
    """A table of drawn bits gives what it gives when built by itself, small radii draw the same tables again and again, and 3,000
    points with 2,000 queries end within seconds."""
    import time

    rng = np.random.default_rng(4)
    rows = np.rint(rng.dirichlet(np.ones(24) / 3, 3_000) * 100)
    few, asked = rows[:60], rows[40:100]
    balls = tree.BitBalls(few, 12.0, 0.4, 1)
    masks, skips = np.unpackbits(balls.chosen, axis=1, count=len(balls.coord)).astype(bool), np.where(np.arange(60) < 20, np.arange(60) + 40, -1)
    for q, skip, at in zip(asked, skips, balls.locate_many(asked, skips), strict=True):
        want = -1
        for m in masks:
            same = np.flatnonzero((balls.signs(few)[:, m] == balls.signs(q[None])[:, m]).all(axis=1))[:2]
            want = next((i for i in same if i != skip and np.abs(few[i] - q).sum() <= balls.reach), want)
            if want >= 0:
                break
        assert at == want
    small = tree.BitBalls(rng.integers(0, 4, (400, 6)).astype(float), 0.5, 0.4, 1)
    assert len(small.chosen) < small.drawn / 2
    began = time.process_time()
    at = tree.BitBalls(rows, 4.0, 0.4, 1).locate_many(rows[:2_000], np.arange(2_000))
    assert (at != np.arange(2_000)).all() and (np.abs(rows[at[at >= 0]] - rows[:2_000][at >= 0]).sum(axis=1) <= 5.6).all()
    assert time.process_time() - began < 30


@pytest.mark.parametrize("scale", [1, 0.5])
def test_errors_come_from_one_pass(spark, monkeypatch, scale):
    """The least distance up to each table and the true one, of whole numbers and of others, for a query with a copy and one alone."""
    rng, calls, fold = np.random.default_rng(6), [], exact.fold
    rows = np.concatenate([rng.integers(0, 6, (60, 5)), [[9] * 5]]) * scale
    rows[7] = rows[20]
    kind = "array<int>" if scale == 1 else "array<double>"
    points = spark.createDataFrame([(i, v.astype(int).tolist() if scale == 1 else v.tolist()) for i, v in enumerate(rows)], f"id long, v {kind}")
    queries = points.where("id % 20 = 0").selectExpr("id AS qid", "v AS qv")
    spec = index.IndexSpec("bits", 3, 4, 5, None, ((1, 5),) * 5)
    monkeypatch.setattr(exact, "fold", lambda *a, **b: calls.append(1) or fold(*a, **b))
    got = {r.l: (r.error, r.missed) for r in own.vectors._errors(queries, points, spec, (1, 2, 4)).collect()}
    assert len(calls) == 1
    found, best = {n: [] for n in (1, 2, 4)}, []
    for i in range(0, 61, 20):
        dist = np.abs(rows - rows[i]).sum(axis=1).astype(float)
        dist[i] = np.inf
        best.append(dist.min())
        for n in found:
            same = np.any([[all((v[c] >= t) == (rows[i][c] >= t) for c, t in bits) for v in rows] for bits in spec.draw.tables[:n]], axis=0)
            found[n].append(dist[same].min())
    for n, f in found.items():
        share = [a / b - 1 for a, b in zip(f, best, strict=True) if b > 0 and np.isfinite(a)]
        assert got[n] == (pytest.approx(np.mean(share), abs=1e-6), np.isinf(f).sum())


def test_costs_meet_all_seeds_in_one_pass(spark, sf, monkeypatch):
    """One pass counts candidates, one more has the nearest of three seeds' indexes and the true one."""
    calls, fold, points = [], exact.fold, own.vectors.P.doc_hist(spark, sf).persist()
    monkeypatch.setattr(exact, "fold", lambda *a, **b: calls.append(1) or fold(*a, **b))
    got = {r.metric: r.value for r in own.QUERIES["hist_index_costs"](spark, sf).collect()}
    assert len(calls) == 2 and got["runs"] == 3
    queries, specs = own.vectors.P.split(points)[0], [index.IndexSpec("bits", 9, n, 3, None, own.vectors.HIST_RANGES) for n in (2, 5)]
    answers, truth = index.nearest_of_each(queries, points, specs, l(1))
    rows = lambda df: {r.qid: r.dist for r in df.collect()}
    assert rows(truth) == rows(exact.nearest(queries, points, l(1)))
    for spec, found in zip(specs, answers, strict=True):
        assert rows(found) == rows(index.locate(queries, points, spec, l(1), 64).where("hit"))


def test_ladder_answers_every_embedding(spark, sf):
    """Not some rows only: each embedding gets the nearest that shares a bucket with it on the smallest rung that has one in reach."""
    rows = sorted(points.emb_q(spark, sf).collect(), key=lambda r: r.id)
    ids, v, plan = [r.id for r in rows], np.array([r.v for r in rows]), own.vectors._LADDER_WIDE
    dist, want = np.abs(v[:, None] - v[None]).sum(axis=2).astype(float), {}
    np.fill_diagonal(dist, np.inf)
    for level, spec in enumerate(plan.specs):
        met = np.zeros(dist.shape, bool)
        for bits in spec.draw.tables:
            key = np.stack([v[:, c] >= t for c, t in bits], axis=1) @ (1 << np.arange(spec.k))
            met |= key[:, None] == key[None]
        near = np.where(met & (dist <= plan.radius(level + 1)), dist, np.inf)
        for i in np.flatnonzero(np.isfinite(near.min(axis=1))):
            want.setdefault(ids[i], (ids[near[i].argmin()], near[i].min(), level))
    got = {r.qid: (r.id, r.dist, r.level) for r in own.QUERIES["emb_ladder_nn"](spark, sf).collect()}
    assert sorted(got) == ids and len(ids) == points.read(spark, sf, "embeddings").count()
    assert {i: x for i, x in got.items() if x[0] is not None} == want


def test_errors_of_both_point_sets(spark, sf):
    """Errors by the number of tables go to 32, and those of embeddings stand beside those of histograms."""
    rows, v = own.QUERIES["hist_error_by_l"](spark, sf).orderBy("l").collect(), np.array([r.v for r in points.emb_q(spark, sf).orderBy("id").collect()])
    assert [r.l for r in rows] == [1, 2, 4, 6, 8, 16, 32]
    dist, met = np.abs(v[::20, None] - v[None]).sum(axis=2).astype(float), np.zeros((len(v[::20]), len(v)), bool)
    dist[np.arange(len(dist)), np.arange(0, len(v), 20)] = np.inf
    best, want = dist.min(axis=1), {}
    for n, bits in enumerate(own.vectors.EMB_WIDE_DRAW.tables[:32], 1):
        key = np.stack([v[:, c] >= t for c, t in bits], axis=1) @ (1 << np.arange(10))
        met |= key[::20, None] == key[None]
        found = np.where(met, dist, np.inf).min(axis=1)
        at = np.isfinite(found) & (best > 0)
        want[n] = (pytest.approx((found[at] / best[at] - 1).mean(), abs=1e-6), (~np.isfinite(found)).sum())
    assert {r.l: (r.emb_error, r.emb_missed) for r in rows} == {r.l: want[r.l] for r in rows}
    longer = {r.l: (r.error, r.missed) for r in own.QUERIES["hist_error_by_l_32"](spark, sf).collect()}
    assert {r.l: (r.error, r.missed) for r in rows if r.l != 6} == longer


def test_costs_take_all_tables_of_the_rule(spark, sf, monkeypatch):
    """A large table asks for more than 24 tables, and each seed's index has them all, one draw a table."""
    made, plan, each = [], params.plan_b, index.nearest_of_each
    monkeypatch.setattr(params, "plan_b", lambda n, *a, **b: plan(100_000_000, *a, **b))
    monkeypatch.setattr(index, "nearest_of_each", lambda q, p, specs, m: made.extend(specs) or each(q, p, specs, m))
    got = {r.metric: r.value for r in own.QUERIES["hist_index_costs"](spark, sf).collect()}
    ranges = index.informative_ranges(own.vectors.P.doc_hist(spark, sf), 64)
    width = max(48, sum(max(0, b - a + 1) for a, b in ranges))
    want = params.boost(plan(100_000_000, *params.bits(6, 24, width), 64, lambda x: int(-(-x // 1))).l, 0.05)
    assert want > 24 and [len(s.draw.tables) for s in made] == [want] * 3 and got["runs"] == 3
