"""Hand fixtures and invariants of the dense-region methods, on small planes where every point can be looked at."""

from __future__ import annotations

from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from densefield.config import Domain, GridSpec, Horizon, PolySpec, abs_rho, min_count
from densefield.operators import baselines, bnb, cheb, filtering, histogram, measures, motion, regions, sweep
from densefield.plans import api

SMALL = Domain(60)
GRID = GridSpec(12, SMALL)
SCHEMA = "oid long, ref_t int, x long, y long, vx long, vy long"


def objs(spark, points, v=(0, 0)):
    return spark.createDataFrame([(i, 0, x, y, *v) for i, (x, y) in enumerate(points)], SCHEMA)


def rects(df):
    return sorted((r.x_lo, r.x_hi, r.y_lo, r.y_hi) for r in df.collect())


def raster(df, edge=60):
    out = np.zeros((edge, edge), bool)
    for r in df.collect():
        assert not out[r.x_lo : r.x_hi, r.y_lo : r.y_hi].any(), "rectangles overlap"
        out[r.x_lo : r.x_hi, r.y_lo : r.y_hi] = True
    return out


def brute(points, l, least, edge=60):
    """Count at each whole point (whole stops only: pieces are constant on unit squares)."""
    p = np.arange(edge)
    n = np.zeros((edge, edge), int)
    for x, y in points:
        n += np.outer((x > p - l // 2) & (x <= p + l // 2), (y > p - l // 2) & (y <= p + l // 2))
    return n >= least


def test_answer_loss(spark):
    o = objs(spark, [(9, 9), (11, 9), (9, 11), (11, 11)])
    assert baselines.dense_cells(o, 10, 4, dom=SMALL).count() == 0
    assert rects(api.exact_regions(o, 4, 10, grid=GRID)) == [(6, 14, 6, 14)]


def test_ambiguity(spark):
    o = objs(spark, [(11, 14), (11, 16), (18, 14), (18, 16), (25, 14), (25, 16)])
    assert rects(api.exact_regions(o, 4, 10, grid=GRID)) == [(13, 16, 11, 19), (20, 23, 11, 19)]
    anchors = baselines.square_anchors(o, 10, 4, step=1, dom=SMALL)
    got = {s: {(r.ax, r.ay) for r in baselines.dense_squares(anchors, 10, s).collect()} for s in ("scan_xy", "scan_yx", "densest")}
    assert all(len(g) == 1 for g in got.values())
    mirrored = objs(spark, [(y, x) for x, y in [(11, 14), (11, 16), (18, 14), (18, 16), (25, 14), (25, 16)]])
    flipped = baselines.dense_squares(baselines.square_anchors(mirrored, 10, 4, step=1, dom=SMALL), 10, "scan_xy").collect()
    assert {(r.ay, r.ax) for r in flipped} == got["scan_yx"]


def test_local_density(spark):
    o = objs(spark, [(12, 12), (12, 13), (13, 12), (13, 13)])
    dense = raster(api.exact_regions(o, 4, 10, grid=GRID))
    assert rects(api.exact_regions(o, 4, 10, grid=GRID)) == [(8, 17, 8, 17)] and not dense[19, 19]


def test_narrated_sweep(spark):
    o = objs(spark, [(13, 24), (22, 34), (24, 17)])
    assert rects(api.exact_regions(o, 3, 20, grid=GRID)) == [(14, 23, 24, 27)]
    assert rects(regions.clip(api.exact_regions(o, 3, 20, grid=GRID), 20, 30, 20, 30)) == [(20, 23, 24, 27)]


def test_edge_rule(spark):
    from densefield.operators.rangejoin import point_density

    o = motion.positions_at(objs(spark, [(5, 10), (15, 10), (10, 5), (10, 15)]), 0, SMALL)
    probe = spark.createDataFrame([(0, 10, 10), (0, 50, 50)], "t int, px long, py long")
    assert sorted((r.px, r.n) for r in point_density(o, probe, 10).collect()) == [(10, 2), (50, 0)]


def test_updates_and_horizon(spark):
    h, g = Horizon(2, 1), GridSpec(2, Domain(10))
    first = spark.createDataFrame([("I", 0, 0, 1, 0, 5, 2, 0)], "op string, now int, ref_t int, oid long, x long, y long, vx long, vy long")
    then = spark.createDataFrame([("D", 2, 0, 1, 0, 5, 2, 0), ("I", 2, 2, 1, 4, 5, 0, 0)], first.schema)
    state = histogram.histogram_deltas(first, g, h)
    assert {(r.t, r.cj): r.n for r in state.collect()} == {(0, 0): 1, (1, 0): 1, (2, 0): 1, (3, 1): 1}
    after = histogram.merge_histogram(state, histogram.histogram_deltas(then, g, h), 2)
    assert {(r.t, r.cj): r.n for r in after.collect()} == {(2, 0): 1, (3, 0): 1, (4, 0): 1, (5, 0): 1}
    with pytest.raises(ValueError):
        h.check(0, 2)
    h.check(0, 3, whole=True)


def test_delta_of_a_square(spark):
    one = PolySpec(1, 5, 1, Domain(4))
    o = objs(spark, [(2, 2)])
    got = {(r.i, r.j): r.a for r in cheb.term_rows(cheb.build_coefs(o, one, 2), one).collect()}
    fit = cheb.cheb_fit(lambda x, y: 1.0 * ((np.abs(x) < 0.5) & (np.abs(y) < 0.5)), 5, 3000)
    assert got[0, 0] == pytest.approx(1 / 9) and got[1, 0] == pytest.approx(0, abs=1e-12) and got[2, 0] == pytest.approx(-np.sqrt(3) / (3 * np.pi))
    assert all(got[i, j] == pytest.approx(fit[i, j], abs=2e-3) for i, j in one.terms)
    full = {(r.i, r.j): r.a for r in cheb.term_rows(cheb.build_coefs(o, one, 4), one).collect()}
    assert full.pop((0, 0)) == pytest.approx(1) and all(abs(v) < 1e-12 for v in full.values())


def test_exact_coefficients_cancel(spark):
    poly = PolySpec(2, 3, 4, SMALL)
    up = spark.createDataFrame([("I", 0, 0, 1, 20, 20, 1, 0), ("D", 0, 0, 1, 20, 20, 1, 0)], "op string, now int, ref_t int, oid long, x long, y long, vx long, vy long")
    assert all(a == 0 for r in cheb.coef_deltas(up, poly, 10, Horizon(2, 1), exact=True).collect() for a in r.coef)


POINTS = [(int(x), int(y)) for x, y in np.random.default_rng(5).integers(0, 60, (70, 2))] + [(30, 30)] * 5 + [(0, 0), (59, 59), (20, 20), (25, 30)]


@pytest.mark.parametrize("l,least", [(10, 2), (10, 4), (14, 5), (20, 8)])
def test_exact_against_every_point(spark, l, least):
    o = objs(spark, POINTS)
    truth = brute(POINTS, l, least)
    got = api.exact_regions(o, least, l, grid=GRID)
    assert (raster(got) == truth).all()
    for impl in ("window", "arrow"):
        assert (raster(api.exact_regions(o, least, l, grid=GRID, impl=impl, joined=False)) == truth).all()
    assert (raster(api.exact_regions(o, least, l, grid=GRID, use_filter=False)) == truth).all()
    cells = filtering.filter_step(o, GRID, l, 0, least)
    tiles = sweep.refine_tiles(motion.positions_at(o, 0, SMALL), cells.where("status = 'candidate'"), GRID, l, least, 3)
    accepted = regions.accepted_rects(cells.where("status = 'accept'"), GRID)
    assert (raster(tiles.select("x_lo", "x_hi", "y_lo", "y_hi").unionByName(accepted.select("x_lo", "x_hi", "y_lo", "y_hi"))) == truth).all()
    for r in cells.collect():
        own = truth[r.cj * 5 : r.cj * 5 + 5, r.ci * 5 : r.ci * 5 + 5]
        assert own.all() if r.status == "accept" else not own.any() if r.status == "reject" else True
    best = measures.accuracy(got, baselines.hist_regions(cells, GRID, "optimistic"), 5).collect()
    worst = measures.accuracy(got, baselines.hist_regions(cells, GRID, "pessimistic"), 5).collect()
    assert best[0].area_truth == truth.sum() and best[0].r_fn == 0 and worst[0].r_fp == 0


def test_ways_of_summing_agree(spark):
    hist = histogram.build_histogram(objs(spark, POINTS), GRID)
    for l in (10, 14, 20):
        a = {tuple(r) for r in histogram.neighborhood_sums(hist, GRID, l, "window").select("ci", "cj", "n", "n_cons", "n_exp").collect()}
        b = {tuple(r) for r in histogram.neighborhood_sums(hist, GRID, l, "prefix").select("ci", "cj", "n", "n_cons", "n_exp").collect()}
        c = {tuple(r) for r in histogram.neighborhood_sums(hist, GRID, l, "scatter").select("ci", "cj", "n", "n_cons", "n_exp").collect()}
        assert a == b and c == {r for r in a if r[4]}
    with pytest.raises(ValueError):
        histogram.neighborhood_sums(hist, GRID, 8)


def test_degenerate_inputs(spark):
    empty = spark.createDataFrame([], SCHEMA)
    assert api.exact_regions(empty, 1, 10, grid=GRID).count() == 0
    assert rects(api.exact_regions(objs(spark, [(30, 30)] * 4), 4, 10, grid=GRID)) == [(25, 35, 25, 35)]
    assert raster(api.exact_regions(objs(spark, [(30, 30)]), 0, 10, grid=GRID)).all()
    gone = objs(spark, [(58, 30)], v=(5, 0))
    assert api.exact_regions(gone, 1, 10, qt=1, grid=GRID).count() == 0
    assert motion.positions_at(gone, 1, SMALL, outside="halo", halo=10).count() == 1
    good, bad = motion.validate_objects(spark.createDataFrame([(1, 0, 1, 1, 0, 0), (2, 0, None, 1, 0, 0)], SCHEMA))
    assert good.count() == 1 and bad.count() == 1
    with pytest.raises(TypeError):
        motion.validate_objects(good.withColumn("x", F.lit("a")))


def test_interval_is_union_of_snapshots(spark):
    o = objs(spark, POINTS, v=(2, 1))
    want = np.zeros((60, 60), bool)
    for t in range(3):
        want |= raster(api.exact_regions(o, 3, 10, t, GRID))
    rho = 3 / 100
    assert (raster(api.dense_regions_interval(o, 10, 0, 2, rho=rho, grid=GRID)) == want).all()


def test_monotone_in_threshold_and_weights(spark):
    o = objs(spark, POINTS)
    low, high = raster(api.exact_regions(o, 3, 10, grid=GRID)), raster(api.exact_regions(o, 5, 10, grid=GRID))
    assert not (high & ~low).any()
    packed = o.groupBy("ref_t", "x", "y", "vx", "vy").agg(F.min("oid").alias("oid"), F.count(F.lit(1)).alias("w"))
    assert (raster(api.exact_regions(packed, 3, 10, grid=GRID)) == low).all()


def test_groups_are_answered_apart(spark):
    o = objs(spark, POINTS).withColumn("kind", F.col("oid") % 2)
    both = api.dense_regions(o, 10, rho=0.02, grid=GRID, by=("kind",))
    for k in (0, 1):
        assert (raster(both.where(F.col("kind") == k)) == raster(api.dense_regions(o.where(F.col("kind") == k), 10, rho=0.02, grid=GRID))).all()


def test_bounds_hold_and_search_equals_its_leaves(spark):
    rng = np.random.default_rng(3)
    poly = PolySpec(1, 5, 32, Domain(640))
    coef = rng.normal(size=(4, len(poly.terms)))
    i, j = np.array(poly.terms).T
    cuts = np.array(poly.offsets())
    mid = (cuts[1:] + cuts[:-1]) / poly.macro - 1.0
    t = np.cos(np.arange(6)[:, None] * np.arccos(mid)[None])
    for bound in (-1.0, 0.3, 2.0):
        got = [np.zeros((len(mid), len(mid)), bool) for _ in coef]
        for _, state, own, box in bnb.search(coef, poly, bound):
            for o, b in zip(own, box):
                a = np.searchsorted(cuts, b)
                if state in ("accept", "dense"):
                    got[o][a[0] : a[1], a[2] : a[3]] = True
        for c, g in zip(coef, got):
            v = sum(c[n] * np.outer(t[i[n]], t[j[n]]) for n in range(len(i)))
            assert ((v >= bound) == g).all()
    z = np.sort(rng.uniform(-1, 1, (50, 2)), axis=1)
    lo, hi = bnb.term_bounds(z[:, 0], z[:, 1], 5)
    for n in range(50):
        s = np.cos(np.arange(6)[:, None] * np.arccos(np.linspace(*z[n], 400))[None])
        assert (s.min(axis=1) >= lo[n] - 1e-9).all() and (s.max(axis=1) <= hi[n] + 1e-9).all()
        assert (s.min(axis=1) <= lo[n] + 2e-2).all() and (s.max(axis=1) >= hi[n] - 2e-2).all()


def test_coefficients_add_up(spark):
    poly = PolySpec(3, 4, 12, SMALL)
    a, b = objs(spark, POINTS[:40]), objs(spark, POINTS[40:])
    key = lambda df: {(r.gx, r.gy): np.array(r.coef) for r in df.collect()}
    whole, merged = key(cheb.build_coefs(objs(spark, POINTS), poly, 10)), key(cheb.merge_coefs(cheb.build_coefs(a, poly, 10), cheb.build_coefs(b, poly, 10), 0))
    assert whole.keys() == merged.keys() and all(np.allclose(whole[k], merged[k]) for k in whole)


def test_coefficient_queries_over_the_whole_horizon(spark, data):
    from densefield import queries as q

    def brute(ups):
        out, e, poly = {}, q.POLY.macro, q.POLY
        for u in ups:
            for t in range(max(u.now, q.MAX_TICK), u.ref_t + 31):
                p = [u.x + u.vx * (t - u.ref_t), u.y + u.vy * (t - u.ref_t)]
                if min(p) < 0 or max(p) >= poly.domain.edge:
                    continue
                sides = []
                for z in p:
                    sides.append({})
                    for g in range(poly.g):
                        lo, hi = max(z - q.L // 2, g * e), min(z + q.L // 2, (g + 1) * e)
                        if lo < hi:
                            a, b = (np.arccos(np.clip(2 * (v - g * e) / e - 1, -1, 1)) for v in (lo, hi))
                            sides[-1][g] = [a - b] + [2 / i * (np.sin(i * a) - np.sin(i * b)) for i in range(1, poly.k + 1)]
                for gx, fx in sides[0].items():
                    for gy, fy in sides[1].items():
                        for i, j in poly.terms:
                            key = (t, gx, gy, i, j)
                            out[key] = out.get(key, 0) + (1 if u.op == "I" else -1) * fx[i] * fy[j] / np.pi**2
        return out

    ups = motion.pair_updates(q._objs(spark, data, "events")).where(f"now <= {q.MAX_TICK}").collect()
    for name, chosen in (("coef_updates_horizon", [u for u in ups if u.now == q.MAX_TICK]), ("coef_replay_horizon", ups)):
        got = {(r.t, r.gx, r.gy, r.i, r.j): r.a for r in q.queries()[name](spark, data).collect()}
        want = brute(chosen)
        assert {k[0] for k in got} == set(range(q.MAX_TICK, q.MAX_TICK + 31))
        assert set(got) <= set(want) and {k for k, v in want.items() if abs(v) > 0.00051} <= set(got)
        assert all(abs(v - want[k]) < 2e-6 for k, v in got.items())


def test_contours_lie_on_their_level(spark):
    poly = PolySpec(2, 4, 60, SMALL)
    coefs = cheb.build_coefs(objs(spark, POINTS), poly, 20)
    seg = bnb.contours(coefs, poly, [5.0])
    mid = seg.select(((F.col("x1") + F.col("x2")) / 2).alias("x"), ((F.col("y1") + F.col("y2")) / 2).alias("y"))
    inside = mid.where("x > 0 and y > 0 and x < 60 and y < 60 and x != 30 and y != 30")
    d = [r.d for r in cheb.cheb_density(coefs, inside, poly).collect()]
    assert len(d) > 10 and max(abs(v - 5) for v in d) < 0.5


def test_threshold_arithmetic():
    assert min_count(abs_rho(3, 15_000), 40_000) == 72 and min_count(abs_rho(5, 15_000), 40_000) == 120 and min_count(abs_rho(3, 15_000), 60_000) == 162
    h = Horizon()
    assert GridSpec(100).bytes(h) == 1_200_000 and PolySpec().bytes(h) == 1_008_000
    assert GridSpec(100).eta(50_000) == (2, 3) and GridSpec(100).eta(40_000) == (2, 2)
    with pytest.raises(ValueError):
        GridSpec(100).check(15_000)


def test_connected_regions(spark):
    cells = spark.createDataFrame([(0, 0, j) for j in range(7)] + [(0, i, 6) for i in range(1, 5)] + [(0, 9, 9)], "t int, ci int, cj int")
    got = {(r.ci, r.cj): r.region for r in regions.connected_regions(cells).collect()}
    assert set(got.values()) == {0, 9_000_009} and sum(v == 0 for v in got.values()) == 11


def test_connected_regions_of_any_length(spark, data):
    from densefield.llm.components import Forest
    from densefield.queries import _cells

    snake = [(1, i, j) for i in range(0, 40, 2) for j in range(40)] + [(1, i, 39 if i % 4 == 1 else 0) for i in range(1, 39, 2)]
    by_hand = spark.createDataFrame([(0, 3, j) for j in range(100)] + snake, "t int, ci int, cj int")
    for cells in (by_hand, _cells(spark, data).where("status != 'reject'").select("t", "ci", "cj")):
        here = {tuple(r) for r in cells.collect()}
        forest = Forest()
        for t, i, j in here:
            for other in ((t, i + 1, j), (t, i, j + 1)):
                if other in here:
                    forest.union((t, i, j), other)
        want = {c: forest.find(c)[1] * 1_000_000 + forest.find(c)[2] for c in here}
        assert {(r.t, r.ci, r.cj): r.region for r in regions.connected_regions(cells).collect()} == want
    with pytest.raises(RuntimeError):
        regions.connected_regions(by_hand, rounds=2)


def test_rectangle_algebra(spark):
    a = spark.createDataFrame([(0, 0, 20, 0, 20)], "t int, x_lo long, x_hi long, y_lo long, y_hi long")
    b = spark.createDataFrame([(0, 10, 30, 10, 30)], a.schema)
    A, B = raster(a), raster(b)
    assert (raster(regions.intersection(a, b, 7)) == (A & B)).all()
    assert (raster(regions.difference(a, b, 7)) == (A & ~B)).all()
    assert (raster(regions.union_regions(a.unionByName(b), 7)) == (A | B)).all()
    m = regions.region_measures(a, b, 7).collect()[0]
    assert (m.area_truth, m.area_answer, m.area_both) == (400, 400, 100)
    assert regions.region_stats(a, 3600).collect()[0].share == pytest.approx(400 / 3600)


def test_cells_in_parts(spark):
    """Hot cells are swept in parts: equal to the plain sweep, for crowds, for a point mass and at any number of parts."""
    rng = np.random.default_rng(11)
    crowd = [(int(x), int(y)) for x, y in rng.normal(30, 6, (300, 2)).round() if 0 <= x < 60 and 0 <= y < 60] + [(30, 30)] * 200 + POINTS
    o = objs(spark, crowd)
    for least, parts in ((60, (1, 30)), (260, (100,))):
        truth = brute(crowd, 10, least)
        for hot in parts:
            assert (raster(api.exact_regions(o, least, 10, grid=GRID, hot=hot, joined=False)) == truth).all(), (least, hot)
    grouped = o.withColumn("g", F.col("oid") % 2)
    a, b = (sorted(map(tuple, api.exact_regions(grouped, 40, 10, grid=GRID, by=("g",), hot=h).collect())) for h in (1, 10_000))
    assert a == b and a


def test_filter_levels_and_wide_queries(spark):
    o = objs(spark, POINTS)
    got = api.dense_regions(o, 10, rho=Fraction(4, 100), grid=GridSpec(15, SMALL), filter_levels=3)
    assert (raster(got) == brute(POINTS, 10, 4)).all()
    many = spark.range(1001).selectExpr("cast(id as int) qid", "id min_count")
    with pytest.raises(ValueError):
        filtering.filter_step(o, GRID, 10, 0, many)


def test_halo(spark):
    """Objects just outside are seen from inside if asked for."""
    points = [(-3, 10), (-1, 12), (-4, 11), (0, 10), (62, 59), (61, 58), (-6, 10), (30, -5), (31, -4), (30, 0), (20, 61), (21, 64)]
    o = objs(spark, points)
    for least in (1, 3):
        got = api.exact_regions(o, least, 10, grid=GRID, outside="halo")
        assert (raster(got) == brute(points, 10, least)).all()
        inside = [p for p in points if 0 <= min(p) and max(p) < 60]
        assert (raster(api.exact_regions(o, least, 10, grid=GRID)) == brute(inside, 10, least)).all()
        assert (raster(api.dense_regions(o, 10, rho=Fraction(least, 100), grid=GRID, outside="halo")) == brute(points, 10, least)).all()
    scattered = filtering.filter_step(o, GRID, 10, 0, 3, "scatter", outside="halo").where("status != 'reject'")
    windowed = filtering.filter_step(o, GRID, 10, 0, 3, outside="halo").where("status != 'reject'")
    cells = lambda df: sorted((r.ci, r.cj, r.status) for r in df.collect())
    assert cells(scattered) == cells(windowed)
    with pytest.raises(ValueError):
        filtering.filter_step(o, GRID, 10, 0, 3, "prefix", outside="halo").collect()
    poly = PolySpec(1, 5, 60, SMALL)
    a, b = (cheb.build_coefs(o, poly, 10, outside=w).first().coef[0] for w in ("drop", "halo"))
    assert b > a


def test_region_is_dense(spark):
    points = POINTS
    truth = brute(points, 10, 4)
    rng = np.random.default_rng(12)
    asked = [(i, int(x), int(x + w), int(y), int(y + h)) for i, (x, y, w, h) in enumerate(np.concatenate([rng.integers(0, 50, (40, 2)), rng.integers(1, 9, (40, 2))], axis=1))] + [(100, 70, 80, 0, 5), (101, 28, 31, 28, 31), (102, 55, 65, 55, 65)]
    got = api.region_is_dense(objs(spark, points), spark.createDataFrame(asked, "rid long, x_lo long, x_hi long, y_lo long, y_hi long"), 4, 10, grid=GRID).collect()
    assert len(got) == len(asked)
    for r in got:
        own = truth[r.x_lo : r.x_hi, r.y_lo : r.y_hi]
        assert (r.dense_area, r.is_dense) == (own.sum(), bool(own.all()))


def test_many_ticks_in_one_plan(spark):
    o = objs(spark, POINTS, (1, 0)).withColumn("vy", F.col("oid") % 3 - 1)
    for method in ("exact", "cheb", "optimistic"):
        options = {"rel_rho": 1.5, "grid": GRID, "poly": PolySpec(3, 4, 20, SMALL), "method": method}
        whole = api.dense_regions(o, 10, 0, t2=4, **options)
        for t in (0, 3):
            assert (raster(whole.where(F.col("t") == t)) == raster(api.dense_regions(o, 10, t, **options))).all(), (method, t)


def test_model_by_group(spark):
    o = objs(spark, POINTS).withColumn("g", F.when(F.col("oid") % 3 == 0, "a").otherwise("b"))
    poly = PolySpec(3, 4, 20, SMALL)
    got = api.dense_regions(o, 10, rho=2 / 100, poly=poly, method="cheb", by=("g",))
    for g in "ab":
        assert rects(got.where(F.col("g") == g)) == rects(api.dense_regions(o.where(F.col("g") == g), 10, rho=2 / 100, poly=poly, method="cheb"))
    zero = api.dense_regions(o, 10, rho=0, poly=poly, method="cheb", by=("g",)).groupBy("g").agg(F.sum((F.col("x_hi") - F.col("x_lo")) * (F.col("y_hi") - F.col("y_lo"))).alias("a"))
    assert all(r.a <= 3600 for r in zero.collect())


def test_squares_by_rounds(spark, monkeypatch):
    o = objs(spark, POINTS * 2)
    anchors = baselines.square_anchors(o, 10, 3, step=1, dom=SMALL)
    for s in ("scan_xy", "scan_yx", "densest"):
        plain = sorted(map(tuple, baselines.dense_squares(anchors, 10, s).collect()))
        assert sorted(map(tuple, baselines.dense_squares_rounds(anchors, 10, s).collect())) == plain and plain
    monkeypatch.setattr(baselines, "_MOST_ANCHORS", 5)
    assert sorted(map(tuple, baselines.dense_squares(anchors, 10, "densest").collect())) == plain
    assert baselines.dense_squares_rounds(anchors.limit(0), 10).count() == 0


def test_experiments(spark, data):
    from densefield.plans import experiments
    from densefield.sources.carriers import carrier

    o = carrier(spark, data, "orders")
    n = o.count()
    ticks = experiments.query_ticks()
    assert len(ticks) == 20 and set(ticks) <= set(range(11))
    rows = {(r.method, r.t): r for r in experiments.accuracy_sweep(o, n, rels=(5,), qt=(0, 4)).collect()}
    for t in (0, 4):
        one = {r.method: r for r in experiments.accuracy_sweep(o, n, rels=(5,), qt=t).collect()}
        assert all(rows[m, t].area_both == one[m].area_both and rows[m, t].area_truth == one[m].area_truth for m in one) and len(one) == 3
        assert rows["optimistic", t].r_fn == 0 == rows["pessimistic", t].r_fp
    got = {r.method: r for r in experiments.accuracy_over_queries(o, n, [0, 4, 4], rels=(5,)).collect()}
    assert got["cheb"].queries == 3 and got["cheb"].r_fp == pytest.approx((rows["cheb", 0].r_fp + 2 * rows["cheb", 4].r_fp) / 3)
    cost = {r.rel: r for r in [type("R", (), x) for x in experiments.total_cost(o, n, rels=(5,))]}[5]
    assert cost.exact_total_s > cost.exact_io_s > 0 and cost.cheb_total_s > 0
    assert experiments.cpu_seconds() > 0
    per = experiments.update_cost(carrier(spark, data, "events").where("ref_t < 10"))
    assert per["updates"] > 0 and per["cheb_s"] > 0


def test_boxes_agree_with_the_plain_sweep(monkeypatch):
    """Counting box by box gives the plain sweep's pieces and areas, cut at any stops."""
    from densefield.operators import coverage

    rng = np.random.default_rng(21)
    for n, edge in ((0, 300), (5, 300), (400, 300), (900, 5000)):
        at = [rng.integers(-edge + 1, 2 * edge, n) for _ in range(2)]
        rect = [np.clip(z + s * edge, 0, edge) for z in at for s in (-1, 1)]
        w, box = rng.integers(1, 3, n), (0, edge, 0, edge)
        for least in (1, n // 2, int(n * 0.66), 2 * n + 1):
            plain, boxed = (coverage.dense_pieces(*rect, w, box, least, b) for b in (False, True))
            assert all(np.array_equal(a, b) for a, b in zip(plain, boxed))
            some = coverage.Boxes(*rect, w, box, [edge // 3], [edge // 2])
            area = some.areas([least, least + 1])[0]
            i, j = (np.searchsorted(b, np.searchsorted(s, v)) for b, s, v in ((some.bx, some.xs, edge // 3), (some.by, some.ys, edge // 2)))
            parts = [((np.minimum(plain[1], a) - plain[0]).clip(0) * (np.minimum(plain[3], b) - plain[2]).clip(0)).sum() for a, b in ((edge, edge), (edge // 3, edge // 2))]
            assert [area.sum(), area[:i, :j].sum()] == parts


def test_parts_and_lone_cells_give_the_same_rectangles(spark, monkeypatch):
    rng = np.random.default_rng(11)
    o = objs(spark, [(int(x), int(y)) for x, y in rng.normal(30, 6, (300, 2)).round() if 0 <= x < 60 and 0 <= y < 60] + POINTS)
    answer = lambda **options: sorted(map(tuple, api.exact_regions(o, 60, 10, grid=GRID, joined=False, **options).collect()))
    plain = answer()
    assert plain and answer(hot=1) == plain
    monkeypatch.setattr(sweep, "_TILE_OBJECTS", 100)
    assert answer() == plain
    monkeypatch.setattr(sweep, "TASK_OBJECTS", 100)
    assert (raster(api.exact_regions(o, 60, 10, grid=GRID, joined=False, hot=100)) == raster(api.exact_regions(o, 60, 10, grid=GRID, use_filter=False, impl="window"))).all()


@pytest.mark.parametrize("lone", [False, True])
def test_accuracy_keeps_no_rectangles_of_the_truth(spark, data, monkeypatch, lone):
    from densefield.plans import experiments
    from densefield.sources.carriers import carrier

    o = carrier(spark, data, "orders")
    n = o.count()
    truth = {t: api.exact_regions(o, min_count(abs_rho(5, n), 40_000), 40_000, t, joined=False) for t in (0, 3)}
    model = {t: api.dense_regions(o, 40_000, t, rel_rho=5, method="cheb", n=n) for t in (0, 3)}
    want = {t: measures.accuracy(truth[t], model[t]).first() for t in (0, 3)}

    def refuse(*_, **__):
        raise AssertionError("no rectangles are needed")

    monkeypatch.setattr(experiments, "exact_regions", refuse)
    if lone:
        monkeypatch.setattr(sweep, "_TILE_OBJECTS", 10)
    for r in experiments.accuracy_sweep(o, n, rels=(5, 4), qt=(0, 3), methods=("cheb",)).where("rel = 5").collect():
        assert all(r[c] == want[r.t][c] for c in ("area_truth", "area_answer", "area_both", "r_fp", "r_fn"))


def test_band_counts_meet_no_objects_with_pieces(spark):
    o = objs(spark, POINTS)
    cells = filtering.filter_step(o, GRID, 10, 0, 4).where("status = 'candidate'")
    fetched = sweep.fetch_for_cells(motion.positions_at(o, 0, SMALL), cells, GRID, 10)
    rows = lambda df: sorted(tuple(r) for r in df.select("ci", "cj", "x_lo", "band").distinct().collect())
    got = sweep.band_counts(fetched, GRID, 4)
    assert rows(got) == rows(sweep.x_bands(fetched, GRID, 4)) != []
    assert got.count() == len(rows(got))
