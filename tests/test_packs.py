"""Packed positions: the same values come back, and objects are sent and read once."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from densefield.config import Domain, GridSpec
from densefield.operators import motion, packs, sweep
from densefield.operators.coverage import Boxes, slabs
from densefield.plans import api
from densefield.sources.carriers import carrier


def test_packs_give_back_what_they_hold():
    rng = np.random.default_rng(2)
    for n, most in ((0, 9), (1, 9), (1000, 40), (5000, 90_000)):
        x, y = rng.integers(0, most, (2, n))
        w = rng.integers(-2, 300, n)
        at, sums = packs.merged(x * most + y, w)
        want = {}
        for a, b in zip(x * most + y, w):
            want[a] = want.get(a, 0) + b
        assert dict(zip(at.tolist(), sums.tolist())) == want and (np.diff(at) > 0).all()
        if n:
            half = n // 2
            column = pa.chunked_array([[packs.packed_values(*packs.merged((x * most + y)[s], w[s])) for s in (slice(half), slice(half, n)) if s != slice(0)]]) if half else pa.chunked_array([[packs.packed_values(at, sums)]])
            rx, ry, got = packs.unpacked(column, most)
            assert np.array_equal(rx * most + ry, at) and np.array_equal(got, sums)


def test_shared_sweep_sends_packs(spark, data, monkeypatch):
    """An object of the sweep takes no row of its own, and positions before packing are not sent."""
    pos = motion.positions_at(carrier(spark, data, "lineitem"), 0)
    cand = api.filtering.filter_step(carrier(spark, data, "lineitem"), GridSpec(), 40_000, 0, 48).where("status = 'candidate'")
    sent = []
    plain = sweep.pack
    monkeypatch.setattr(sweep, "pack", lambda *a: sent.append(plain(*a)) or sent[-1])
    cells = sweep.shared_tiles(cand)
    got = sweep.refine_shared(pos, cells, GridSpec(), 40_000, 48)
    assert got.count() > 0 and len(sent) == 1
    rows = sent[0].withColumn("size", F.length("pack")).agg(F.count(F.lit(1)).alias("rows"), F.sum("size").alias("bytes")).first()
    assert rows.rows < pos.count() and rows.bytes < 16 * pos.count()
    by_cell = sweep.refine_arrow(sweep.fetch_for_cells(pos, cand, GridSpec(), 40_000), GridSpec(), 48)
    order = ["ci", "cj", "x_lo", "y_lo"]
    assert got.orderBy(order).collect() == by_cell.orderBy(order).collect()


def test_relative_threshold_reads_the_objects_once(spark, data, monkeypatch):
    """The joins behind a carrier are run once: threshold, counters and sweep take the kept positions."""
    o = carrier(spark, data, "lineitem")
    seen = spark.sparkContext.accumulator(0)
    tapped = o.mapInArrow(lambda batches: (seen.add(len(b)) or b for b in batches), o.schema)
    got = api.dense_regions(tapped, 40_000, rel_rho=5)
    rects = sorted(map(tuple, got.collect()))
    n = o.count()
    assert seen.value == n
    least = api.min_count(api.abs_rho(5, n), 40_000)
    assert rects == sorted(map(tuple, api.exact_regions(o, least, 40_000).collect())) != []


def test_window_sweep_meets_no_cell_of_objects_with_its_pieces(spark, monkeypatch):
    """X pieces of a whole cell don't meet its objects: it is cut in boxes first, and only boxes inside which few objects have an edge are swept."""

    def refuse(*_, **__):
        raise AssertionError("rows would grow with the square of a cell's objects")

    x, y = np.random.default_rng(3).normal(500, 60, (2, 400)).astype(int)
    o = spark.createDataFrame([(i, 0, int(a), int(b), 0, 0) for i, (a, b) in enumerate(zip(x, y))], "oid long, ref_t int, x long, y long, vx long, vy long")
    grid = GridSpec(10, Domain(1000))
    monkeypatch.setattr(sweep, "x_bands", refuse)
    got, want = (sorted(map(tuple, api.exact_regions(o, 150, 200, grid=grid, impl=impl, refined_only=True).collect())) for impl in ("window", "arrow"))
    assert got == want != []


def test_events_say_what_the_counts_are():
    """Running sums over a row's events, from each piece's first count, are the counts of its pieces; dense pieces outside the rows there are none."""
    rng = np.random.default_rng(7)
    for n, edge, half in ((1, 40, 5), (300, 40, 30), (300, 300, 60), (900, 300, 400), (1400, 1000, 300)):
        x, y = rng.normal(edge / 2, edge / 2, (2, n)).astype(int)
        near = (x + half > 0) & (x - half < edge) & (y + half > 0) & (y - half < edge)
        x, y, w = x[near], y[near], rng.integers(1, 4, near.sum())
        rects = [np.maximum(x - half, 0), np.minimum(x + half, edge), np.maximum(y - half, 0), np.minimum(y + half, edge), w]
        boxes = Boxes(*rects, (0, edge, 0, edge))
        counts = np.concatenate([c for _, c in slabs(*rects, boxes.xs, boxes.ys)])
        for least in {1, int(np.median(counts)) + 1, int(counts.max())}:
            strip, (wide, x_lo, x_hi, low), (high, ys, inner, change) = boxes.events(least)
            dense = np.zeros(counts.shape, bool)
            p, q, r = (np.append(0, np.cumsum(v)) for v in (wide, high, inner))
            for k in range(len(strip)):
                j = np.searchsorted(boxes.ys, ys[q[k] : q[k + 1]])
                for i in range(p[k], p[k + 1]):
                    at = np.searchsorted(boxes.xs, x_lo[i])
                    assert boxes.xs[at + 1] == x_hi[i]
                    n_at = low[i] + np.append(0, np.cumsum(change[r[k] : r[k + 1]]))
                    if len(j) > 2:
                        assert np.array_equal(n_at, counts[at, j[:-1]])
                    for a, b, v in zip(j[:-1], j[1:], n_at):
                        dense[at, a:b] |= v >= least
            assert np.array_equal(dense, counts >= least)


def test_window_sweep_sends_packs(spark, monkeypatch):
    """Objects of the window sweep take no rows of their own; with groups and ticks, and where cells are too full for a task, the rectangles are the same."""
    x, y = np.random.default_rng(5).normal(500, 130, (2, 900)).astype(int)
    o = spark.createDataFrame([(i, 0, int(a), int(b), i % 7 - 3, i % 5 - 2, i % 2) for i, (a, b) in enumerate(zip(x, y))], "oid long, ref_t int, x long, y long, vx long, vy long, g int")
    grid = GridSpec(10, Domain(1000))
    got = lambda impl, **more: sorted(map(tuple, api.exact_regions(o, 60, 200, grid=grid, impl=impl, refined_only=True, **more).collect()))
    want, grouped = got("arrow"), got("arrow", by=("g",), t2=2, outside="halo")
    with monkeypatch.context() as m:
        m.setattr(sweep, "TASK_OBJECTS", 120)
        assert got("window") == want != []

    def refuse(*_, **__):
        raise AssertionError("a row for each object and cell")

    monkeypatch.setattr(sweep, "fetch_for_cells", refuse)
    assert got("window") == want
    assert got("window", by=("g",), t2=2, outside="halo") == grouped != []
