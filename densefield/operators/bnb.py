"""Branch and bound over the density model: accept, reject or quarter rectangles until they are small; and contour lines.

All polynomials of a batch go down together, one level at a time; a task needs its polynomials' coefficients only, so there is no shuffle and no round trip.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import PolySpec

_NODES = "t int, gx int, gy int, level int, state string, x_lo long, x_hi long, y_lo long, y_hi long"


def term_bounds(z1: np.ndarray, z2: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Least and greatest value of degrees 0 to ``k`` on each interval: arrays of (intervals, k + 1)."""
    lo, hi = np.ones((len(z1), k + 1)), np.ones((len(z1), k + 1))
    t1, t2 = np.arccos(np.clip(z1, -1, 1)), np.arccos(np.clip(z2, -1, 1))
    for i in range(1, k + 1):
        a, b = i * t2 / np.pi, i * t1 / np.pi
        e1, e2 = np.cos(i * t1), np.cos(i * t2)
        lo[:, i] = np.where(np.floor((b - 1) / 2) >= np.ceil((a - 1) / 2), -1.0, np.minimum(e1, e2))
        hi[:, i] = np.where(np.floor(b / 2) >= np.ceil(a / 2), 1.0, np.maximum(e1, e2))
    return lo, hi


def search(coef: np.ndarray, poly: PolySpec, bound: float) -> Iterator[tuple[int, str, np.ndarray, np.ndarray]]:
    """(level, state, polynomial's row, rectangle inside the macro cell) of all nodes visited; states: accept, reject, open, dense, sparse (the last two: leaves)."""
    terms = np.array(poly.terms)
    edge = poly.macro
    owner = np.arange(len(coef))
    box = np.tile(np.array([0, edge, 0, edge], np.int64), (len(coef), 1))
    level = 0
    while len(owner):
        z = 2.0 * box / edge - 1.0
        (xl, xh), (yl, yh) = term_bounds(z[:, 0], z[:, 1], poly.k), term_bounds(z[:, 2], z[:, 3], poly.k)
        c = coef[owner]
        i, j = terms[:, 0], terms[:, 1]
        four = [c * u[:, i] * v[:, j] for u in (xl, xh) for v in (yl, yh)]
        low = np.minimum(np.minimum(four[0], four[1]), np.minimum(four[2], four[3])).sum(axis=1)
        high = np.maximum(np.maximum(four[0], four[1]), np.maximum(four[2], four[3])).sum(axis=1)
        accept, reject = low >= bound, high < bound
        rest = ~(accept | reject)
        small = rest & (np.maximum(box[:, 1] - box[:, 0], box[:, 3] - box[:, 2]) <= poly.leaf)
        for state, m in (("accept", accept), ("reject", reject), ("open", rest & ~small)):
            if m.any():
                yield level, state, owner[m], box[m]
        if small.any():
            own, b = owner[small], box[small]
            tx = np.cos(np.arange(poly.k + 1)[None] * np.arccos((b[:, 0] + b[:, 1]) / edge - 1.0)[:, None])
            ty = np.cos(np.arange(poly.k + 1)[None] * np.arccos((b[:, 2] + b[:, 3]) / edge - 1.0)[:, None])
            dense = (coef[own] * tx[:, i] * ty[:, j]).sum(axis=1) >= bound
            for state, m in (("dense", dense), ("sparse", ~dense)):
                if m.any():
                    yield level, state, own[m], b[m]
        go = rest & ~small
        owner, box = owner[go], box[go]
        mx, my = (box[:, 0] + box[:, 1]) // 2, (box[:, 2] + box[:, 3]) // 2
        quarters = [np.stack([a, b, c2, d], axis=1) for a, b in ((box[:, 0], mx), (mx, box[:, 1])) for c2, d in ((box[:, 2], my), (my, box[:, 3]))]
        owner, box = np.tile(owner, 4), np.concatenate(quarters) if len(owner) else box
        level += 1


def bnb_nodes(coefs: DataFrame, poly: PolySpec, bound: float, by: tuple[str, ...] = ()) -> DataFrame:
    """Every node visited: ``[by...], t, gx, gy, level, state`` and its rectangle in data units."""
    edge = poly.macro

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            t, gx, gy = (batch.column(c).to_numpy() for c in ("t", "gx", "gy"))
            coef = batch.column("coef").flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(batch.num_rows, -1)
            for level, state, own, box in search(coef, poly, bound):
                x0, y0 = gx[own].astype(np.int64) * edge, gy[own].astype(np.int64) * edge
                cols = [t[own], gx[own], gy[own], np.full(len(own), level, np.int32)]
                groups = [batch.column(b).take(pa.array(own)) for b in by]
                yield pa.RecordBatch.from_arrays([*groups, *(pa.array(c.astype(np.int32)) for c in cols), pa.array([state] * len(own)), pa.array(x0 + box[:, 0]), pa.array(x0 + box[:, 1]), pa.array(y0 + box[:, 2]), pa.array(y0 + box[:, 3])], [*by, "t", "gx", "gy", "level", "state", "x_lo", "x_hi", "y_lo", "y_hi"])

    groups = "".join(f"`{b}` {coefs.schema[b].dataType.simpleString()}, " for b in by)
    return coefs.select(*by, "t", "gx", "gy", F.col("coef").cast("array<double>").alias("coef")).mapInArrow(run, groups + _NODES)


def approx_regions(coefs: DataFrame, poly: PolySpec, bound: float, by: tuple[str, ...] = ()) -> DataFrame:
    """Dense rectangles of the model: accepted nodes and leaves whose centre is dense. A bound of 0 also takes macro cells without a row (the zero polynomial)."""
    got = bnb_nodes(coefs, poly, bound, by).where("state in ('accept', 'dense')").select(*by, "t", "x_lo", "x_hi", "y_lo", "y_hi")
    if bound > 0:
        return got
    edge = poly.macro
    keys = [*by, "t"]
    every = coefs.select(*keys).distinct().select(*keys, F.explode(F.sequence(F.lit(0), F.lit(poly.g - 1))).alias("gx")).select("*", F.explode(F.sequence(F.lit(0), F.lit(poly.g - 1))).alias("gy"))
    rest = every.join(coefs.select(*keys, "gx", "gy"), [*keys, "gx", "gy"], "left_anti")
    lo = [F.col(c).cast("long") * edge for c in ("gx", "gy")]
    return got.unionByName(rest.select(*keys, lo[0].alias("x_lo"), (lo[0] + edge).alias("x_hi"), lo[1].alias("y_lo"), (lo[1] + edge).alias("y_hi")))


def bb_profile(coefs: DataFrame, poly: PolySpec, bound: float) -> DataFrame:
    """Nodes visited per level and state: how well the bounds prune."""
    return bnb_nodes(coefs, poly, bound).groupBy("level", "state").agg(F.count(F.lit(1)).alias("nodes"))


def contours(coefs: DataFrame, poly: PolySpec, levels: list[float]) -> DataFrame:
    """Contour lines of the model: ``t, gx, gy, level, x1, y1, x2, y2``, one segment per crossing of a leaf's corners, cut by linear interpolation.

    Where two opposite corners are high (a saddle), the mean decides which pair is joined.
    """
    edge, cuts = poly.macro, np.array(poly.offsets())
    z = 2.0 * cuts / edge - 1.0
    basis = np.cos(np.arange(poly.k + 1)[:, None] * np.arccos(np.clip(z, -1, 1))[None])
    terms = poly.terms

    def segments(v: np.ndarray, level: float) -> np.ndarray:
        """Rows x1, y1, x2, y2 in macro units; v[y, x] at the corners."""
        out = []
        corner = [v[:-1, :-1], v[:-1, 1:], v[1:, 1:], v[1:, :-1]]  # counter-clockwise from the lower left
        up = sum((c >= level).astype(int) << n for n, c in enumerate(corner))
        x = [cuts[:-1], cuts[1:], cuts[1:], cuts[:-1]]
        y = [cuts[:-1], cuts[:-1], cuts[1:], cuts[1:]]
        middle = sum(corner) / 4 >= level
        sides = {1: [(3, 0)], 2: [(0, 1)], 3: [(3, 1)], 4: [(1, 2)], 6: [(0, 2)], 7: [(3, 2)], 8: [(2, 3)], 9: [(2, 0)], 11: [(2, 1)], 12: [(1, 3)], 13: [(1, 0)], 14: [(0, 3)]}
        for case in range(1, 15):
            for where, pairs in [((up == case), sides[case])] if case in sides else [((up == case) & middle, [(3, 2), (1, 0)] if case == 5 else [(0, 3), (2, 1)]), ((up == case) & ~middle, [(3, 0), (1, 2)] if case == 5 else [(0, 1), (2, 3)])]:
                r, c = np.nonzero(where)
                if not len(r):
                    continue
                for a, b in pairs:
                    ends = []
                    for s in (a, b):
                        n = (s + 1) % 4
                        p, q = corner[s][r, c], corner[n][r, c]
                        f = (level - p) / np.where(q == p, 1, q - p)
                        ends += [x[s][c] + f * (x[n][c] - x[s][c]), y[s][r] + f * (y[n][r] - y[s][r])]
                    out.append(np.stack(ends, axis=1))
        return np.concatenate(out) if out else np.zeros((0, 4))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                full = np.zeros((poly.k + 1, poly.k + 1))
                for (i, j), a in zip(terms, row["coef"]):
                    full[i, j] = a
                v = basis.T @ full.T @ basis  # [y, x]
                for level in levels:
                    s = segments(v, level)
                    if len(s):
                        s = s + np.array([row["gx"], row["gy"], row["gx"], row["gy"]]) * edge
                        n = len(s)
                        yield pa.RecordBatch.from_arrays([pa.array([row[c]] * n, pa.int32()) for c in ("t", "gx", "gy")] + [pa.array([level] * n, pa.float64())] + [pa.array(s[:, i]) for i in range(4)], ["t", "gx", "gy", "level", "x1", "y1", "x2", "y2"])

    return coefs.select("t", "gx", "gy", F.col("coef").cast("array<double>").alias("coef")).mapInArrow(run, "t int, gx int, gy int, level double, x1 double, y1 double, x2 double, y2 double")


def approx_regions_folded(coefs: DataFrame, poly: PolySpec, bound: float) -> DataFrame:
    """``approx_regions`` without Python: one lazy chain of a fixed number of levels, each of which turns a rectangle into itself, nothing, or its quarters.

    Bounds are folded over arrays. As expressions per term they would be copied into every later level by the optimiser, which doesn't end well.
    """
    k, edge, n = poly.k, float(poly.macro), len(poly.terms)
    depth = len(poly.offsets()).bit_length() - 1
    ti, tj = (F.array(*(F.lit(p[s]) for p in poly.terms)) for s in (0, 1))
    rect = ["x_lo", "x_hi", "y_lo", "y_hi"]
    zero, full = F.lit(0).cast("long"), F.lit(poly.macro).cast("long")
    nodes = coefs.select("t", "gx", "gy", F.col("coef").cast("array<double>").alias("coef"), zero.alias("x_lo"), full.alias("x_hi"), zero.alias("y_lo"), full.alias("y_hi"), F.lit(False).alias("dense"))
    keep = ["t", "gx", "gy", "coef"]

    def angles(z: str) -> list:
        return [F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), 2.0 * F.col(f"{z}_{s}") / edge - 1.0))).alias(f"{z}{s}") for s in ("lo", "hi")]

    def ends(z: str, low: bool) -> str:
        a, b = f"i * {z}hi / pi()", f"i * {z}lo / pi()"  # from the upper end's angle to the lower end's
        odd = f"floor(({b} - 1) / 2) >= ceil(({a} - 1) / 2)" if low else f"floor({b} / 2) >= ceil({a} / 2)"
        return f"transform(sequence(0, {k}), i -> case when i = 0 then 1D when {odd} then {'-1D' if low else '1D'} else {'least' if low else 'greatest'}(cos(i * {z}lo), cos(i * {z}hi)) end)"

    def folded(name: str) -> str:
        four = ", ".join(f"coef[m] * {u}[ti[m]] * {v}[tj[m]]" for u in ("xl", "xh") for v in ("yl", "yh"))
        return f"aggregate(sequence(0, {n - 1}), 0D, (s, m) -> s + {name}({four}))"

    for _ in range(depth + 1):
        a = nodes.select(*keep, *rect, "dense", *angles("x"), *angles("y"))
        b = a.select(*keep, *rect, "dense", *(F.expr(ends(z, low)).alias(f"{z}{c}") for z in "xy" for c, low in (("l", True), ("h", False))), ti.alias("ti"), tj.alias("tj"))
        small = F.greatest(F.col("x_hi") - F.col("x_lo"), F.col("y_hi") - F.col("y_lo")) <= poly.leaf
        c = b.select(*keep, *rect, "dense", F.expr(folded("least")).alias("lo"), F.expr(folded("greatest")).alias("hi"), small.alias("small"))
        mid = {z: F.expr(f"({z}_lo + {z}_hi) div 2") for z in "xy"}
        own = F.struct(*rect, F.lit(True).alias("dense"))
        leaf = F.struct(*rect, F.lit(False).alias("dense"))
        quarters = [F.struct(x1.alias("x_lo"), x2.alias("x_hi"), y1.alias("y_lo"), y2.alias("y_hi"), F.lit(False).alias("dense")) for x1, x2 in ((F.col("x_lo"), mid["x"]), (mid["x"], F.col("x_hi"))) for y1, y2 in ((F.col("y_lo"), mid["y"]), (mid["y"], F.col("y_hi")))]
        step = F.when(F.col("dense") | (F.col("lo") >= bound), F.array(own)).when(F.col("hi") < bound, F.filter(F.array(own), lambda x: ~x["dense"])).when(F.col("small"), F.array(leaf)).otherwise(F.array(*quarters))
        nodes = c.select(*keep, F.inline(step))
    # leaves that no bound decides: the model at their centres
    for z in "xy":
        nodes = nodes.withColumn(f"{z}c", F.acos((F.col(f"{z}_lo") + F.col(f"{z}_hi")) / edge - 1.0))
    at = f"aggregate(sequence(0, {n - 1}), 0D, (s, m) -> s + coef[m] * cos(ti[m] * xc) * cos(tj[m] * yc))"
    nodes = nodes.withColumns({"ti": ti, "tj": tj}).where(F.col("dense") | (F.expr(at) >= bound))
    x0, y0 = F.col("gx").cast("long") * poly.macro, F.col("gy").cast("long") * poly.macro
    return nodes.select("t", "gx", "gy", (x0 + F.col("x_lo")).alias("x_lo"), (x0 + F.col("x_hi")).alias("x_hi"), (y0 + F.col("y_lo")).alias("y_lo"), (y0 + F.col("y_hi")).alias("y_hi"))
