"""Chebyshev density model: coefficients of objects' squares per macro cell and tick, their sums, changes and merges, and evaluation.

Coefficients are kept as counts (the density times l²), so thresholds are ``rho * l²`` and numbers are of order one. Each macro cell is a plane of its own, [-1, 1]².
"""

from __future__ import annotations

from math import pi

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import GridSpec, Horizon, PolySpec
from ..functions.scalar import cheb_t
from .histogram import signed_trajectories
from .motion import positions_between
from .sweep import _reach


def axis_factors(z: str, k: int) -> list[Column]:
    """Factors of degree 0 to ``k`` on one axis, from the arc cosines ``{z}1`` (lower bound) and ``{z}2`` (upper bound) of the normalised interval."""
    a, b = F.col(f"{z}1"), F.col(f"{z}2")
    return [(a - b) if i == 0 else F.lit(2.0 / i) * (F.sin(F.lit(float(i)) * a) - F.sin(F.lit(float(i)) * b)) for i in range(k + 1)]


def overlaps(pos: DataFrame, poly: PolySpec, l: int, by: tuple[str, ...] = ()) -> DataFrame:
    """Each object in every macro cell its square meets, with the arc cosines of the clipped, normalised sides: ``[by...], t, gx, gy, x1, x2, y1, y2, w``."""
    half, edge = l // 2, poly.macro
    w = F.col("w") if "w" in pos.columns else F.lit(1)
    rows = pos.select(*by, "t", "x", "y", w.alias("w"), F.explode(_reach("x", half, edge, poly.g)).alias("gx")).select("*", F.explode(_reach("y", half, edge, poly.g)).alias("gy"))
    out = {}
    for z, g in (("x", "gx"), ("y", "gy")):
        for n, side in ((1, F.greatest(F.col(z) - half, F.col(g) * edge)), (2, F.least(F.col(z) + half, (F.col(g) + 1) * edge))):
            out[f"{z}{n}"] = F.acos(F.lit(2.0) * (side - F.col(g) * edge) / F.lit(float(edge)) - F.lit(1.0))
    return rows.select(*by, "t", F.col("gx").cast("int").alias("gx"), F.col("gy").cast("int").alias("gy"), *(v.alias(c) for c, v in out.items()), "w")


def delta_terms(over: DataFrame, poly: PolySpec, by: tuple[str, ...] = ()) -> DataFrame:
    """Axis factors ``fx0.., fy0..`` of each overlap, the x side with the sign and the constant in it."""
    fx = [(F.col("w") * f / F.lit(pi * pi)).alias(f"fx{i}") for i, f in enumerate(axis_factors("x", poly.k))]
    fy = [f.alias(f"fy{j}") for j, f in enumerate(axis_factors("y", poly.k))]
    return over.select(*by, "t", "gx", "gy", *fx, *fy)


def _summed(pos: DataFrame, poly: PolySpec, l: int, by: tuple[str, ...], exact: bool = False) -> DataFrame:
    terms = delta_terms(overlaps(pos, poly, l, by), poly, by)
    product = lambda i, j: (F.col(f"fx{i}") * F.col(f"fy{j}")).cast("decimal(28,12)") if exact else F.col(f"fx{i}") * F.col(f"fy{j}")
    sums = [F.sum(product(i, j)).alias(f"a_{i}_{j}") for i, j in poly.terms]
    return terms.groupBy(*by, "t", "gx", "gy").agg(*sums).select(*by, "t", "gx", "gy", F.array(*(f"a_{i}_{j}" for i, j in poly.terms)).alias("coef"))


def build_coefs(objs: DataFrame, poly: PolySpec, l: int, t1: int = 0, t2: int | None = None, by: tuple[str, ...] = (), exact: bool = False, outside: str = "drop") -> DataFrame:
    """``[by...], t, gx, gy, coef`` (array in the order of ``poly.terms``); macro cells that no square meets are the zero polynomial and have no row.

    Sums are linear, so tasks add up their own objects first and at most g² rows per task and tick are shuffled. ``exact`` adds in DECIMAL: any order gives the same
    digits, and a deletion undoes its insertion to exactly 0.
    """
    return _summed(positions_between(objs, t1, t2, poly.domain, by, outside, l // 2), poly, l, by, exact)


def coef_deltas(updates: DataFrame, poly: PolySpec, l: int, horizon: Horizon = Horizon(), exact: bool = False) -> DataFrame:
    """Coefficients that insertions add and deletions take away, per tick and macro cell."""
    return _summed(signed_trajectories(updates, GridSpec(1, poly.domain), horizon), poly, l, (), exact)


def merge_coefs(state: DataFrame, deltas: DataFrame, now: int) -> DataFrame:
    """Coefficient-wise sums from tick ``now`` on."""
    both = state.select("t", "gx", "gy", "coef").unionByName(deltas.select("t", "gx", "gy", "coef")).where(F.col("t") >= now)
    wide = both.select("t", "gx", "gy", F.posexplode("coef").alias("term", "a")).groupBy("t", "gx", "gy", "term").agg(F.sum("a").alias("a"))
    return wide.groupBy("t", "gx", "gy").agg(F.transform(F.array_sort(F.collect_list(F.struct("term", "a"))), lambda s: s["a"]).alias("coef"))


def term_rows(coefs: DataFrame, poly: PolySpec, by: tuple[str, ...] = ()) -> DataFrame:
    """One row per coefficient: ``[by...], t, gx, gy, i, j, a``."""
    pairs = F.array(*(F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i, j in poly.terms))
    return coefs.select(*by, "t", "gx", "gy", F.explode(F.arrays_zip(pairs.alias("ij"), F.col("coef").alias("a"))).alias("e")).select(*by, "t", "gx", "gy", F.col("e.ij.i").alias("i"), F.col("e.ij.j").alias("j"), F.col("e.a").alias("a"))


def value(poly: PolySpec, x: str = "zx", y: str = "zy", coef: str = "coef", how: str = "recurrence") -> Column:
    """The model at a normalised point."""
    tx = [cheb_t(i, F.col(x), how) for i in range(poly.k + 1)]
    ty = [cheb_t(j, F.col(y), how) for j in range(poly.k + 1)]
    out = None
    for n, (i, j) in enumerate(poly.terms):
        term = F.col(coef)[n] * tx[i] * ty[j]
        out = term if out is None else out + term
    return out


def cheb_density(coefs: DataFrame, points: DataFrame, poly: PolySpec) -> DataFrame:
    """``points(x, y, ...)`` in data units -> the same with ``t`` and ``d``, the modelled count in the point's square; 0 where no square reaches the macro cell."""
    edge = poly.macro
    p = points.withColumns({"gx": F.floor(F.col("x") / edge).cast("int"), "gy": F.floor(F.col("y") / edge).cast("int")})
    p = p.withColumns({"zx": 2.0 * (F.col("x") - F.col("gx") * edge) / float(edge) - 1.0, "zy": 2.0 * (F.col("y") - F.col("gy") * edge) / float(edge) - 1.0})
    return p.join(coefs, ["gx", "gy"], "left").withColumn("d", F.coalesce(value(poly), F.lit(0.0))).select(*points.columns, "t", "gx", "gy", "d")


def lattice(spark, n: int, edge: int) -> DataFrame:
    """Centres of an ``n`` x ``n`` grid over a plane: ``ri, rj, x, y``."""
    rows = spark.range(n * n).select(F.expr(f"cast(id div {n} as int)").alias("ri"), F.expr(f"cast(id % {n} as int)").alias("rj"))
    return rows.select("ri", "rj", ((F.col("rj") + 0.5) * (edge / n)).alias("x"), ((F.col("ri") + 0.5) * (edge / n)).alias("y"))


def density_surface(coefs: DataFrame, poly: PolySpec, n: int = 100) -> DataFrame:
    """The model at the centres of an ``n`` x ``n`` grid, for maps."""
    return cheb_density(coefs, lattice(coefs.sparkSession, n, poly.domain.edge), poly)


def grid_regions(coefs: DataFrame, poly: PolySpec, bound: float) -> DataFrame:
    """Plain evaluation: cells of the ``md`` x ``md`` grid whose centre's model reaches ``bound`` (a count): ``t, ri, rj, d``."""
    return cheb_density(coefs, lattice(coefs.sparkSession, poly.md, poly.domain.edge), poly).where(F.col("d") >= bound).select("t", "ri", "rj", "d")


def interval_bounds(i: int, z1: Column, z2: Column) -> tuple[Column, Column]:
    """Least and greatest value of the degree-``i`` polynomial on ``[z1, z2]``: -1 or 1 where an odd or even multiple of pi lies in the interval of ``i * acos``, else an end's value."""
    if i == 0:
        return F.lit(1.0), F.lit(1.0)
    # from the upper end's angle to the lower end's, in multiples of pi
    a, b = F.lit(float(i)) * F.acos(z2) / F.lit(pi), F.lit(float(i)) * F.acos(z1) / F.lit(pi)
    ends = [F.cos(F.lit(float(i)) * F.acos(z)) for z in (z1, z2)]
    odd = F.floor((b - 1) / 2) >= F.ceil((a - 1) / 2)
    even = F.floor(b / 2) >= F.ceil(a / 2)
    return F.when(odd, -1.0).otherwise(F.least(*ends)), F.when(even, 1.0).otherwise(F.greatest(*ends))


def poly_bounds(coefs: DataFrame, poly: PolySpec, box: tuple[float, float, float, float] = (-1.0, 1.0, -1.0, 1.0)) -> DataFrame:
    """``lo, hi`` of each polynomial on a normalised rectangle (x1, x2, y1, y2): per term the least and greatest product of bounds, added up."""
    bx = [interval_bounds(i, F.lit(box[0]), F.lit(box[1])) for i in range(poly.k + 1)]
    by = [interval_bounds(j, F.lit(box[2]), F.lit(box[3])) for j in range(poly.k + 1)]
    lo = hi = F.lit(0.0)
    for n, (i, j) in enumerate(poly.terms):
        four = [F.col("coef")[n] * u * v for u in bx[i] for v in by[j]]
        lo, hi = lo + F.least(*four), hi + F.greatest(*four)
    return coefs.withColumns({"lo": lo, "hi": hi})


def cheb_fit(f, k: int, nodes: int = 64) -> np.ndarray:
    """Coefficients of any function on [-1, 1]², by Gauss-Chebyshev quadrature; entries past total degree ``k`` are 0."""
    theta = (np.arange(nodes) + 0.5) * np.pi / nodes
    x = np.cos(theta)
    basis = np.cos(np.arange(k + 1)[:, None] * theta[None])
    a = basis @ f(x[:, None], x[None, :]) @ basis.T / nodes**2
    scale = np.where(np.arange(k + 1) == 0, 1.0, 2.0)
    a *= scale[:, None] * scale[None]
    return np.where(np.add.outer(np.arange(k + 1), np.arange(k + 1)) <= k, a, 0.0)
