"""Scalar column functions; all of them are built-in expressions, so they stay inside generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _c(x: Column | str | int) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(x)


def floor_div(a: Column | str, b: int) -> Column:
    """Whole quotient rounded down, also below 0 (``div`` rounds towards 0)."""
    a = _c(a)
    return F.call_function("div", a - F.pmod(a, F.lit(b)), F.lit(b))


def cell_of(x: Column | str, edge: int) -> Column:
    """Index of the half-open cell of this edge."""
    return floor_div(x, edge).cast("int")


def tick_of(ts: Column | str, start: str, seconds: int) -> Column:
    """Whole ticks since ``start`` (UTC)."""
    return F.floor((F.unix_micros(_c(ts).cast("timestamp")) - F.unix_micros(F.lit(start).cast("timestamp"))) / F.lit(seconds * 1_000_000)).cast("int")


def morton(x: Column | str, y: Column | str, bits: int = 16) -> Column:
    """Interleaved bits of two non-negative indexes, x in the even places: near cells get near keys."""
    x, y = _c(x).cast("long"), _c(y).cast("long")
    out = F.lit(0).cast("long")
    for b in range(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(x, b).bitwiseAND(F.lit(1)), 2 * b)).bitwiseOR(F.shiftleft(F.shiftright(y, b).bitwiseAND(F.lit(1)), 2 * b + 1))
    return out


def rect_area(prefix: str = "") -> Column:
    return (F.col(f"{prefix}x_hi") - F.col(f"{prefix}x_lo")) * (F.col(f"{prefix}y_hi") - F.col(f"{prefix}y_lo"))


def rect_overlap(a: str, b: str) -> Column:
    """Area two rectangles share, given the aliases of their rows."""
    side = [F.greatest(F.lit(0).cast("long"), F.least(F.col(f"{a}.{d}_hi"), F.col(f"{b}.{d}_hi")) - F.greatest(F.col(f"{a}.{d}_lo"), F.col(f"{b}.{d}_lo"))) for d in "xy"]
    return side[0] * side[1]


def rect_wkt() -> Column:
    c = [F.col(x) for x in ("x_lo", "y_lo", "x_hi", "y_hi")]
    return F.format_string("POLYGON((%d %d,%d %d,%d %d,%d %d,%d %d))", c[0], c[1], c[2], c[1], c[2], c[3], c[0], c[3], c[0], c[1])


def speed(vx: Column | str, vy: Column | str) -> Column:
    vx, vy = _c(vx).cast("double"), _c(vy).cast("double")
    return F.sqrt(vx * vx + vy * vy)


def heading_octant(vx: Column | str, vy: Column | str) -> Column:
    """Eighth of the compass, 0 from east to north-east, counter-clockwise; whole-number comparisons only, so it is exact."""
    vx, vy = _c(vx), _c(vy)
    return (
        F.when((vy >= 0) & (vx > vy), 0).when((vx > 0) & (vy >= vx), 1).when((vx <= 0) & (vy > -vx), 2).when((vy > 0) & (-vx >= vy), 3)
        .when((vy <= 0) & (vx < vy), 4).when((vx < 0) & (vy <= vx), 5).when((vx >= 0) & (-vy > vx), 6).otherwise(7)
    )


def cheb_t(k: int, x: Column, how: str = "recurrence") -> Column:
    """Chebyshev polynomial of degree ``k``: by its recurrence, or as a cosine."""
    if how == "cosine":
        return F.cos(F.lit(float(k)) * F.acos(x))
    if k == 0:
        return F.lit(1.0)
    a, b = F.lit(1.0), x
    for _ in range(k - 1):
        a, b = b, F.lit(2.0) * x * b - a
    return b
