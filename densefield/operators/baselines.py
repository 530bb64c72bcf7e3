"""Baselines: dense cells, non-overlapping dense squares, and the filter step taken as the answer."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import Domain, GridSpec
from ..functions.scalar import floor_div
from .cuts import cut
from .histogram import build_histogram
from .motion import positions_at
from .rangejoin import point_density
from .regions import accepted_rects

_MOST_ANCHORS = 4_000_000
_ORDERS = {"scan_xy": ["ax", "ay"], "scan_yx": ["ay", "ax"], "densest": ["-n", "ax", "ay"]}


def dense_cells(objs: DataFrame, edge: int, least: int, t: int = 0, closed: str = "left", dom: Domain = Domain()) -> DataFrame:
    """``ci, cj, n`` of fixed cells that hold enough objects; ``closed`` says which edges (left and bottom, or right and top) belong to a cell."""
    if closed == "left":
        return build_histogram(objs, GridSpec(dom.edge // edge, dom), t).where(F.col("n") >= least).select("ci", "cj", "n")
    at = positions_at(objs, t, dom).select(floor_div(F.col("y") - 1, edge).cast("int").alias("ci"), floor_div(F.col("x") - 1, edge).cast("int").alias("cj"))
    return at.groupBy("ci", "cj").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)


def square_anchors(objs: DataFrame, l: int, least: int, t: int = 0, step: int = 10_000, dom: Domain = Domain()) -> DataFrame:
    """``t, ax, ay, n``: lattice squares ``(ax, ax + l] x (ay, ay + l]`` that hold enough objects. Each object adds to the (l / step)² squares it lies in."""
    count = (dom.edge - l) // step + 1
    pos = positions_at(objs, t, dom)
    # a <= o - 1 and a >= o - l, in lattice steps
    span = lambda z: F.sequence(F.greatest(F.lit(0).cast("long"), -floor_div(F.lit(l) - F.col(z), step)), F.least(F.lit(count - 1).cast("long"), floor_div(F.col(z) - 1, step)))
    some = lambda z: F.when(-floor_div(F.lit(l) - F.col(z), step) <= F.least(F.lit(count - 1).cast("long"), floor_div(F.col(z) - 1, step)), span(z)).otherwise(F.array().cast("array<bigint>"))
    rows = pos.where("x > 0 and y > 0").select("t", "x", "y", F.explode(some("x")).alias("i")).select("t", "y", "i", F.explode(some("y")).alias("j"))
    return rows.groupBy("t", "i", "j").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least).select("t", (F.col("i") * step).alias("ax"), (F.col("j") * step).alias("ay"), "n")


def dense_squares(anchors: DataFrame, l: int, strategy: str = "scan_xy") -> DataFrame:
    """Squares chosen one by one so that no two overlap: by x then y, by y then x, or densest first. The answer depends on the strategy.

    Anchors are at most the lattice, whatever the number of objects. Up to ``_MOST_ANCHORS`` of them, one task per tick chooses; beyond that ``dense_squares_rounds`` finds the
    same squares.
    """
    keys = _ORDERS[strategy]
    if anchors.limit(_MOST_ANCHORS + 1).count() > _MOST_ANCHORS:
        return dense_squares_rounds(anchors, l, strategy)

    def choose(pdf):
        taken: dict[tuple[int, int], list[tuple[int, int]]] = {}
        keep = []
        order = pdf.assign(**{"-n": -pdf["n"]}).sort_values(keys)
        for at, x, y in zip(order.index, order["ax"].tolist(), order["ay"].tolist()):
            i, j = x // l, y // l
            near = [p for a in (i - 1, i, i + 1) for b in (j - 1, j, j + 1) for p in taken.get((a, b), ())]
            if all(abs(x - px) >= l or abs(y - py) >= l for px, py in near):
                taken.setdefault((i, j), []).append((x, y))
                keep.append(at)
        return pdf.loc[keep]

    return anchors.groupBy("t").applyInPandas(choose, anchors.schema)


def dense_squares_rounds(anchors: DataFrame, l: int, strategy: str = "scan_xy") -> DataFrame:
    """``dense_squares`` by rounds over all tasks: a square that comes before all others it overlaps is chosen, what it overlaps goes, and so on until none is left.

    Squares meet by buckets of edge ``l``: a square looks in its own and the eight around it. Each round chooses at least the first square of each tick that is left.
    """
    order = F.struct(*((-F.col("n")).alias("n") if k == "-n" else F.col(k) for k in _ORDERS[strategy]))
    left = cut(anchors.withColumns({"bi": floor_div("ax", l), "bj": floor_div("ay", l), "rank": order}))
    chosen = None
    around = F.inline(F.array(*(F.struct(F.lit(a).alias("di"), F.lit(b).alias("dj")) for a in (-1, 0, 1) for b in (-1, 0, 1))))

    def overlapping(a: DataFrame, b: DataFrame, how: str, more: Column) -> DataFrame:
        sent = b.select("t", "ax", "ay", "rank", "bi", "bj", around).select("t", "ax", "ay", "rank", (F.col("bi") + F.col("di")).alias("bi"), (F.col("bj") + F.col("dj")).alias("bj"))
        near = (F.abs(F.col("a.ax") - F.col("b.ax")) < l) & (F.abs(F.col("a.ay") - F.col("b.ay")) < l)
        same = (F.col("a.t") == F.col("b.t")) & (F.col("a.bi") == F.col("b.bi")) & (F.col("a.bj") == F.col("b.bj"))
        return a.alias("a").join(sent.alias("b"), same & near & more, how)

    while not left.isEmpty():
        best = cut(overlapping(left, left, "left_anti", F.col("b.rank") < F.col("a.rank")))
        chosen = best if chosen is None else chosen.unionByName(best)
        left = cut(overlapping(left, best, "left_anti", F.lit(True)))
    return (left if chosen is None else chosen).select(*anchors.columns)


def hist_regions(cells: DataFrame, grid: GridSpec, mode: str = "optimistic", by: tuple[str, ...] = ()) -> DataFrame:
    """The filter step alone as rectangles: candidates all taken, or all dropped."""
    which = "status != 'reject'" if mode == "optimistic" else "status = 'accept'"
    return accepted_rects(cells.where(which), grid, by)


def centres_are_dense(objs: DataFrame, centres: DataFrame, l: int, t: int = 0, dom: Domain = Domain()) -> DataFrame:
    """Least count around the centres ``(t, px, py)`` of a baseline's answers: at least the threshold if every centre is dense."""
    return point_density(positions_at(objs, t, dom), centres, l).agg(F.min("n").alias("least"), F.count(F.lit(1)).alias("centres"))
