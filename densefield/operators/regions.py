"""Algebra of disjoint half-open rectangles: joining, union, overlap, clipping, connection, membership, statistics."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..config import GridSpec
from ..functions.scalar import floor_div, rect_area
from .coverage import both_area, dense_pieces
from .cuts import cut

RECT = ("x_lo", "x_hi", "y_lo", "y_hi")


def join_along(df: DataFrame, keys: list[str], axis: str) -> DataFrame:
    """Touching rectangles of equal sides across ``axis`` joined along it, within ``keys``."""
    lo, hi = f"{axis}_lo", f"{axis}_hi"
    other = [c for c in RECT if c not in (lo, hi)]
    w = Window.partitionBy(*keys, *other).orderBy(lo)
    new = F.when(F.lag(hi).over(w) == F.col(lo), 0).otherwise(1)
    runs = df.withColumn("_new", new).withColumn("_run", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return runs.groupBy(*keys, *other, "_run").agg(F.min(lo).alias(lo), F.max(hi).alias(hi)).select(*keys, *RECT)


def coalesce_rects(df: DataFrame, keys: tuple[str, ...] = ("t",)) -> DataFrame:
    """Touching rectangles of equal width joined along y, then those of equal height along x, within ``keys``."""
    return join_along(join_along(df, list(keys), "y"), list(keys), "x")


def accepted_rects(cells: DataFrame, grid: GridSpec, by: tuple[str, ...] = ()) -> DataFrame:
    """Cells as rectangles: ``[by...], t, ci, cj, x_lo, x_hi, y_lo, y_hi``."""
    c = {z: F.col(k).cast("long") * grid.cell for z, k in (("x", "cj"), ("y", "ci"))}
    return cells.select(*by, "t", "ci", "cj", c["x"].alias("x_lo"), (c["x"] + grid.cell).alias("x_hi"), c["y"].alias("y_lo"), (c["y"] + grid.cell).alias("y_hi"))


def bucketed(rects: DataFrame, edge: int) -> DataFrame:
    """Rectangles cut at a grid of this edge: other columns, ``bi, bj`` and the clipped sides. Pieces stay disjoint if the rectangles are."""
    span = lambda z: F.sequence(floor_div(f"{z}_lo", edge), floor_div(F.col(f"{z}_hi") - 1, edge))
    rows = rects.where("x_lo < x_hi and y_lo < y_hi").select("*", F.explode(span("y")).alias("bi")).select("*", F.explode(span("x")).alias("bj"))
    clip = {}
    for z, b in (("x", "bj"), ("y", "bi")):
        clip |= {f"{z}_lo": F.greatest(F.col(f"{z}_lo"), F.col(b) * edge), f"{z}_hi": F.least(F.col(f"{z}_hi"), (F.col(b) + 1) * edge)}
    return rows.withColumns(clip)


def union_regions(rects: DataFrame, edge: int, keys: tuple[str, ...] = (), least: int = 1) -> DataFrame:
    """Disjoint rectangles covering what at least ``least`` of the given (possibly overlapping) ones cover, per bucket of this edge: ``[keys...], bi, bj, x_lo...``."""
    cut = bucketed(rects, edge).select(*keys, "bi", "bj", *RECT)
    names = [*keys, "bi", "bj"]

    def bucket(table: pa.Table) -> pa.Table:
        i, j = (table.column(c)[0].as_py() for c in ("bi", "bj"))
        cols = [table.column(c).to_numpy() for c in RECT]
        got = dense_pieces(*cols, np.ones(len(table), np.int64), (j * edge, (j + 1) * edge, i * edge, (i + 1) * edge), least)
        first = [pa.array([table.column(k)[0].as_py()] * len(got[0]), table.schema.field(k).type) for k in names]
        return pa.Table.from_arrays([*first, *(pa.array(g.astype(np.int64)) for g in got)], [*names, *RECT])

    return cut.groupBy(*names).applyInArrow(bucket, cut.schema)


def region_measures(truth: DataFrame, answer: DataFrame, edge: int, keys: tuple[str, ...] = ("t",)) -> DataFrame:
    """``[keys...], area_truth, area_answer, area_both`` of two sets of rectangles. Buckets are measured one by one on compressed coordinates; areas are whole numbers."""
    side = [bucketed(d, edge).select(*keys, "bi", "bj", *RECT, F.lit(s).alias("side")) for s, d in enumerate((truth, answer))]
    both = side[0].unionByName(side[1])
    names = [*keys, "bi", "bj"]

    def bucket(table: pa.Table) -> pa.Table:
        which = table.column("side").to_numpy()
        cols = [table.column(c).to_numpy() for c in RECT]
        got = both_area([tuple(c[which == s] for c in cols) for s in (0, 1)])
        first = [table.column(k).slice(0, 1) for k in keys]
        return pa.Table.from_arrays([*first, *(pa.array([g], pa.int64()) for g in got)], [*keys, "a", "b", "c"])

    schema = ", ".join([f"`{k}` {both.schema[k].dataType.simpleString()}" for k in keys] + ["a long, b long, c long"])
    rows = both.groupBy(*names).applyInArrow(bucket, schema)
    return rows.groupBy(*keys).agg(F.sum("a").alias("area_truth"), F.sum("b").alias("area_answer"), F.sum("c").alias("area_both"))


def difference(a: DataFrame, b: DataFrame, edge: int, keys: tuple[str, ...] = ("t",)) -> DataFrame:
    """What ``a`` covers and ``b`` doesn't, as disjoint rectangles in buckets: ``a`` counts once, ``b`` takes two away."""
    cut = bucketed(a, edge).select(*keys, "bi", "bj", *RECT, F.lit(1).cast("long").alias("w")).unionByName(bucketed(b, edge).select(*keys, "bi", "bj", *RECT, F.lit(-2).cast("long").alias("w")))
    names = [*keys, "bi", "bj"]

    def bucket(table: pa.Table) -> pa.Table:
        i, j = (table.column(c)[0].as_py() for c in ("bi", "bj"))
        got = dense_pieces(*(table.column(c).to_numpy() for c in (*RECT, "w")), (j * edge, (j + 1) * edge, i * edge, (i + 1) * edge), 1)
        first = [pa.array([table.column(k)[0].as_py()] * len(got[0]), table.schema.field(k).type) for k in names]
        return pa.Table.from_arrays([*first, *(pa.array(g.astype(np.int64)) for g in got)], [*names, *RECT])

    return cut.groupBy(*names).applyInArrow(bucket, cut.drop("w").schema)


def intersection(a: DataFrame, b: DataFrame, edge: int, keys: tuple[str, ...] = ("t",)) -> DataFrame:
    """What both sets of disjoint rectangles cover."""
    return union_regions(a.select(*keys, *RECT).unionByName(b.select(*keys, *RECT)), edge, keys, least=2)


def clip(rects: DataFrame, x_lo: int, x_hi: int, y_lo: int, y_hi: int) -> DataFrame:
    out = rects.withColumns({"x_lo": F.greatest("x_lo", F.lit(x_lo)), "x_hi": F.least("x_hi", F.lit(x_hi)), "y_lo": F.greatest("y_lo", F.lit(y_lo)), "y_hi": F.least("y_hi", F.lit(y_hi))})
    return out.where("x_lo < x_hi and y_lo < y_hi")


def region_stats(rects: DataFrame, area: int, keys: tuple[str, ...] = ("t",)) -> DataFrame:
    """Rectangles, covered area and its share of the plane."""
    return rects.groupBy(*keys).agg(F.count(F.lit(1)).alias("rects"), F.sum(rect_area()).alias("area")).withColumn("share", F.col("area") / F.lit(float(area)))


def connected_regions(cells: DataFrame, rounds: int = 64) -> DataFrame:
    """``t, ci, cj, region``: cells that touch by a side get one region id, the least cell number among them.

    A round spreads labels to neighbours, hands the least one seen by a label to all its cells, and gives each cell the label of the cell its label names, so reach
    doubles: bars, combs and spirals over 250 x 250 cells need 14 rounds at most. ``rounds`` only guards against an endless loop and raises when it is passed.
    Lineage is cut each round by a reliable checkpoint (the session's folder, or one set here only where there is none).
    """
    number = F.col("ci").cast("long") * 1_000_000 + F.col("cj")
    own = cells.select("t", "ci", "cj", number.alias("region"))
    last = None
    for _ in range(rounds):
        moves = F.explode(F.array(*(F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a, b in ((0, 0), (0, 1), (1, 0), (0, -1), (-1, 0)))))
        sent = own.select("t", "ci", "cj", "region", moves.alias("m")).select("t", (F.col("ci") + F.col("m.a")).alias("ci"), (F.col("cj") + F.col("m.b")).alias("cj"), "region")
        near = sent.groupBy("t", "ci", "cj").agg(F.min("region").alias("near"))
        step = own.join(near, ["t", "ci", "cj"]).select("t", "ci", "cj", F.col("region").alias("old"), F.least("region", "near").alias("region"))
        # what one cell of a label has seen is good for all of them
        hook = step.groupBy("t", "old").agg(F.min("region").alias("hook"))
        step = step.join(hook, ["t", "old"]).select("t", "ci", "cj", F.least("region", "hook").alias("region"))
        # a label is the number of a cell of the same region, whose own label is no greater
        named = step.select("t", number.alias("region"), F.col("region").alias("jump"))
        own = cut(step.join(named, ["t", "region"]).select("t", "ci", "cj", F.col("jump").alias("region")))
        mark = own.agg(F.sum("region")).first()[0]
        if mark == last:
            return own
        last = mark
    raise RuntimeError("connected_regions: no fixed point within the given rounds")


def objects_in_regions(pos: DataFrame, rects: DataFrame, edge: int, inside: bool = True, keys: tuple[str, ...] = ("t",)) -> DataFrame:
    """Objects of ``pos(oid, t, x, y)`` inside the rectangles, or in none: a semi or anti join on buckets, with the exact test besides."""
    cut = bucketed(rects.select(*keys, *RECT), edge)
    b = pos.withColumns({"bi": floor_div("y", edge), "bj": floor_div("x", edge)})
    cond = (F.col("p.bi") == F.col("r.bi")) & (F.col("p.bj") == F.col("r.bj")) & (F.col("p.x") >= F.col("r.x_lo")) & (F.col("p.x") < F.col("r.x_hi")) & (F.col("p.y") >= F.col("r.y_lo")) & (F.col("p.y") < F.col("r.y_hi"))
    for k in keys:
        cond = cond & (F.col(f"p.{k}") == F.col(f"r.{k}"))
    return b.alias("p").join(cut.alias("r"), cond, "left_semi" if inside else "left_anti").select(*pos.columns)


def entering_leaving(before: DataFrame, rects_before: DataFrame, after: DataFrame, rects_after: DataFrame, edge: int) -> DataFrame:
    """``oid, change``: objects that are inside the regions at one tick only, ``entering`` or ``leaving``; an object that is in the domain at one tick only counts as well."""
    a, b = (objects_in_regions(p, r, edge).select("oid").distinct() for p, r in ((before, rects_before), (after, rects_after)))
    gone = a.join(b, "oid", "left_anti").withColumn("change", F.lit("leaving"))
    return gone.unionByName(b.join(a, "oid", "left_anti").withColumn("change", F.lit("entering")))
