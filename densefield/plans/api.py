"""Facade: dense regions at a tick or over an interval, by any method; definitions compared; a query explained."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import GridSpec, Horizon, PolySpec, abs_rho, min_count
from ..functions.scalar import cell_of
from ..operators import baselines, bnb, cheb, filtering, regions, sweep
from ..operators.cuts import cut
from ..operators.motion import in_domain, positions_at, positions_between
from ..operators.packs import kept_positions
from ..operators.regions import RECT


def threshold(objs: DataFrame, l: int, grid: GridSpec, rho: float | Fraction | None = None, rel_rho: float | None = None, n: int | None = None) -> Fraction:
    """Threshold as a count, ``rho * l²``; a relative one needs the number of objects, which is counted if it isn't given."""
    if (rho is None) == (rel_rho is None):
        raise ValueError("give rho or rel_rho")
    if rho is None:
        rho = abs_rho(rel_rho, objs.count() if n is None else n, grid.domain)
    return Fraction(rho) * l * l


def counted(objs: DataFrame, grid: GridSpec, t: int, by: tuple[str, ...] = (), t2: int | None = None, outside: str = "drop", halo: int = 0, pos: DataFrame | None = None) -> tuple[DataFrame, int]:
    """Counters of ``t`` to ``t2``, and the number of objects, in one pass: objects outside are counted in a cell without numbers, which is then left out. ``pos``: kept positions, whose weights are objects."""
    inside = in_domain(F.col("x"), F.col("y"), grid.domain, outside, halo)
    objects = F.count(F.lit(1)) if pos is None else F.sum("w")
    if pos is None:
        pos = positions_between(objs.withColumn("w", F.lit(1)) if "w" not in objs.columns else objs, t, t2, grid.domain, by, "all")
    cell = {c: F.when(inside, cell_of(z, grid.cell)) for c, z in (("ci", "y"), ("cj", "x"))}
    rows = cut(pos.withColumns(cell).groupBy(*by, "t", "ci", "cj").agg(F.sum("w").cast("long").alias("n"), objects.alias("objects")))
    n = rows.where(F.col("t") == t).agg(F.sum("objects")).first()[0] or 0
    return rows.where("ci is not null").drop("objects"), n


def exact_regions(objs: DataFrame, least: int, l: int, qt: int = 0, grid: GridSpec = GridSpec(), by: tuple[str, ...] = (), impl: str = "arrow", use_filter: bool = True, hist: DataFrame | None = None, joined: bool = True, refined_only: bool = False, t2: int | None = None, outside: str = "drop", filter_levels: int = 1, hot: int = 32_768, pos: DataFrame | None = None) -> DataFrame:
    """Filter and refinement: ``[by...], t, x_lo, x_hi, y_lo, y_hi`` (``joined``: touching rectangles across cells joined too; else with ``ci, cj``).

    ``t2``: every tick of ``[qt, t2]`` in one plan. Without the filter every cell is swept, which gives the same answer; so does a filter of several levels, in finer cells.
    ``outside="halo"``: objects up to half a square outside the domain are seen from inside it. Cells that more than ``hot`` objects can reach are swept in parts, inside a
    task; only where so many do that a task can't hold them, parts go to tasks of their own, which cuts the same region in other rectangles. The filter's answer is found at once and kept in a checkpoint, the sweep's when it is asked for.
    ``pos``: kept positions of ``qt``, wherever they lie, which with ``hist`` stand for the objects.
    """
    grid.check(l)
    pos = positions_between(objs, qt, t2, grid.domain, by, outside, l // 2) if pos is None else pos.where(in_domain(F.col("x"), F.col("y"), grid.domain, outside, l // 2))
    keys = [*by, *sweep.CELL]
    if filter_levels > 1:
        if hist is not None:
            raise ValueError("kept counters are of one grid: they do for one level")
        levels = filtering.multilevel(objs, grid, l, qt, least, filter_levels, by=by, t2=t2, outside=outside)
        cells, grid = filtering.finest(levels.where("status != 'reject'"), grid, filter_levels)
        cells = cells.withColumn("n_exp", F.lit(0).cast("long"))
    else:
        cells = filtering.filter_step(objs, grid, l, qt, least, by=by, hist=hist, t2=t2, outside=outside).select(*keys, "status", "n_exp")
    if not use_filter:
        cells = cells.withColumn("status", F.lit("candidate"))
    cells = cut(cells.where("status != 'reject'"))  # at most the grid's cells of each tick and group
    cand = sweep.shared_tiles(cells, by).where("status = 'candidate'")
    ticks = 1 if t2 is None else t2 - qt + 1
    if impl == "arrow":
        most = max(hot, sweep.TASK_OBJECTS)
        many = cand.where(F.col("n_exp") > most).withColumn("parts", F.least(F.lit(64), F.ceil(F.col("n_exp") / F.lit(hot))).cast("long"))
        pieces = sweep.refine_shared(pos, cand.where(F.col("n_exp") <= most), grid, l, least, by, ticks, hot)
        if not many.isEmpty():
            split = sweep.refine_parts(sweep.fetch_for_cells(pos, many, grid, l, by, ticks), many, grid, least, by)
            pieces = pieces.unionByName(regions.coalesce_rects(split, tuple(keys)))
    else:
        pieces = sweep.refine_window(pos, cand, grid, l, least, by, ticks)
    if least <= 0 and not use_filter:
        pieces = regions.accepted_rects(cells, grid, by)  # cells without objects are dense as well
    if refined_only:
        return pieces.select(*keys, *RECT)
    both = pieces.select(*keys, *RECT).unionByName(regions.accepted_rects(cells.where("status = 'accept'"), grid, by).select(*keys, *RECT))
    return regions.coalesce_rects(both, (*by, "t")) if joined else both


def dense_regions(objs: DataFrame, l: int, qt: int = 0, rho: float | Fraction | None = None, rel_rho: float | None = None, method: str = "exact", grid: GridSpec = GridSpec(), poly: PolySpec = PolySpec(), by: tuple[str, ...] = (), n: int | None = None, now: int | None = None, horizon: Horizon = Horizon(), state: DataFrame | None = None, outside: str = "drop", filter_levels: int = 1, t2: int | None = None) -> DataFrame:
    """Snapshot query: ``[by...], t, x_lo, x_hi, y_lo, y_hi``, disjoint half-open rectangles; with ``t2`` one answer for each tick of ``[qt, t2]``, in one plan.

    ``method``: exact, cheb, optimistic or pessimistic. ``state``: kept counters (or, for cheb, kept coefficients) instead of a build. ``now`` turns on the check that the ticks lie
    in the window. cheb takes the ``l`` its coefficients were made for. ``outside="halo"`` lets objects just outside the domain count; ``filter_levels`` > 1 filters candidates
    again on finer grids. A relative threshold needs the number of objects: it is counted with the counters, in one pass, unless it is given.
    """
    if now is not None:
        horizon.check(now, qt)
        horizon.check(now, qt if t2 is None else t2)
    pos = None
    if rel_rho is not None and rho is None and n is None and method != "cheb" and state is None and filter_levels == 1:
        if method == "exact" and not by and (t2 is None or t2 == qt) and "w" not in objs.columns:
            pos = kept_positions(positions_at(objs, qt, grid.domain, outside="all"))
        state, n = counted(objs, grid, qt, by, t2, outside, l // 2, pos)
    bound = threshold(objs, l, grid, rho, rel_rho, n)
    least = min_count(bound / l / l, l)
    if method == "cheb":
        coefs = cheb.build_coefs(objs, poly, l, qt, t2, by, outside=outside) if state is None else kept_coefs(state, l, by).where(F.col("t").between(qt, qt if t2 is None else t2))
        return bnb.approx_regions(coefs, poly, float(bound), by)
    if method == "exact":
        return exact_regions(objs, least, l, qt, grid, by, hist=state, t2=t2, outside=outside, filter_levels=filter_levels, pos=pos)
    cells = filtering.filter_step(objs, grid, l, qt, least, by=by, hist=state, t2=t2, outside=outside)
    return baselines.hist_regions(cells, grid, method, by).select(*by, "t", *RECT)


def region_is_dense(objs: DataFrame, rects: DataFrame, least: int, l: int, qt: int = 0, grid: GridSpec = GridSpec(), outside: str = "drop") -> DataFrame:
    """``rects(rid, x_lo, x_hi, y_lo, y_hi)`` -> the same with ``dense_area``, the part of a rectangle's area whose points are dense, and ``is_dense``: every one of them is.

    Rectangles are taken as far as they lie in the domain; one that has no area there is dense (no point of it is not).
    """
    edge = grid.domain.edge
    inside = regions.clip(rects, 0, edge, 0, edge)
    answer = exact_regions(objs, least, l, qt, grid, joined=False, outside=outside).select(*RECT)
    a, b = regions.bucketed(inside.select("rid", *RECT), grid.cell), regions.bucketed(answer, grid.cell)
    both = [F.greatest(F.lit(0), F.least(f"a.{z}_hi", f"b.{z}_hi") - F.greatest(f"a.{z}_lo", f"b.{z}_lo")) for z in "xy"]
    same = (F.col("a.bi") == F.col("b.bi")) & (F.col("a.bj") == F.col("b.bj"))
    met = a.alias("a").join(b.alias("b"), same).groupBy("a.rid").agg(F.sum(both[0] * both[1]).alias("dense_area"))
    own = [F.greatest(F.lit(0), F.least(F.col(f"{z}_hi"), F.lit(edge)) - F.greatest(F.col(f"{z}_lo"), F.lit(0))) for z in "xy"]
    out = rects.join(met, "rid", "left").withColumn("dense_area", F.coalesce("dense_area", F.lit(0)).cast("long"))
    return out.withColumn("is_dense", F.col("dense_area") >= own[0] * own[1])


def kept_coefs(state: DataFrame, l: int, by: tuple[str, ...] = ()) -> DataFrame:
    """Coefficients are made for one ``l``; another is refused."""
    if "l" in state.columns:
        other = state.where(F.col("l") != l).limit(1).count()
        if other:
            raise ValueError("these coefficients were made for another square")
    return state.select(*by, "t", "gx", "gy", "coef")


def dense_regions_interval(objs: DataFrame, l: int, qt1: int, qt2: int, rho: float | None = None, rel_rho: float | None = None, method: str = "exact", grid: GridSpec = GridSpec(), n: int | None = None, **options) -> DataFrame:
    """Interval query: the union of the snapshots, as disjoint rectangles cut at the grid. All ticks go through one plan, with the tick as a key."""
    if "state" in options:
        n = objs.count() if rel_rho is not None and n is None else n
    parts = dense_regions(objs, l, qt1, rho, rel_rho, method, grid, n=n, t2=qt2, **options).select(*RECT)
    return regions.union_regions(parts, grid.cell).select(*RECT)


def explain_query(objs: DataFrame, least: int, l: int, qt: int = 0, grid: GridSpec = GridSpec()) -> DataFrame:
    """``stage, items``: cells by class, range queries, objects fetched."""
    cells = filtering.filter_step(objs, grid, l, qt, least)
    cand = cells.where("status = 'candidate'")
    fetched = sweep.fetch_for_cells(positions_at(objs, qt, grid.domain), cand, grid, l)
    a = cells.groupBy("status").agg(F.count(F.lit(1)).alias("items")).select(F.col("status").alias("stage"), "items")
    b = fetched.agg(F.count(F.lit(1)).alias("items")).select(F.lit("objects fetched").alias("stage"), "items")
    return a.unionByName(b)


def compare_definitions(objs: DataFrame, least: int, l: int, t: int = 0, grid: GridSpec = GridSpec(), step: int | None = None) -> DataFrame:
    """``definition, answers, area``: what dense cells of edge ``l``, non-overlapping dense squares under two strategies, and point density each report."""
    step = step or grid.cell
    cells = baselines.dense_cells(objs, l, least, t, "left", grid.domain)
    anchors = baselines.square_anchors(objs, l, least, t, step, grid.domain)
    exact = exact_regions(objs, least, l, t, grid)
    area = F.coalesce(F.sum((F.col("x_hi") - F.col("x_lo")) * (F.col("y_hi") - F.col("y_lo"))), F.lit(0))
    one = lambda df, name: df.agg(F.count(F.lit(1)).alias("answers")).select(F.lit(name).alias("definition"), "answers", (F.col("answers") * l * l).alias("area"))
    out = one(cells, "dense_cells")
    for s in ("scan_xy", "scan_yx"):
        out = out.unionByName(one(baselines.dense_squares(anchors, l, s), f"dense_squares_{s}"))
    return out.unionByName(exact.agg(F.count(F.lit(1)).alias("answers"), area.cast("long").alias("area")).select(F.lit("point_density").alias("definition"), "answers", "area"))
