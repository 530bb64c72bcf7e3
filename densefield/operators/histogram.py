"""Density histograms: counters of grid cells per tick, built, changed by updates and merged; neighbourhood sums in three ways."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import GridSpec, Horizon
from ..functions.scalar import cell_of
from .motion import positions_between, trajectories


def _weight(df: DataFrame) -> Column:
    return F.sum("w") if "w" in df.columns else F.count(F.lit(1))


def _counted(pos: DataFrame, grid: GridSpec, by: tuple[str, ...]) -> DataFrame:
    cells = pos.withColumns({"ci": cell_of("y", grid.cell), "cj": cell_of("x", grid.cell)})
    return cells.groupBy(*by, "t", "ci", "cj").agg(_weight(pos).cast("long").alias("n"))


def build_histogram(objs: DataFrame, grid: GridSpec = GridSpec(), t1: int = 0, t2: int | None = None, by: tuple[str, ...] = (), outside: str = "drop", halo: int = 0) -> DataFrame:
    """``[by...], t, ci, cj, n`` (row, column, count) for ticks ``t1`` to ``t2``; cells without objects have no row. Partial counts go first, so at most the grid is shuffled per task.

    With ``outside="halo"`` objects up to ``halo`` units outside count too, in cells of their own beyond the grid.
    """
    return _counted(positions_between(objs, t1, t2, grid.domain, by, outside, halo), grid, by)


def update_ticks(updates: DataFrame, horizon: Horizon = Horizon()) -> tuple[DataFrame, Column, Column, Column]:
    """The updates that still matter, their first and last tick and their sign: an insertion reaches ``now + H``, a deletion undoes the old motion up to ``ref_t + H``."""
    last = F.when(F.col("op") == "I", F.col("now")).otherwise(F.col("ref_t")) + horizon.length
    return updates.where(last >= F.col("now")), F.col("now"), last, F.when(F.col("op") == "I", 1).otherwise(-1)


def signed_trajectories(updates: DataFrame, grid: GridSpec, horizon: Horizon = Horizon()) -> DataFrame:
    rows, first, last, sign = update_ticks(updates, horizon)
    return trajectories(rows.withColumn("w", sign), first, last, grid.domain, ("now",))


def histogram_deltas(updates: DataFrame, grid: GridSpec = GridSpec(), horizon: Horizon = Horizon()) -> DataFrame:
    """``t, ci, cj, n``: what a set of updates adds to the counters; exactly one counter per update and tick. Cells that come out even have no row."""
    rows = signed_trajectories(updates, grid, horizon)
    return _counted(rows, grid, ()).where("n != 0")


def merge_histogram(state: DataFrame, deltas: DataFrame, now: int) -> DataFrame:
    """State and deltas added up from tick ``now`` on; ticks before it are dropped, and so are counters of 0."""
    both = state.select("t", "ci", "cj", "n").unionByName(deltas.select("t", "ci", "cj", "n")).where(F.col("t") >= now)
    return both.groupBy("t", "ci", "cj").agg(F.sum("n").alias("n")).where("n != 0")


def _frame(keys: list[str], order: str, reach: int):
    return Window.partitionBy(*keys).orderBy(order).rangeBetween(-reach, reach)


def _dense(hist: DataFrame, grid: GridSpec, by: tuple[str, ...], ring: int = 0) -> DataFrame:
    """Every cell of every group and tick that has an object, zeros included; ``ring`` more cells on each side."""
    groups = hist.select(*by, "t").distinct()
    axis = [F.explode(F.sequence(F.lit(-ring), F.lit(grid.m - 1 + ring))).alias(c) for c in ("ci", "cj")]
    cells = groups.select("*", axis[0]).select("*", axis[1])
    return cells.join(hist, [*by, "t", "ci", "cj"], "left").withColumn("n", F.coalesce("n", F.lit(0)))


def neighborhood_sums(hist: DataFrame, grid: GridSpec, l: int, how: str = "window", by: tuple[str, ...] = (), ring: int = 0) -> DataFrame:
    """``[by...], t, ci, cj, n, n_cons, n_exp``: objects in the conservative (side 2η_l - 1 cells) and expansive (2η_h + 1) neighbourhoods, cut at the domain.

    With counters of ``ring`` cells beyond the grid (a halo), neighbourhoods are cut there instead; the answer has the grid's cells either way.

    ``window``: two one-dimensional sliding sums over the full grid. ``prefix``: two-dimensional running totals and four look-ups, also over the full grid.
    ``scatter``: each non-empty cell adds to its neighbours; cells that no object can reach have no row (they hold nothing), so it fits grids that are mostly empty.
    """
    grid.check(l)
    low, high = grid.eta(l)
    keys = [*by, "t"]
    if how == "window":
        full = _dense(hist, grid, by, ring)
        rows = full.withColumns({"rc": F.sum("n").over(_frame([*keys, "ci"], "cj", low - 1)), "re": F.sum("n").over(_frame([*keys, "ci"], "cj", high))})
        out = rows.select(*keys, "ci", "cj", "n", F.sum("rc").over(_frame([*keys, "cj"], "ci", low - 1)).alias("n_cons"), F.sum("re").over(_frame([*keys, "cj"], "ci", high)).alias("n_exp"))
        return out.where(F.col("ci").between(0, grid.m - 1) & F.col("cj").between(0, grid.m - 1)) if ring else out
    if how == "scatter":
        step = F.sequence(F.lit(-high), F.lit(high))
        spread = hist.select(*keys, F.col("ci").alias("i0"), F.col("cj").alias("j0"), "n", F.explode(step).alias("di")).select("*", F.explode(step).alias("dj"))
        spread = spread.withColumns({"ci": F.col("i0") + F.col("di"), "cj": F.col("j0") + F.col("dj")}).where(F.col("ci").between(0, grid.m - 1) & F.col("cj").between(0, grid.m - 1))
        near = F.greatest(F.abs("di"), F.abs("dj"))
        return spread.groupBy(*keys, "ci", "cj").agg(F.sum(F.when(near == 0, F.col("n")).otherwise(0)).alias("n"), F.sum(F.when(near < low, F.col("n")).otherwise(0)).alias("n_cons"), F.sum("n").alias("n_exp"))
    if how == "prefix":
        if ring:
            raise ValueError("running totals have no ring: use window or scatter")
        full = _dense(hist, grid, by)
        upto = lambda order, part: Window.partitionBy(*part).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
        total = full.withColumn("r", F.sum("n").over(upto("cj", [*keys, "ci"]))).withColumn("p", F.sum("r").over(upto("ci", [*keys, "cj"]))).select(*keys, "ci", "cj", "n", "p")
        out = total.select(*keys, "ci", "cj", "n")
        for name, reach in (("n_cons", low - 1), ("n_exp", high)):
            # each total answers, with its sign, the cells one of whose corners it is; cut corners are clamped to the last row or column
            hi = [F.least(F.col(c) + reach, F.lit(grid.m - 1)) for c in ("ci", "cj")]
            lo = [F.col(c) - reach - 1 for c in ("ci", "cj")]
            corners = F.array(*(F.struct(F.lit(s).alias("s"), a.alias("qi"), b.alias("qj")) for s, a, b in ((1, hi[0], hi[1]), (-1, lo[0], hi[1]), (-1, hi[0], lo[1]), (1, lo[0], lo[1]))))
            wanted = total.select(*keys, "ci", "cj", F.explode(corners).alias("q")).select(*keys, "ci", "cj", "q.*").where("qi >= 0 and qj >= 0")
            value = total.select(*keys, F.col("ci").alias("qi"), F.col("cj").alias("qj"), "p")
            sums = wanted.join(value, [*keys, "qi", "qj"]).groupBy(*keys, "ci", "cj").agg(F.sum(F.col("s") * F.col("p")).alias(name))
            out = out.join(sums, [*keys, "ci", "cj"])
        return out
    raise ValueError(f"unknown way {how}")
