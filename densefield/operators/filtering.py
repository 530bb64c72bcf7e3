"""Filter step: cells that are dense throughout, dense nowhere, or undecided."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import GridSpec
from .histogram import build_histogram, neighborhood_sums

_MOST_QUERIES = 1000


def classify_cells(sums: DataFrame, least: int | DataFrame) -> DataFrame:
    """``sums`` with ``status``: accept if the conservative count reaches the threshold, reject if the expansive one doesn't, else candidate.

    ``least`` is the threshold count, or a query table ``qid, min_count`` whose rows are all answered in one pass. It is a stated query set of at most ``_MOST_QUERIES`` rows,
    which are broadcast as one array; more must be asked in parts.
    """
    if isinstance(least, DataFrame):
        asked = least.select("qid", "min_count").limit(_MOST_QUERIES + 1).collect()
        if len(asked) > _MOST_QUERIES:
            raise ValueError(f"more than {_MOST_QUERIES} queries at once")
        kind = least.schema["qid"].dataType
        rows = F.array(*(F.struct(F.lit(r.qid).cast(kind).alias("qid"), F.lit(r.min_count).cast("long").alias("min_count")) for r in asked)) if asked else F.array().cast(f"array<struct<qid:{kind.simpleString()},min_count:bigint>>")
        sums, bound = sums.select("*", F.inline(rows)), F.col("min_count")
    else:
        bound = F.lit(least)
    return sums.withColumn("status", F.when(F.col("n_cons") >= bound, "accept").when(F.col("n_exp") < bound, "reject").otherwise("candidate"))


def filter_step(objs: DataFrame, grid: GridSpec, l: int, t: int, least: int | DataFrame, how: str = "window", by: tuple[str, ...] = (), hist: DataFrame | None = None, t2: int | None = None, outside: str = "drop") -> DataFrame:
    """Histogram (or a kept one), neighbourhood sums and classes of tick ``t``, or of each tick up to ``t2``. With a threshold of 0 and no objects every cell is an accept, hence
    the full grid. ``outside="halo"`` counts objects up to half a square outside the domain as well.
    """
    ring = grid.eta(l)[1] if outside == "halo" else 0
    hist = build_histogram(objs, grid, t, t2, by, outside, l // 2) if hist is None else hist.where(F.col("t").between(t, t if t2 is None else t2))
    return classify_cells(neighborhood_sums(hist, grid, l, how, by, ring), least)


def multilevel(objs: DataFrame, grid: GridSpec, l: int, t: int, least: int, levels: int = 2, split: int = 2, by: tuple[str, ...] = (), t2: int | None = None, outside: str = "drop") -> DataFrame:
    """``level, [by...], t, ci, cj, status``: candidates are cut in ``split``² finer cells and filtered again before any sweep; only the last level keeps candidates.

    The finer grid's counts are needed only around candidates, so they are scattered from the objects' cells; a fixed number of levels, one plan.
    """
    keys = [*by, "t", "ci", "cj"]
    cells = filter_step(objs, grid, l, t, least, by=by, t2=t2, outside=outside)
    out = cells.where("status != 'candidate'" if levels > 1 else "true").select(F.lit(1).alias("level"), *keys, "status")
    open_cells = cells.where("status = 'candidate'").select(*keys)
    for level in range(2, levels + 1):
        grid = GridSpec(grid.m * split, grid.domain)
        fine = filter_step(objs, grid, l, t, least, "scatter", by, t2=t2, outside=outside)
        got = _quartered(open_cells, split).join(fine.select(*keys, "status"), keys, "left").withColumn("status", F.coalesce("status", F.lit("reject")))
        done = got if level == levels else got.where("status != 'candidate'")
        out = out.unionByName(done.select(F.lit(level).alias("level"), *keys, "status"))
        open_cells = got.where("status = 'candidate'").select(*keys)
    return out


def _quartered(cells: DataFrame, k: int) -> DataFrame:
    """Each cell as the ``k``² cells of a finer grid; other columns stay."""
    step = F.sequence(F.lit(0), F.lit(k - 1))
    rows = cells.select("*", F.explode(step).alias("_a")).select("*", F.explode(step).alias("_b"))
    return rows.withColumns({"ci": F.col("ci") * k + F.col("_a"), "cj": F.col("cj") * k + F.col("_b")}).drop("_a", "_b")


def finest(levels: DataFrame, grid: GridSpec, depth: int, split: int = 2) -> tuple[DataFrame, GridSpec]:
    """A multi-level classification as cells of its finest grid."""
    parts = None
    for level in range(1, depth + 1):
        own = _quartered(levels.where(F.col("level") == level).drop("level"), split ** (depth - level))
        parts = own if parts is None else parts.unionByName(own)
    return parts, GridSpec(grid.m * split ** (depth - 1), grid.domain)
