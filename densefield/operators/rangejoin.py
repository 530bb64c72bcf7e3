"""Range joins as joins on buckets: points in rectangles, and squares around points."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.scalar import floor_div


def point_density(pos: DataFrame, probes: DataFrame, l: int, keys: tuple[str, ...] = ("t",)) -> DataFrame:
    """``probes`` with ``n``, the objects in the square around each probe (right and top edge in, left and bottom out), zeros included.

    Objects go to the at most four buckets of edge ``l`` that their own square meets; a probe looks in its own bucket only.
    """
    half = l // 2
    span = lambda z: F.sequence(floor_div(F.col(z) - half, l), floor_div(F.col(z) + (half - 1), l))
    w = F.col("w") if "w" in pos.columns else F.lit(1)
    near = pos.select(*keys, "x", "y", w.alias("w"), F.explode(span("x")).alias("bx")).select("*", F.explode(span("y")).alias("by")).withColumnsRenamed({"x": "ox", "y": "oy"})
    at = probes.withColumns({"bx": floor_div("px", l), "by": floor_div("py", l)})
    seen = at.join(near.hint("merge"), [*keys, "bx", "by"]).where((F.col("ox") > F.col("px") - half) & (F.col("ox") <= F.col("px") + half) & (F.col("oy") > F.col("py") - half) & (F.col("oy") <= F.col("py") + half))
    counts = seen.groupBy(*probes.columns).agg(F.sum("w").cast("long").alias("n"))
    return probes.join(counts, probes.columns, "left").withColumn("n", F.coalesce("n", F.lit(0).cast("long")))


def region_density(pos: DataFrame, rects: DataFrame, edge: int, keys: tuple[str, ...] = ("t",)) -> DataFrame:
    """``rects(rid, x_lo, x_hi, y_lo, y_hi)`` with the objects inside, ``n`` (zeros included): rectangles go to the buckets they meet, objects look in their own."""
    span = lambda z: F.explode(F.sequence(floor_div(f"{z}_lo", edge), floor_div(F.col(f"{z}_hi") - 1, edge)))
    cut = rects.select("*", span("x").alias("bx")).select("*", span("y").alias("by"))
    at = pos.withColumns({"bx": floor_div("x", edge), "by": floor_div("y", edge)})
    hits = at.join(cut, ["bx", "by"]).where("x >= x_lo and x < x_hi and y >= y_lo and y < y_hi").groupBy("rid").agg(F.count(F.lit(1)).alias("n"))
    return rects.join(hits, "rid", "left").withColumn("n", F.coalesce("n", F.lit(0).cast("long")))
