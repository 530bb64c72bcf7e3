"""Time-parameterised blocks: objects grouped by cell and velocity, with boxes that grow with time; range queries at a future tick prune blocks first."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.scalar import floor_div, morton


def block_columns(objs: DataFrame, edge: int, vstep: int = 1000) -> DataFrame:
    """``objs`` with its block: ``b`` (bits of cell and velocity bin interleaved, so near blocks have near numbers)."""
    cell = morton(floor_div("x", edge) + 64, floor_div("y", edge) + 64, 12)
    speed = morton(floor_div("vx", vstep) + 8, floor_div("vy", vstep) + 8, 4)
    return objs.withColumn("b", F.shiftleft(cell, 8) + speed)


def build_blocks(objs: DataFrame, edge: int, vstep: int = 1000) -> DataFrame:
    """Boxes of all blocks at the reference tick 0: least and greatest position and velocity, and the number of objects. Positions are taken back to tick 0."""
    at = block_columns(objs, edge, vstep).withColumns({z: F.col(z) - F.col(f"v{z}") * F.col("ref_t") for z in "xy"})
    sides = [f(c).alias(f"{c}_{n}") for c in ("x", "y", "vx", "vy") for n, f in (("min", F.min), ("max", F.max))]
    return at.groupBy("b").agg(*sides, F.count(F.lit(1)).alias("n"))


def touched(blocks: DataFrame, rects: DataFrame, t: int) -> DataFrame:
    """``rid, b``: blocks whose box at tick ``t`` meets a rectangle. Boxes and rectangles meet by coarse buckets, then exactly."""
    coarse = 200_000
    grown = blocks.select("b", "n", *(((F.col(f"{z}_{m}") + F.col(f"v{z}_{m}") * t).alias(f"{z}{m}")) for z in "xy" for m in ("min", "max")))
    span = lambda lo, hi: F.explode(F.sequence(floor_div(lo, coarse), floor_div(hi, coarse)))
    a = grown.select("*", span("xmin", "xmax").alias("bx")).select("*", span("ymin", "ymax").alias("by"))
    r = rects.select("*", span("x_lo", "x_hi").alias("bx")).select("*", span("y_lo", "y_hi").alias("by"))
    return a.join(r, ["bx", "by"]).where("xmax >= x_lo and xmin < x_hi and ymax >= y_lo and ymin < y_hi").select("rid", "b", "n").distinct()


def range_query(objs: DataFrame, rects: DataFrame, t: int, edge: int = 40_000, vstep: int = 1000) -> DataFrame:
    """``rid, oid``: objects inside each rectangle at tick ``t``. Only objects of blocks that the rectangles touch are moved to ``t`` and tested."""
    hit = touched(build_blocks(objs, edge, vstep), rects, t).drop("n")
    rows = block_columns(objs, edge, vstep).join(hit, "b").join(rects, "rid")
    dt = F.lit(t) - F.col("ref_t")
    x, y = F.col("x") + F.col("vx") * dt, F.col("y") + F.col("vy") * dt
    return rows.where((x >= F.col("x_lo")) & (x < F.col("x_hi")) & (y >= F.col("y_lo")) & (y < F.col("y_hi"))).select("rid", "oid")


def write_blocks(objs: DataFrame, path: str, edge: int, vstep: int = 1000) -> None:
    """Objects as Parquet, range-partitioned and sorted by block: row-group statistics then prune scans by block."""
    block_columns(objs, edge, vstep).repartitionByRange("b").sortWithinPartitions("b").write.mode("overwrite").parquet(path)
