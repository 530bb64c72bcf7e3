"""Accuracy and cost: error ratios, memory, pages, and the counters of a query."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..config import GridSpec
from .blocks import block_columns
from .regions import region_measures


def accuracy(truth: DataFrame, answer: DataFrame, edge: int = 10_000, keys: tuple[str, ...] = ("t",)) -> DataFrame:
    """``[keys...], area_truth, area_answer, area_both, r_fp, r_fn``: what the answer has too much, and lacks, over the true area; both null if there is none."""
    return error_ratios(region_measures(truth, answer, edge, keys))


def error_ratios(m: DataFrame) -> DataFrame:
    whole = F.when(F.col("area_truth") > 0, F.col("area_truth"))
    return m.withColumns({"r_fp": (F.col("area_answer") - F.col("area_both")) / whole, "r_fn": (F.col("area_truth") - F.col("area_both")) / whole})


def cost_model(objs: DataFrame, fetched: DataFrame, grid: GridSpec, page: int = 4096, row: int = 48, io_ms: float = 10.0, buffer: float = 0.10, edge: int = 40_000) -> DataFrame:
    """One row: ``cells, objects, pages, pages_all, pages_read, pages_distinct, io_ms_most, io_ms, io_ms_least``.

    Objects lie in ``pages`` pages in the order of their blocks. Every candidate cell's range query needs the pages of the objects it fetches: all of them each time at the most,
    each page once at the least. ``pages_read`` takes the cells row by row and a buffer of the last ``buffer`` x pages that were needed: a page is read again when more than so
    many have been needed since its last use (two uses of one page in between count twice, so an LRU buffer reads no more than that). ``fetched`` must carry ``oid``.
    """
    per = page // row
    w = Window.partitionBy("b").orderBy("oid", "x", "y")
    paged = block_columns(objs, edge).withColumn("page", F.struct("b", F.floor((F.row_number().over(w) - 1) / per).alias("p"))).select("oid", "page").distinct()
    hits = fetched.select("ci", "cj", "oid").distinct().join(paged, "oid")
    reads = hits.select("ci", "cj", "page").distinct()
    # uses so far at the start of each cell: at most the grid's cells, in two levels
    per_cell = reads.groupBy("ci", "cj").agg(F.count(F.lit(1)).alias("uses"))
    rows = per_cell.groupBy("ci").agg(F.sum("uses").alias("row_uses"))
    rows = rows.withColumn("above", F.coalesce(F.sum("row_uses").over(Window.orderBy("ci").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    left = F.coalesce(F.sum("uses").over(Window.partitionBy("ci").orderBy("cj").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    per_cell = per_cell.withColumn("left", left).join(rows.select("ci", "above"), "ci").select("ci", "cj", "uses", (F.col("above") + F.col("left")).alias("at"))
    total = paged.agg(F.count_distinct("page").alias("pages"))
    used = reads.join(per_cell, ["ci", "cj"])
    # after the last use: the rest of its cell, the cells between, and this cell's
    end = F.col("at") + F.col("uses")
    gap = F.when(F.lag("at").over(Window.partitionBy("page").orderBy("at")).isNotNull(), end - F.lag("at").over(Window.partitionBy("page").orderBy("at")))
    counts = used.withColumn("gap", gap).join(total).agg(F.count(F.lit(1)).alias("pages_all"), F.count_if(F.col("gap").isNull() | (F.col("gap") > F.floor(F.col("pages") * F.lit(buffer)))).alias("pages_read"), F.count_if(F.col("gap").isNull()).alias("pages_distinct"))
    a = fetched.agg(F.count_distinct("ci", "cj").alias("cells"), F.count(F.lit(1)).alias("objects"))
    one = a.join(total).join(counts)  # single rows
    return one.withColumns({"io_ms_most": F.col("pages_all") * io_ms, "io_ms": F.col("pages_read") * io_ms, "io_ms_least": F.col("pages_distinct") * io_ms})
