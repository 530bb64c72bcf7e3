"""The experiments re-expressed: accuracy against threshold, memory and query time, search cost, update cost, totals, scaling in the number of objects."""

from __future__ import annotations

import os
import time
from collections import Counter
from collections.abc import Iterable
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..config import GridSpec, Horizon, PolySpec, abs_rho, min_count
from ..functions.scalar import rect_area
from ..operators import baselines, bnb, cheb, filtering, histogram, measures, regions, sweep
from ..operators.cuts import cut
from ..operators.motion import pair_updates, positions_at, positions_between
from ..operators.regions import RECT
from .api import exact_regions


def query_ticks(queries: int = 20, horizon: Horizon = Horizon(), now: int = 0) -> list[int]:
    """Ticks of a workload of queries, spread over the window by a fixed rule (a multiplier that is prime to its length)."""
    return [now + q * 7919 % (horizon.window + 1) for q in range(queries)]


def accuracy_sweep(objs: DataFrame, n: int, l: int = 40_000, rels: tuple[float, ...] = (1, 2, 3, 4, 5), qt: int | Iterable[int] = 0, grids: tuple[GridSpec, ...] = (GridSpec(),), polys: tuple[PolySpec, ...] = (PolySpec(),), methods: tuple[str, ...] = ("cheb", "optimistic", "pessimistic")) -> DataFrame:
    """``method, rel, l, m, g, k, bytes, t, area_truth, area_answer, area_both, r_fp, r_fn`` of all combinations at each tick of ``qt``. Truth is the exact method on the first grid.

    Counters and coefficients are found once, for all ticks in one plan, and one fetch does for the truth of all thresholds. All answers are measured where a cell is swept, so
    the truth's rectangles are never kept.
    """
    ticks = [qt] if isinstance(qt, int) else sorted(set(qt))
    wanted = F.col("t").isin(ticks)
    span = {"t2": ticks[-1]} if len(ticks) > 1 else {}
    bounds = {rel: (abs_rho(rel, n), min_count(abs_rho(rel, n), l)) for rel in rels}
    union = lambda parts: reduce(DataFrame.unionByName, parts)
    asked = objs.sparkSession.createDataFrame([(float(rel), least) for rel, (_, least) in bounds.items()], "qid double, min_count long")
    answers, labels = [], []
    answer = lambda df: df.select("rel", "t", *RECT, F.lit(len(labels)).alias("label"))
    for p in polys if "cheb" in methods else ():
        coefs = cut(cheb.build_coefs(objs, p, l, ticks[0], span.get("t2")).where(wanted))
        answers += [answer(bnb.approx_regions(coefs, p, float(rho * l * l)).withColumn("rel", F.lit(float(rel)))) for rel, (rho, _) in bounds.items()]
        labels.append(("cheb", 0, p.g, p.k, p.bytes(Horizon())))
    filters = [m for m in methods if m != "cheb"]
    for n_grid, g in enumerate(grids if filters else grids[:1]):
        cells = filtering.filter_step(objs, g, l, ticks[0], asked, **span).where(wanted & F.col("status").isin("accept", "candidate"))
        cells = cut(cells.select("qid", F.col("min_count").alias("least"), "t", "ci", "cj", "n_exp", "status"))
        undecided = cells if n_grid == 0 else undecided
        for method in filters:
            answers.append(answer(baselines.hist_regions(cells, g, method, ("qid",)).withColumnRenamed("qid", "rel")))
            labels.append((method, g.m, 0, 0, g.bytes(Horizon())))
    # what is asked about each cell of the first grid: all of it (the truth, label -1), and each answer's part of it
    first = grids[0]
    undecided = sweep.shared_tiles(undecided, ("qid",)).withColumn("tile", F.min("tile").over(Window.partitionBy("t", "ci", "cj")))
    parts = regions.bucketed(union(answers), first.cell).select(F.col("rel").alias("qid"), "t", F.col("bi").cast("int").alias("ci"), F.col("bj").cast("int").alias("cj"), "label", *RECT)
    whole = regions.accepted_rects(undecided.withColumn("label", F.lit(-1)), first, ("qid", "label"))
    pieces = cut(whole.select(*parts.columns).unionByName(parts).join(undecided, ["qid", "t", "ci", "cj"], "left"))
    area = F.sum(rect_area()).alias("area")
    own = pieces.where("label >= 0").groupBy("t", "qid", "label").agg(area)
    swept = sweep.measure_shared(positions_between(objs, ticks[0], span.get("t2")).where(wanted), pieces.where("status = 'candidate'"), first, l, ticks[-1] - ticks[0] + 1)
    dense = pieces.where("status = 'accept'").groupBy("t", "qid", "label").agg(area).unionByName(swept)
    dense = cut(dense.groupBy("t", "qid", "label").agg(F.sum("area").alias("area")))
    every = F.explode(F.array(*(F.lit(i) for i in range(len(labels)))))
    side = lambda df, **v: df.select("t", "qid", "label", *(F.lit(v.get(c, 0)).cast("long").alias(c) if not v.get(c) else F.col(v[c]).alias(c) for c in ("area_truth", "area_answer", "area_both")))
    rows = [side(dense.where("label < 0").withColumn("label", every), area_truth="area"), side(own, area_answer="area"), side(dense.where("label >= 0"), area_both="area")]
    got = union(rows).groupBy("t", "qid", "label").agg(*(F.sum(c).alias(c) for c in ("area_truth", "area_answer", "area_both"))).where("area_truth > 0 or area_answer > 0")
    kind = {"method": "string", "m": "int", "g": "int", "k": "int", "bytes": "long"}
    named = F.array(*(F.struct(*(F.lit(x).cast(kind[c]).alias(c) for c, x in zip(kind, v))) for v in labels))
    got = measures.error_ratios(got.select("*", named[F.col("label")].alias("named")).select("t", F.col("qid").alias("rel"), "named.*", "area_truth", "area_answer", "area_both"))
    return got.select("method", "rel", F.lit(l).alias("l"), "m", "g", "k", "bytes", "t", "area_truth", "area_answer", "area_both", "r_fp", "r_fn")


def accuracy_over_queries(objs: DataFrame, n: int, ticks: list[int], **options) -> DataFrame:
    """``method, rel, l, m, g, k, bytes, queries, r_fp, r_fn``: error ratios averaged over the queries of a workload, each at its own tick; queries without a true area don't count."""
    weight = F.element_at(F.create_map(*(F.lit(v) for pair in sorted(Counter(ticks).items()) for v in pair)), F.col("t"))
    rows = accuracy_sweep(objs, n, qt=ticks, **options).where("r_fp is not null").withColumn("q", weight)
    mean = lambda c: (F.sum(F.col(c) * F.col("q")) / F.sum("q")).alias(c)
    return rows.groupBy("method", "rel", "l", "m", "g", "k", "bytes").agg(F.sum("q").cast("long").alias("queries"), mean("r_fp"), mean("r_fn"))


def scaling(carriers: dict[str, DataFrame], l: int = 40_000, rel: float = 3, poly: PolySpec = PolySpec(), grid: GridSpec = GridSpec(), qt: int = 0) -> DataFrame:
    """``carrier, n, candidates, fetched, nodes, dense_nodes``: what a query costs on sets of different sizes, in units that don't depend on the machine.

    The exact method's work is the objects it fetches, which grows with their number; the model's is the nodes it visits, which doesn't.
    """
    out = None
    for name, objs in carriers.items():
        n = objs.count()
        rho = abs_rho(rel, n)
        cand = filtering.filter_step(objs, grid, l, qt, min_count(rho, l)).where("status = 'candidate'")
        fetched = sweep.fetch_for_cells(positions_at(objs, qt), cand, grid, l).agg(F.count(F.lit(1)).alias("fetched"))
        nodes = bnb.bnb_nodes(cheb.build_coefs(objs, poly, l, qt), poly, float(rho * l * l)).agg(F.count(F.lit(1)).alias("nodes"), F.count_if(F.col("state").isin("accept", "dense")).alias("dense_nodes"))
        one = cand.agg(F.count(F.lit(1)).alias("candidates")).join(fetched).join(nodes)  # single rows
        one = one.select(F.lit(name).alias("carrier"), F.lit(n).cast("long").alias("n"), "candidates", "fetched", "nodes", "dense_nodes")
        out = one if out is None else out.unionByName(one)
    return out


def cpu_seconds() -> float:
    """CPU seconds that this process and all that it started (in local mode the JVM and Python's workers) have used so far, from Linux' process table."""
    stat: dict[int, tuple[int, float]] = {}
    tick = os.sysconf("SC_CLK_TCK")
    for pid in filter(str.isdigit, os.listdir("/proc")):
        try:
            with open(f"/proc/{pid}/stat") as f:
                cells = f.read().rpartition(")")[2].split()
        except OSError:
            continue
        stat[int(pid)] = (int(cells[1]), sum(map(int, cells[11:15])) / tick)  # own time and that of children which have ended
    total, todo = 0.0, [os.getpid()]
    while todo:
        pid = todo.pop()
        total += stat.get(pid, (0, 0.0))[1]
        todo += [p for p, (parent, _) in stat.items() if parent == pid]
    return total


def timed(df: DataFrame) -> tuple[float, float]:
    """(seconds, CPU seconds) to run a plan through a sink that keeps nothing."""
    start, cpu = time.perf_counter(), cpu_seconds()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start, cpu_seconds() - cpu


def search_cost(objs: DataFrame, n: int, l: int = 40_000, rels: tuple[float, ...] = (1, 2, 3, 4, 5), poly: PolySpec = PolySpec(), grid: GridSpec = GridSpec(), qt: int = 0) -> list[dict]:
    """Seconds, CPU seconds and nodes of cheb, and those of the filter step, from kept state, as the threshold grows."""
    coefs, hist = cut(cheb.build_coefs(objs, poly, l, qt)), cut(histogram.build_histogram(objs, grid, qt))
    out = []
    for rel in rels:
        rho = abs_rho(rel, n)
        bound = float(rho * l * l)
        (a, a_cpu), (b, b_cpu) = timed(bnb.approx_regions(coefs, poly, bound)), timed(filtering.filter_step(objs, grid, l, qt, min_count(rho, l), hist=hist))
        out.append({"rel": rel, "qt": qt, "cheb_s": a, "cheb_cpu_s": a_cpu, "nodes": bnb.bnb_nodes(coefs, poly, bound).count(), "hist_s": b, "hist_cpu_s": b_cpu})
    return out


def update_cost(reports: DataFrame, l: int = 40_000, poly: PolySpec = PolySpec(), grid: GridSpec = GridSpec()) -> dict:
    """Seconds and CPU seconds per update of counters and of coefficients."""
    ups = cut(pair_updates(reports))
    n = ups.count()
    out = {"updates": n}
    for name, df in (("hist", histogram.histogram_deltas(ups, grid)), ("cheb", cheb.coef_deltas(ups, poly, l))):
        out[f"{name}_s"], out[f"{name}_cpu_s"] = (v / n for v in timed(df))
    return out


def total_cost(objs: DataFrame, n: int, l: int = 40_000, rels: tuple[float, ...] = (1, 2, 3, 4, 5), poly: PolySpec = PolySpec(), grid: GridSpec = GridSpec(), qt: int = 0) -> list[dict]:
    """Total cost of the exact method and of cheb from kept state: CPU seconds, and for the exact method the reads of its range queries behind the buffer at 10 ms each.

    cheb reads nothing: its coefficients are in memory.
    """
    coefs, hist = cut(cheb.build_coefs(objs, poly, l, qt)), cut(histogram.build_histogram(objs, grid, qt))
    out = []
    for rel in rels:
        rho = abs_rho(rel, n)
        least = min_count(rho, l)
        _, exact = timed(exact_regions(objs, least, l, qt, grid, hist=hist, joined=False))
        _, model = timed(bnb.approx_regions(coefs, poly, float(rho * l * l)))
        io = measures.cost_model(objs, fetched_with_ids(objs, least, l, grid, qt), grid).first()
        out.append({"rel": rel, "n": n, "exact_cpu_s": exact, "exact_io_s": io.io_ms / 1000, "exact_total_s": exact + io.io_ms / 1000, "cheb_total_s": model})
    return out


def fetched_with_ids(objs: DataFrame, least: int, l: int, grid: GridSpec = GridSpec(), qt: int = 0) -> DataFrame:
    """The objects that candidates' range queries fetch, with ``oid``."""
    cand = filtering.filter_step(objs, grid, l, qt, least).where("status = 'candidate'")
    return sweep.spread(positions_at(objs, qt), l, grid.cell, grid.m, ("oid",)).join(cand.select("t", "ci", "cj"), ["t", "ci", "cj"])
