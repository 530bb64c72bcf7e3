"""Refinement: what a candidate cell's points see, swept exactly.

An object at ``o`` is seen from ``[o - l/2, o + l/2)`` on each axis, so inside a cell each object is a half-open rectangle, and a point is dense where enough of them lie
over each other. Between neighbouring stops nothing changes. ``window`` is the sweep in plain window functions, ``arrow`` the same by difference arrays, per cell or per
tile of cells.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import GridSpec
from ..functions.scalar import floor_div
from .coverage import Boxes, dense_pieces, mass_and_area
from .cuts import cut
from .packs import pack, unpacked
from .regions import coalesce_rects, join_along

CELL = ("t", "ci", "cj")
_TILE = ("t", "ti", "tj")
_BROADCAST_CELLS = 1_000_000
_TILE_CELLS = 5
_TILE_OBJECTS = 1_000_000
#: objects that can reach a cell, from which on it is parted between tasks
TASK_OBJECTS = 4_000_000
#: a cell's stops up to which a task holds the counts along its boxes' sides
_WIDE_CELL = 1 << 15


def _reach(o: str, half: int, edge: int, count: int) -> Column:
    """Indexes of the cells of this edge from which an object at ``o`` (not further outside than ``half``) is seen."""
    shift = -(-half // edge)  # keeps the dividend positive, where div rounds down
    lo = F.expr(f"greatest(0L, ({o} + {shift * edge - half}L) div {edge}L - {shift}L)")
    hi = F.expr(f"least({count - 1}L, ({o} + {half - 1}L) div {edge}L)")
    return F.when(lo <= hi, F.sequence(lo, hi))  # null: no rows


def spread(pos: DataFrame, l: int, edge: int, count: int, by: tuple[str, ...] = ()) -> DataFrame:
    """Each object in every cell it is seen from, as a rectangle clipped to the cell: ``[by...], t, ci, cj, xa, xb, ya, yb, w``."""
    half = l // 2
    w = F.col("w") if "w" in pos.columns else F.lit(1)
    rows = pos.select(*by, "t", "x", "y", w.cast("long").alias("w"), F.explode(_reach("y", half, edge, count)).alias("ci")).select("*", F.explode(_reach("x", half, edge, count)).alias("cj"))
    lo = {"x": F.col("cj") * edge, "y": F.col("ci") * edge}
    clip = {f"{z}a": F.greatest(F.col(z) - half, lo[z]) for z in "xy"} | {f"{z}b": F.least(F.col(z) + half, lo[z] + edge) for z in "xy"}
    return rows.select(*by, "t", F.col("ci").cast("int").alias("ci"), F.col("cj").cast("int").alias("cj"), *(v.alias(k) for k, v in clip.items()), "w")


def fetch_for_cells(pos: DataFrame, cand: DataFrame, grid: GridSpec, l: int, by: tuple[str, ...] = (), ticks: int = 1) -> DataFrame:
    """``spread`` rows of candidate cells only.

    Without groups, candidates are at most the grid's cells for each of the ``ticks``, whatever the number of objects: up to ``_BROADCAST_CELLS`` they are broadcast. Else both
    sides meet by cell. Either way the spread objects, whose number Spark underrates, are never what is broadcast.
    """
    bounded = not by and grid.m * grid.m * ticks <= _BROADCAST_CELLS
    return spread(pos, l, grid.cell, grid.m, by).join(cand.select(*by, *CELL, *(["parts"] if "parts" in cand.columns else [])).hint("broadcast" if bounded else "merge"), [*by, *CELL])


def x_stops(fetched: DataFrame, grid: GridSpec, by: tuple[str, ...] = ()) -> DataFrame:
    """Pieces between neighbouring distinct X stops of each cell: ``[by...], t, ci, cj, x_lo, x_hi``. The cell's own edges are stops."""
    keys = [*by, *CELL]
    edge = F.col("cj").cast("long") * grid.cell
    own = fetched.select(*keys, F.explode(F.array("xa", "xb", edge, edge + grid.cell)).alias("x_lo")).distinct()
    return own.withColumn("x_hi", F.lead("x_lo").over(Window.partitionBy(*keys).orderBy("x_lo"))).where("x_hi is not null")


def x_bands(fetched: DataFrame, grid: GridSpec, least: int, by: tuple[str, ...] = (), prune: bool = True) -> DataFrame:
    """Objects active on each X piece; pieces whose band holds fewer than ``least`` objects go before any Y sweep: ``..., x_lo, x_hi, ya, yb, w, band``."""
    keys = [*by, *CELL]
    stops = x_stops(fetched, grid, by).withColumnRenamed("x_lo", "at")
    active = stops.join(fetched, keys).where("xa <= at and at < xb").select(*keys, F.col("at").alias("x_lo"), "x_hi", "ya", "yb", "w")
    band = active.withColumn("band", F.sum("w").over(Window.partitionBy(*keys, "x_lo")))
    return band.where(F.col("band") >= least) if prune else band


def band_counts(fetched: DataFrame, grid: GridSpec, least: int, by: tuple[str, ...] = ()) -> DataFrame:
    """``[by...], t, ci, cj, x_lo, band`` of the X pieces that ``x_bands`` keeps, by a running sum over a cell's stops: no object meets a piece, so work grows with the stops."""
    keys = [*by, *CELL]
    event = F.explode(F.array(F.struct(F.col("xa").alias("x_lo"), F.col("w").alias("d")), F.struct(F.col("xb").alias("x_lo"), (-F.col("w")).alias("d"))))
    stops = fetched.select(*keys, event.alias("e")).select(*keys, "e.*").groupBy(*keys, "x_lo").agg(F.sum("d").alias("d"))
    upto = Window.partitionBy(*keys).orderBy("x_lo").rowsBetween(Window.unboundedPreceding, 0)
    return stops.select(*keys, "x_lo", F.sum("d").over(upto).alias("band")).where(F.col("band") >= max(least, 1))


def y_sweep(bands: DataFrame, grid: GridSpec, least: int, by: tuple[str, ...] = ()) -> DataFrame:
    """Dense pieces of each band: running sums of +w at entering and -w at leaving stops, ``[by...], t, ci, cj, x_lo, x_hi, y_lo, y_hi, n``."""
    keys = [*by, *CELL, "x_lo", "x_hi"]
    event = F.explode(F.array(F.struct(F.col("ya").alias("y_lo"), F.col("w").alias("d")), F.struct(F.col("yb").alias("y_lo"), (-F.col("w")).alias("d"))))
    ev = bands.select(*keys, event.alias("e")).select(*keys, "e.*").groupBy(*keys, "y_lo").agg(F.sum("d").alias("d"))
    w = Window.partitionBy(*keys).orderBy("y_lo")
    out = ev.select(*keys, "y_lo", F.lead("y_lo").over(w).alias("y_hi"), F.sum("d").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("n"))
    return out.where((F.col("y_hi").isNotNull()) & (F.col("n") >= least))


#: objects with an edge inside a box, up to which its pieces are swept without parting it again
_LEAF_OBJECTS = 16


def _edge_strips(z: str, wide: int, edge: int) -> Column:
    """Strips of this width, numbered from the cell's side, inside which an object has an edge along ``z``."""
    inside = lambda s: F.when((F.pmod(F.col(s), F.lit(wide)) != 0) & (F.col(s) < edge), F.expr(f"{s} div {wide}L"))
    return F.array_compact(F.array_distinct(F.array(inside(f"{z}a"), inside(f"{z}b"))))


def _met(rel: DataFrame, boxes: DataFrame, wide: int, edge: int, keys: list[str], bounded: bool) -> DataFrame:
    """``keys.., sx, sy, xa, xb, ya, yb, w``: objects, clipped, with the boxes inside which they have an edge. Sides are measured from the cell's."""
    side = lambda a, b: boxes.groupBy(*keys, a).agg(F.collect_list(b).alias("o")).groupBy(*keys).agg(F.map_from_entries(F.collect_list(F.struct(a, "o"))).alias(f"by_{a}"))
    hint = "broadcast" if bounded else "merge"
    rows = rel.join(side("sx", "sy").hint(hint), keys).join(side("sy", "sx").hint(hint), keys).withColumns({"ex": _edge_strips("x", wide, edge), "ey": _edge_strips("y", wide, edge)})
    span = {z: [F.expr(f"{z}a div {wide}L"), F.expr(f"({z}b - 1) div {wide}L")] for z in "xy"}

    def along(strips: str, of: str, z: str, first: str, second: str) -> DataFrame:
        got = rows.select("*", F.explode(strips).alias(first))
        return got.select("*", F.explode(F.filter(F.try_element_at(of, F.col(first)), lambda v: v.between(*span[z]))).alias(second))

    both = along("ex", "by_sx", "y", "sx", "sy").unionByName(along("ey", "by_sy", "x", "sy", "sx").where("not array_contains(ex, sx)"))
    clip = {f"{z}a": F.greatest(F.col(f"{z}a"), F.col(s) * wide) for z, s in (("x", "sx"), ("y", "sy"))} | {f"{z}b": F.least(F.col(f"{z}b"), (F.col(s) + 1) * wide) for z, s in (("x", "sx"), ("y", "sy"))}
    return both.select(*keys, "sx", "sy", *(v.alias(c) for c, v in clip.items()), "w")


def _sent(rows: DataFrame, at: list[str], wide: int, parts: int) -> DataFrame:
    """Rows of a box together; while they are sent, a rectangle's sides are one number."""
    if wide > 1 << 14:
        return rows.repartition(parts, *at)
    sides = [(f"{z}{e}", f"s{z} * {wide}") for z in "xy" for e in "ab"]
    one = " + ".join(f"shiftleft({c} - {lo}, {45 - 15 * i})" for i, (c, lo) in enumerate(sides))
    sent = rows.select(*(c for c in rows.columns if c not in dict(sides)), F.expr(one).alias("r")).repartition(parts, *at)
    return sent.select(*(c for c in sent.columns if c != "r"), *(F.expr(f"(shiftright(r, {45 - 15 * i}) & 32767L) + {lo}").alias(c) for i, (c, lo) in enumerate(sides)))


def _parted(rows: DataFrame, boxes: DataFrame, wide: int, step: int, edge: int, least: int, keys: list[str], parts: int | None) -> DataFrame:
    """Boxes cut in ``step`` x ``step``: ``keys.., sx, sy0, sy1, base, more, sure``, smaller boxes in runs along y where they are dense throughout, one by one where they are open.

    What covers a smaller box whole, and what touches it, are running sums over the corners of objects; boxes that too little touches have no row.
    """
    sub = wide // step
    at = [*keys, "sx", "sy"]
    side = {f"{z}{e}": (v if e == "a" else F.least(F.lit(edge), v + wide)).cast("long") for z in "xy" for v in [F.col(f"s{z}") * wide] for e in "ab"}
    both = rows.select(*at, *(F.col(c).cast("long").alias(c) for c in (*side, "w")), F.lit(False).alias("box")).unionByName(
        boxes.select(*at, *(v.alias(c) for c, v in side.items()), F.col("base").cast("long").alias("w"), F.lit(True).alias("box")))
    if parts:
        both = _sent(both, at, wide, parts)
    for z in "xy":
        lo, hi = (F.col(f"{z}{e}") - F.col(f"s{z}") * wide for e in "ab")
        end = F.least(F.lit(wide), F.lit(edge) - F.col(f"s{z}") * wide)
        both = both.withColumns({f"{z}0": lo, f"{z}1": hi, f"{z}end": end})
        both = both.withColumns({f"t{z}0": F.expr(f"{z}0 div {sub}L"), f"t{z}1": F.expr(f"({z}1 - 1) div {sub}L + 1"), f"f{z}0": F.expr(f"({z}0 + {sub - 1}L) div {sub}L"), f"f{z}1": F.expr(f"case when {z}1 = {z}end then {step}L else {z}1 div {sub}L end")})
    corner = lambda k, a, b: [f"struct({k}x{i} as cx, {k}y{j} as cy, {s}w * {a} as a, {s}w * {b} as b)" for i, j, s in ((0, 0, ""), (1, 0, "-"), (0, 1, "-"), (1, 1, ""))]
    touch, whole = ", ".join(corner("t", "1L", "0L")), ", ".join(corner("f", "0L", "1L"))
    grid_ = f"flatten(transform(sequence(0L, (x1 - 1) div {sub}L), i -> transform(sequence(0L, (y1 - 1) div {sub}L), j -> struct(i as cx, j as cy, case when i = 0 and j = 0 then w else 0L end as a, case when i = 0 and j = 0 then w else 0L end as b))))"
    events = F.expr(f"case when box then {grid_} when fx0 < fx1 and fy0 < fy1 then array({touch}, {whole}) else array({touch}) end")
    last = [f"c{z} < {step} and s{z} * {step} + c{z} <= {(edge - 1) // sub}" for z in "xy"]
    sums = both.select(*at, F.inline(events)).where(" and ".join(last)).groupBy(*at, "cx", "cy").agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    for part, order in (("cy", "cx"), ("cx", "cy")):
        upto = Window.partitionBy(*at, part).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
        sums = sums.select(*at, "cx", "cy", F.sum("a").over(upto).alias("a"), F.sum("b").over(upto).alias("b"))
    kept = sums.where(F.col("a") >= least).withColumn("sure", F.col("b") >= least)
    nth = F.row_number().over(Window.partitionBy(*at, "cx", "sure").orderBy("cy"))
    kept = kept.withColumn("run", F.when(F.col("sure"), F.col("cy") - nth).otherwise(F.col("cy") + step))  # numbers of runs are below step
    out = kept.groupBy(*at, "cx", "sure", "run").agg(F.min("cy").alias("c0"), F.max("cy").alias("c1"), F.min("b").alias("base"), F.min(F.col("a") - F.col("b")).alias("more"))
    return out.select(*keys, (F.col("sx") * step + F.col("cx")).alias("sx"), (F.col("sy") * step + F.col("c0")).alias("sy"), (F.col("sy") * step + F.col("c1") + 1).alias("sy1"), "base", "more", "sure")


def _swept(rows: DataFrame, boxes: DataFrame, wide: int, grid: GridSpec, least: int, by: tuple[str, ...], parts: int) -> DataFrame:
    """Dense pieces of boxes inside which few objects have an edge: X pieces and the objects active on them, then running sums along Y; what covers the box whole is one more object."""
    at = [*by, *CELL, "sx", "sy"]
    lo = {z: F.col(f"s{z}") * wide for z in "xy"}
    hi = {z: F.least(F.lit(grid.cell), lo[z] + wide) for z in "xy"}
    base = boxes.select(*at, lo["x"].alias("xa"), hi["x"].alias("xb"), lo["y"].alias("ya"), hi["y"].alias("yb"), F.col("base").alias("w"))
    rects = _sent(rows.unionByName(base), at, wide, parts).groupBy(*at).agg(F.collect_list(F.struct("xa", "xb", "ya", "yb", "w")).alias("own"))
    stops = rects.select(*at, "own", F.expr("array_sort(array_distinct(concat(own.xa, own.xb)))").alias("s"))
    pieces = stops.select(*at, "own", F.explode(F.expr("transform(slice(s, 1, size(s) - 1), (v, i) -> struct(v as x_lo, s[i + 1] as x_hi))")).alias("p")).select(*at, "own", "p.*")
    bands = pieces.select(*at, "x_lo", "x_hi", F.inline(F.expr("filter(own, o -> o.xa <= x_lo and x_lo < o.xb)"))).drop("xa", "xb")
    return y_sweep(bands, grid, least, (*by, "sx", "sy")).drop("n", "sx", "sy")


def _refine_boxes(pos: DataFrame, cand: DataFrame, grid: GridSpec, l: int, least: int, by: tuple[str, ...] = (), ticks: int = 1) -> DataFrame:
    """Cells of any number of objects, between tasks: ``[by...], t, ci, cj, x_lo, x_hi, y_lo, y_hi``, pieces whose X sides are common stops, to be joined by ``coalesce_rects``.

    X pieces times the objects active on them grow with the square of a cell's objects. So a cell is cut in boxes, whose running sums decide most of them, and open boxes are cut
    again until few objects have an edge inside: only these are swept, and rows grow with the objects and with the answer's border. Boxes that are open are kept in checkpoints.
    """
    edge, keys = grid.cell, [*by, *CELL]
    rel = fetch_for_cells(pos, cand, grid, l, by, ticks)
    rel = rel.select(*keys, *((F.col(f"{z}{e}") - F.col(c).cast("long") * edge).alias(f"{z}{e}") for z, c in (("x", "cj"), ("y", "ci")) for e in "ab"), "w")
    conf = int(pos.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    wide, step = 1 << max(4, (edge - 1).bit_length()), 16
    zero = F.lit(0).cast("long")
    open_ = cand.select(*keys, zero.alias("sx"), zero.alias("sy"), zero.alias("base"))
    rows, parts, found, bounded = rel.withColumns({"sx": zero, "sy": zero}), None, [], True
    finest, most = wide, conf
    while True:
        kept = cut(_parted(rows, open_, wide, step, edge, least, keys, parts))
        wide //= step
        finest = wide
        found.append(kept.where("sure").select(*keys, (F.col("sx") * wide).alias("x_lo"), F.least(F.lit(edge), (F.col("sx") + 1) * wide).alias("x_hi"), (F.col("sy") * wide).alias("y_lo"), F.least(F.lit(edge), F.col("sy1") * wide).alias("y_hi")))
        few = F.col("more") <= _LEAF_OBJECTS
        n = kept.where("not sure").agg(F.count_if(few), F.count_if(~few)).first()
        bounded = not by and sum(n) <= 2 * _BROADCAST_CELLS
        boxes = kept.where("not sure").select(*keys, "sx", "sy", "base", few.alias("few"))
        if n[0]:
            leaf = boxes.where("few").drop("few")
            most = max(most, n[0] // 4000)
            found.append(_swept(_met(rel, leaf, wide, edge, keys, bounded), leaf, wide, grid, least, by, max(conf, n[0] // 4000)))
        if not n[1]:
            break
        open_ = boxes.where("not few").drop("few")
        rows, parts = _met(rel, open_, wide, edge, keys, bounded), max(conf, n[1] // 500)
        step = min(wide, 16 if wide >= 512 else 4)
    pieces = found[0]
    for f in found[1:]:
        pieces = pieces.unionByName(f)
    pieces = pieces.repartition(most, *keys).select("*", F.explode(F.expr(f"sequence(x_lo div {finest}L, (x_hi - 1) div {finest}L)")).alias("f"))
    pieces = pieces.withColumns({"x_lo": F.greatest("x_lo", F.col("f") * finest), "x_hi": F.least("x_hi", (F.col("f") + 1) * finest)})
    strip = Window.partitionBy(*keys, "f")
    pieces = pieces.withColumn("s", F.array_sort(F.array_union(F.collect_set("x_lo").over(strip), F.collect_set("x_hi").over(strip))))  # at most a strip's units
    pieces = pieces.select(*keys, "y_lo", "y_hi", F.inline(F.expr("transform(filter(s, v -> v >= x_lo and v < x_hi), v -> struct(v as x_lo, s[array_position(s, v)] as x_hi))")))
    return pieces.select(*keys, *((F.col(f"{z}_{e}") + F.col(c).cast("long") * edge).alias(f"{z}_{e}") for z, c in (("x", "cj"), ("y", "ci")) for e in ("lo", "hi")))


def _bands(pos: DataFrame, cand: DataFrame, grid: GridSpec, l: int, least: int, by: tuple[str, ...], ticks: int) -> DataFrame:
    """``[by...], t, ci, cj, sx, x_lo, x_hi, low, ys, ds``: what is left to sweep of the cells of ``cand(.., tile)`` once bounds have decided what they can, see ``Boxes.events``.

    ``x_lo``, ``x_hi`` and ``low`` are lists of a row's X pieces, ``ys`` its Y stops and ``ds`` what the counts change by at those that aren't its ends.
    """
    edge, half = grid.cell, l // 2
    keys = [*by, *CELL]
    names = [*keys, "sx", "x_lo", "x_hi", "low", "ys", "ds"]
    out = None
    for tile in (_TILE_CELLS, 1):
        own = cand.where(F.col("tile") == tile)
        asked = own.select(*by, "t", F.expr(f"cast(ci div {tile} as int)").alias("ti"), F.expr(f"cast(cj div {tile} as int)").alias("tj"), F.struct("ci", "cj").alias("cell"))
        asked = asked.groupBy(*by, *_TILE).agg(F.collect_list("cell").alias("cells"))  # at most a tile's cells
        tiles = asked.count()
        if tile == 1 and not tiles:
            break

        def run(left: pa.Table, right: pa.Table) -> pa.Table:
            kinds = [*(right.schema.field(k).type for k in [*by, "t"]), pa.int32(), pa.int32(), pa.int64(), *[pa.list_(pa.int64())] * 5]
            some = []
            if len(left) and len(right):
                seen = _seen(left, right, edge, half, tile)
                for c in right.column("cells")[0].as_py():
                    rects, bounds = seen(c["ci"], c["cj"])
                    sx, (wx, *xs), (n, ys, m, ds) = Boxes(*rects, bounds).events(least)
                    first = [*(right.column(k)[0].as_py() for k in [*by, "t"]), c["ci"], c["cj"]]
                    lists = [pa.ListArray.from_arrays(np.append(0, np.cumsum(k)).astype(np.int32), v.astype(np.int64)) for k, v in (*((wx, x) for x in xs), (n, ys), (m, ds))]
                    some.append(pa.Table.from_arrays([*(pa.array([v] * len(sx), k) for v, k in zip(first, kinds)), pa.array(sx.astype(np.int64)), *lists], names))
            return pa.concat_tables(some).combine_chunks() if some else pa.Table.from_arrays([pa.array([], k) for k in kinds], names)

        lists = ", ".join(f"{n} array<long>" for n in names[-5:])
        parts = max(int(pos.sparkSession.conf.get("spark.sql.shuffle.partitions")), tiles // 2)
        got = _shared(pos, asked, grid, l, tile, by, ticks, parts).applyInArrow(run, f"{_struct([cand.schema[b] for b in by], [*CELL, 'sx'])}, {lists}")
        out = got if out is None else out.unionByName(got)
    return out


def _band_sweep(bands: DataFrame, least: int, by: tuple[str, ...], parts: int) -> DataFrame:
    """Dense runs of each X piece of ``bands``: running sums along Y of what counts change by, and the next stop at which they cross the threshold."""
    keys = [*by, *CELL]
    rows = bands.repartition(parts, *keys, "sx").select("*", F.inline(F.arrays_zip(F.col("x_lo").alias("a"), F.col("x_hi").alias("b"), F.col("low").alias("c"))).alias("xa", "xb", "first"))
    last = F.expr("array(-first - aggregate(ds, 0L, (s, d) -> s + d))")
    ev = rows.select(*keys, "sx", F.col("xa").alias("x_lo"), F.col("xb").alias("x_hi"), F.inline(F.arrays_zip("ys", F.concat(F.array("first"), "ds", last))).alias("y_lo", "d"))
    piece = Window.partitionBy("x_lo", *keys, "sx", "x_hi").orderBy("y_lo")
    ev = ev.select("*", (F.sum("d").over(piece.rangeBetween(Window.unboundedPreceding, Window.currentRow)) >= least).alias("dense"))
    ev = ev.select("*", F.lag("dense", 1, False).over(piece).alias("before")).where("dense != before")
    return ev.select(*keys, "x_lo", "x_hi", "y_lo", F.lead("y_lo").over(piece).alias("y_hi"), "dense").where("dense").drop("dense")


def refine_window(pos: DataFrame, cand: DataFrame, grid: GridSpec, l: int, least: int, by: tuple[str, ...] = (), ticks: int = 1) -> DataFrame:
    """The sweep in window functions: ``[by...], t, ci, cj, x_lo, x_hi, y_lo, y_hi``, dense runs of each X piece between neighbouring stops of ``cand(.., n_exp, tile)``, joined along x.

    Rows of pieces times the objects active on them would grow with the square of a cell's objects. So objects are sent packed, bounds decide in the task where a cell is dense
    throughout or nowhere, and running sums sweep the strip between: rows grow with the answer's border. Cells that a task can't hold go to tasks box by box.
    """
    keys = (*by, *CELL)
    most = F.col("n_exp") > (TASK_OBJECTS if grid.cell <= _WIDE_CELL else min(TASK_OBJECTS, _WIDE_CELL // 2))
    few, many = cand.where(~most), cand.where(most)
    parts = max(int(pos.sparkSession.conf.get("spark.sql.shuffle.partitions")), few.count() // 4)
    out = join_along(_band_sweep(_bands(pos, few, grid, l, least, by, ticks), least, by, parts), list(keys), "x")
    return out if many.isEmpty() else out.unionByName(coalesce_rects(_refine_boxes(pos, many, grid, l, least, by, ticks), keys))


def _struct(by_schema: list, names: list[str]) -> str:
    return ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in by_schema] + [f"{n} {'int' if n in ('t', 'ci', 'cj', 'ti', 'tj') else 'long'}" for n in names])


def _columns(table: pa.Table, names: list[str]) -> list[np.ndarray]:
    return [table.column(n).to_numpy() for n in names]


def refine_arrow(fetched: DataFrame, grid: GridSpec, least: int, by: tuple[str, ...] = ()) -> DataFrame:
    """Dense rectangles of each cell, joined along y and then x inside the cell. Memory is bounded by columns held at a time, not by the cell's objects squared."""
    edge = grid.cell
    keys = [*by, *CELL]

    def cell(table: pa.Table) -> pa.Table:
        ci, cj = table.column("ci")[0].as_py(), table.column("cj")[0].as_py()
        got = dense_pieces(*_columns(table, ["xa", "xb", "ya", "yb", "w"]), (cj * edge, (cj + 1) * edge, ci * edge, (ci + 1) * edge), least)
        n = len(got[0])
        first = [pa.array([table.column(k)[0].as_py()] * n, table.schema.field(k).type) for k in keys]
        return pa.Table.from_arrays([*first, *(pa.array(g.astype(np.int64)) for g in got)], [*keys, "x_lo", "x_hi", "y_lo", "y_hi"])

    schema = _struct([fetched.schema[b] for b in by], [*CELL, "x_lo", "x_hi", "y_lo", "y_hi"])
    return fetched.groupBy(*keys).applyInArrow(cell, schema)


def refine_parts(fetched: DataFrame, cells: DataFrame, grid: GridSpec, least: int, by: tuple[str, ...] = ()) -> DataFrame:
    """``refine_arrow`` for cells of very many objects: ``cells`` has with each cell ``parts``, and the cell is cut in ``parts`` x ``parts`` smaller ones, swept apart.

    An object that covers a part whole only adds to its base count (corners and running sums over the parts, as for a histogram); it is sent to those parts alone in which it has
    an edge, at most about 4 ``parts`` of them. Base counts and these objects already decide most parts; the rest is swept with what the base leaves of the threshold.
    """
    edge = grid.cell
    keys = [*by, *CELL]
    wide = F.expr(f"({edge}L + parts - 1) div parts")
    rows = fetched.withColumn("wide", wide).withColumn("last", F.expr(f"({edge}L - 1) div wide"))
    for z, c in (("x", "cj"), ("y", "ci")):
        lo, hi = F.col(f"{z}a") - F.col(c) * edge, F.col(f"{z}b") - F.col(c) * edge
        rows = rows.withColumns({f"{z}lo": lo, f"{z}hi": hi})
        rows = rows.withColumns({
            f"t{z}0": F.expr(f"{z}lo div wide"), f"t{z}1": F.expr(f"({z}hi - 1) div wide"),
            f"f{z}0": F.expr(f"({z}lo + wide - 1) div wide"), f"f{z}1": F.expr(f"case when {z}hi = {edge} then last + 1 else {z}hi div wide end"),
        })  # touched parts, both ends in; parts covered whole, end out
    whole = "fx0 < fx1 and fy0 < fy1"
    corner = F.inline(F.expr("array(" + ", ".join(f"struct(f{'x'}{a} as sx, fy{b} as sy, {s}w as d)" for a, b, s in ((0, 0, ""), (1, 0, "-"), (0, 1, "-"), (1, 1, ""))) + ")"))
    corners = rows.where(whole).select(*keys, corner).groupBy(*keys, "sx", "sy").agg(F.sum("d").alias("d"))
    inner = f"sx >= fx0 and sx < fx1 and {whole}"
    beside = "concat(case when ty0 < fy0 then sequence(ty0, fy0 - 1) else array() end, case when fy1 <= ty1 then sequence(fy1, ty1) else array() end)"
    some = rows.withColumn("sx", F.explode(F.sequence("tx0", "tx1"))).withColumn("sy", F.explode(F.expr(f"case when {inner} then {beside} else sequence(ty0, ty1) end")))
    side = {"xa": ("xa", "cj", "sx", F.greatest, 0), "xb": ("xb", "cj", "sx", F.least, 1), "ya": ("ya", "ci", "sy", F.greatest, 0), "yb": ("yb", "ci", "sy", F.least, 1)}
    some = some.select(*keys, "sx", "sy", *(f(F.col(v), F.col(c).cast("long") * edge + (F.col(s) + add) * F.col("wide")).alias(n) for n, (v, c, s, f, add) in side.items()), "w")
    some = some.groupBy(*keys, "sx", "sy", "xa", "xb", "ya", "yb").agg(F.sum("w").alias("w"))  # equal rectangles are one
    parts = cells.select(*keys, wide.alias("wide")).withColumn("last", F.expr(f"({edge}L - 1) div wide"))
    parts = parts.withColumn("sx", F.explode(F.expr("sequence(0L, last)"))).withColumn("sy", F.explode(F.expr("sequence(0L, last)")))
    upto = lambda part, order: Window.partitionBy(*keys, part).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    parts = parts.join(corners, [*keys, "sx", "sy"], "left").withColumn("r", F.sum(F.coalesce("d", F.lit(0))).over(upto("sy", "sx"))).withColumn("base", F.sum("r").over(upto("sx", "sy")))
    parts = parts.join(some.groupBy(*keys, "sx", "sy").agg(F.sum("w").alias("more")), [*keys, "sx", "sy"], "left").withColumn("most", F.col("base") + F.coalesce("more", F.lit(0)))
    x0, y0 = F.col("cj").cast("long") * edge + F.col("sx") * F.col("wide"), F.col("ci").cast("long") * edge + F.col("sy") * F.col("wide")
    end = lambda c, s: F.least((F.col(c).cast("long") + 1) * edge, F.col(c).cast("long") * edge + (F.col(s) + 1) * F.col("wide"))
    rect = [x0.alias("x_lo"), end("cj", "sx").alias("x_hi"), y0.alias("y_lo"), end("ci", "sy").alias("y_hi")]
    sure = parts.where(F.col("base") >= least).select(*keys, *rect)
    open_ = parts.where((F.col("base") < least) & (F.col("most") >= least)).select(*keys, "sx", "sy", "base", *rect)

    def part(table: pa.Table) -> pa.Table:
        first = {c: table.column(c)[0].as_py() for c in ("x_lo", "x_hi", "y_lo", "y_hi", "base")}
        got = dense_pieces(*_columns(table, ["xa", "xb", "ya", "yb", "w"]), tuple(first[c] for c in ("x_lo", "x_hi", "y_lo", "y_hi")), least - first["base"])
        names = [pa.array([table.column(k)[0].as_py()] * len(got[0]), table.schema.field(k).type) for k in keys]
        return pa.Table.from_arrays([*names, *(pa.array(g.astype(np.int64)) for g in got)], [*keys, "x_lo", "x_hi", "y_lo", "y_hi"])

    schema = _struct([fetched.schema[b] for b in by], [*CELL, "x_lo", "x_hi", "y_lo", "y_hi"])
    swept = some.join(open_, [*keys, "sx", "sy"]).groupBy(*keys, "sx", "sy").applyInArrow(part, schema)
    return swept.unionByName(sure)


def shared_tiles(cells: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """``cells(.., n_exp)`` with ``tile``, how many cells wide the tile is that fetches for a cell: a cell alone where very many objects can reach one of its tile's cells."""
    tile = Window.partitionBy(*by, "t", F.expr(f"ci div {_TILE_CELLS}"), F.expr(f"cj div {_TILE_CELLS}"))
    return cells.withColumn("tile", F.when(F.max("n_exp").over(tile) > _TILE_OBJECTS, 1).otherwise(_TILE_CELLS))


def _shared(pos: DataFrame, asked: DataFrame, grid: GridSpec, l: int, tile: int, by: tuple[str, ...], ticks: int, parts: int = 0):
    """Objects that can be seen from a tile, with its rows of ``asked(.., ti, tj)``, as a cogroup. Positions are sent, not rectangles, once for a tile's cells, and packed."""
    keys = [*by, *_TILE]
    wide, count = grid.cell * tile, -(-grid.m // tile)
    w = ["w"] if "w" in pos.columns else []
    rows = pos.select(*by, "t", "x", "y", *w, F.explode(_reach("y", l // 2, wide, count)).alias("ti")).select("*", F.explode(_reach("x", l // 2, wide, count)).alias("tj"))
    rows = rows.withColumns({r: F.col(z) - F.col(c) * wide + l // 2 for r, z, c in (("rx", "x", "tj"), ("ry", "y", "ti"))} | {c: F.col(c).cast("int") for c in ("ti", "tj")})
    if not by and count * count * ticks <= _BROADCAST_CELLS:
        rows = rows.join(asked.select(*keys).hint("broadcast"), keys)
    rows = pack(rows, keys, wide + 2 * (l // 2))
    if parts:  # tiles are few and long: none waits behind others
        rows, asked = rows.repartition(parts, *keys), asked.repartition(parts, *keys)
    return rows.groupBy(*keys).cogroup(asked.groupBy(*keys))


def _seen(left: pa.Table, right: pa.Table, edge: int, half: int, tile: int):
    """A function that gives the rectangles, and their weights, from which a cell's points see the objects of ``left``, packed for the tile of ``right``."""
    wide = edge * tile
    x, y, w = unpacked(left.column("pack"), wide + 2 * half)
    x, y = (v + right.column(c)[0].as_py() * wide - half for v, c in ((x, "tj"), (y, "ti")))

    def of(ci: int, cj: int) -> tuple[list[np.ndarray], tuple[int, int, int, int]]:
        x0, y0 = cj * edge, ci * edge
        own = slice(*np.searchsorted(x, [x0 - half + 1, x0 + edge + half]))
        near = (y[own] > y0 - half) & (y[own] < y0 + edge + half)
        px, py = x[own][near], y[own][near]
        return [np.maximum(px - half, x0), np.minimum(px + half, x0 + edge), np.maximum(py - half, y0), np.minimum(py + half, y0 + edge), w[own][near]], (x0, x0 + edge, y0, y0 + edge)

    return of


def refine_shared(pos: DataFrame, cand: DataFrame, grid: GridSpec, l: int, least: int, by: tuple[str, ...] = (), ticks: int = 1, hot: int = 32_768) -> DataFrame:
    """Dense rectangles of the cells of ``cand(.., n_exp, tile)``: ``[by...], t, ci, cj, x_lo, x_hi, y_lo, y_hi``, as ``refine_arrow`` gives them.

    Cells that more than ``hot`` objects can reach are decided in parts, inside the task: see ``coverage.Boxes``.
    """
    edge, half = grid.cell, l // 2
    names = [*by, *CELL, "x_lo", "x_hi", "y_lo", "y_hi"]
    out = None
    for tile in (_TILE_CELLS, 1):
        own = cand.where(F.col("tile") == tile)
        if tile == 1 and own.isEmpty():
            break
        asked = own.select(*by, "t", F.expr(f"cast(ci div {tile} as int)").alias("ti"), F.expr(f"cast(cj div {tile} as int)").alias("tj"), F.struct("ci", "cj", (F.col("n_exp") > hot).alias("hot")).alias("cell"))
        asked = asked.groupBy(*by, *_TILE).agg(F.collect_list("cell").alias("cells"))  # at most a tile's cells

        def run(left: pa.Table, right: pa.Table) -> pa.Table:
            parts: list[list[np.ndarray]] = [[np.zeros(0, np.int64)] for _ in range(6)]
            if len(left) and len(right):
                seen = _seen(left, right, edge, half, tile)
                for c in right.column("cells")[0].as_py():
                    got = dense_pieces(*(r := seen(c["ci"], c["cj"]))[0], r[1], least, c["hot"])
                    for p, v in zip(parts, (np.full(len(got[0]), c["ci"]), np.full(len(got[0]), c["cj"]), *got)):
                        p.append(v)
            cols = [np.concatenate(p) for p in parts]
            first = [pa.array([right.column(k)[0].as_py() if len(right) else None] * len(cols[0]), right.schema.field(k).type) for k in [*by, "t"]]
            return pa.Table.from_arrays([*first, *(pa.array(c, pa.int32()) for c in cols[:2]), *(pa.array(c.astype(np.int64)) for c in cols[2:])], names)

        got = _shared(pos, asked, grid, l, tile, by, ticks).applyInArrow(run, _struct([cand.schema[b] for b in by], [*CELL, "x_lo", "x_hi", "y_lo", "y_hi"]))
        out = got if out is None else out.unionByName(got)
    return out


def measure_shared(pos: DataFrame, asked: DataFrame, grid: GridSpec, l: int, ticks: int = 1) -> DataFrame:
    """``t, qid, label, area``: how much of each rectangle asked about is dense, added up by threshold and label; no dense rectangle is made.

    ``asked(t, ci, cj, tile, qid, least, label, x_lo, x_hi, y_lo, y_hi)``: rectangles inside the cell. One fetch does for all thresholds of a tile's cells.
    """
    edge, half = grid.cell, l // 2
    kind = asked.schema["qid"].dataType.simpleString()
    out = None
    for tile in (_TILE_CELLS, 1):
        own = asked.where(F.col("tile") == tile)
        if tile == 1 and own.isEmpty():
            break
        packed = own.select("t", F.expr(f"cast(ci div {tile} as int)").alias("ti"), F.expr(f"cast(cj div {tile} as int)").alias("tj"), F.struct("ci", "cj", "qid", "least", "label", "x_lo", "x_hi", "y_lo", "y_hi").alias("piece"))
        packed = packed.groupBy(*_TILE).agg(F.collect_list("piece").alias("pieces"))  # bounded by the answers, whatever the number of objects

        def run(left: pa.Table, right: pa.Table) -> pa.Table:
            total: dict[tuple, int] = {}
            if len(left) and len(right):
                seen = _seen(left, right, edge, half, tile)
                cells: dict[tuple, list[dict]] = {}
                for p in right.column("pieces")[0].as_py():
                    cells.setdefault((p["ci"], p["cj"]), []).append(p)
                for (ci, cj), pieces in cells.items():
                    cuts = [np.unique([p[s] for p in pieces for s in (f"{z}_lo", f"{z}_hi")]) for z in "xy"]
                    boxes = Boxes(*(r := seen(ci, cj))[0], r[1], *cuts)
                    at = [dict(zip(c.tolist(), np.searchsorted(b, np.searchsorted(s, c)).tolist())) for c, s, b in zip(cuts, (boxes.xs, boxes.ys), (boxes.bx, boxes.by))]
                    leasts = sorted({p["least"] for p in pieces})
                    areas = dict(zip(leasts, boxes.areas(leasts)))
                    for p in pieces:
                        key = (p["qid"], p["label"])
                        part = areas[p["least"]][at[0][p["x_lo"]] : at[0][p["x_hi"]], at[1][p["y_lo"]] : at[1][p["y_hi"]]]
                        total[key] = total.get(key, 0) + int(part.sum())
            t = right.column("t")[0].as_py() if len(right) else None
            cols = ([t] * len(total), [k[0] for k in total], [k[1] for k in total], list(total.values()))
            return pa.Table.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.int32(), right.schema.field("pieces").type.value_type.field("qid").type, pa.int32(), pa.int64()))], ["t", "qid", "label", "area"])

        got = _shared(pos, packed, grid, l, tile, (), ticks).applyInArrow(run, f"t int, qid {kind}, label int, area long")
        out = got if out is None else out.unionByName(got)
    return out.groupBy("t", "qid", "label").agg(F.sum("area").alias("area"))


def refine_tiles(pos: DataFrame, cand: DataFrame, grid: GridSpec, l: int, least: int, tile: int = 4) -> DataFrame:
    """Tile sweep: ``tile`` x ``tile`` cells share one fetch, and cells that are no candidates are masked. An object is copied to fewer groups when tiles are about ``l`` wide."""
    edge, m = grid.cell, grid.m
    wide = edge * tile
    inside = cand.select("t", F.expr(f"ci div {tile}").cast("int").alias("ti"), F.expr(f"cj div {tile}").cast("int").alias("tj"), "ci", "cj")
    asked = inside.groupBy("t", "ti", "tj").agg(F.collect_list(F.struct("ci", "cj")).alias("cells"))  # at most tile² of them
    rows = spread(pos, l, wide, -(-m // tile)).withColumnsRenamed({"ci": "ti", "cj": "tj"}).join(asked.select("t", "ti", "tj"), ["t", "ti", "tj"])

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[list] = [[] for _ in range(7)]
        if len(left) and len(right):
            xa, xb, ya, yb, w = _columns(left, ["xa", "xb", "ya", "yb", "w"])
            t = right.column("t")[0].as_py()
            for c in right.column("cells")[0].as_py():
                x0, y0 = c["cj"] * edge, c["ci"] * edge
                own = (xa < x0 + edge) & (xb > x0) & (ya < y0 + edge) & (yb > y0)
                clipped = [np.maximum(xa[own], x0), np.minimum(xb[own], x0 + edge), np.maximum(ya[own], y0), np.minimum(yb[own], y0 + edge)]
                got = dense_pieces(*clipped, w[own], (x0, x0 + edge, y0, y0 + edge), least)
                for o, v in zip(out, ([t] * len(got[0]), [c["ci"]] * len(got[0]), [c["cj"]] * len(got[0]), *(g.tolist() for g in got))):
                    o.extend(v)
        kinds = [pa.int32()] * 3 + [pa.int64()] * 4
        return pa.Table.from_arrays([pa.array(o, k) for o, k in zip(out, kinds)], [*CELL, "x_lo", "x_hi", "y_lo", "y_hi"])

    return rows.groupBy("t", "ti", "tj").cogroup(asked.groupBy("t", "ti", "tj")).applyInArrow(run, _struct([], [*CELL, "x_lo", "x_hi", "y_lo", "y_hi"]))


def cell_mass(fetched: DataFrame, grid: GridSpec, least: int) -> DataFrame:
    """Per cell: ``mass`` (count times area over all pieces), ``area`` of the dense pieces and ``pieces``, their number before joining."""
    edge = grid.cell

    def cell(table: pa.Table) -> pa.Table:
        t, ci, cj = (table.column(k)[0].as_py() for k in CELL)
        got = mass_and_area(*_columns(table, ["xa", "xb", "ya", "yb", "w"]), (cj * edge, (cj + 1) * edge, ci * edge, (ci + 1) * edge), least)
        return pa.Table.from_arrays([pa.array([v], k) for v, k in zip((t, ci, cj, *got), [pa.int32()] * 3 + [pa.int64()] * 3)], [*CELL, "mass", "area", "pieces"])

    return fetched.groupBy(*CELL).applyInArrow(cell, _struct([], [*CELL, "mass", "area", "pieces"]))


def refine(fetched: DataFrame, grid: GridSpec, least: int, impl: str = "arrow", by: tuple[str, ...] = ()) -> DataFrame:
    """Dense rectangles of the fetched cells: ``[by...], t, ci, cj, x_lo, x_hi, y_lo, y_hi``. ``window`` gives raw pieces, to be joined by ``coalesce_rects``."""
    if impl == "arrow":
        return refine_arrow(fetched, grid, least, by)
    return y_sweep(x_bands(fetched, grid, least, by), grid, least, by).drop("n")
