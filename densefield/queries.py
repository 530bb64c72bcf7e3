"""Registered queries of the dense-region methods: one thin wrapper per method, variant, baseline, measure or operator, and its DuckDB statement.

Defaults: objects of the orders carrier at tick 0, squares of 40 miles, relative threshold 3, 100 x 100 counters, 20 x 20 polynomials of degree 5.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .config import Domain, GridSpec, Horizon, PolySpec, abs_rho, min_count
from .functions import scalar
from .operators import baselines, blocks, bnb, cheb, filtering, histogram, measures, motion, rangejoin, regions, sweep
from .operators.regions import RECT
from .plans import api, experiments
from .plans import sqltext as S
from .sources import carriers
from .streaming import maintain

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}
L, REL, GRID, POLY = 40_000, 3, GridSpec(), PolySpec()
MAX_TICK = 45


def _register(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        _QUERIES[name] = f
        if sql is not None:
            _SQL[name] = sql
        return f

    return add


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


def _objs(spark: SparkSession, d: str, name: str = "orders") -> DataFrame:
    return carriers.carrier(spark, d, name)


def _count(objs: DataFrame, rel: float = REL, l: int = L, dom: Domain = Domain()) -> int:
    return min_count(abs_rho(rel, objs.count(), dom), l)


def _bound(objs: DataFrame, rel: float = REL, l: int = L) -> float:
    return float(abs_rho(rel, objs.count()) * l * l)


def _cells(spark: SparkSession, d: str, t: int = 0, l: int = L, rel: float = REL, how: str = "window") -> DataFrame:
    objs = _objs(spark, d)
    return filtering.filter_step(objs, GRID, l, t, _count(objs, rel, l), how)


def _fetched(spark: SparkSession, d: str, rel: float = REL) -> DataFrame:
    objs = _objs(spark, d)
    cells = filtering.filter_step(objs, GRID, L, 0, _count(objs, rel))
    return sweep.fetch_for_cells(motion.positions_at(objs, 0), cells.where("status = 'candidate'"), GRID, L)


def _with(ctes: str, select: str) -> str:
    return f"WITH {ctes} {select}"


# --- carriers and motion

for _name in carriers.CARRIERS:
    _register(f"carrier_{_name}", f"SELECT oid, ref_t, x, y, vx, vy FROM ({carriers.carrier_sql(_name)})")(lambda spark, d, n=_name: _objs(spark, d, n).select("oid", "ref_t", "x", "y", "vx", "vy"))


@_register("carrier_embeddings", carriers.EMBEDDING_SQL)
def _(spark, d):
    return carriers.embedding_plane(spark, d)


@_register("positions_at", _with(S.positions(t=10), "SELECT oid, x, y FROM pos"))
def _(spark, d):
    return motion.positions_at(_objs(spark, d), 10).select("oid", "x", "y")


@_register("trajectories", f"WITH c AS ({carriers.carrier_sql()}) SELECT oid, t, px AS x, py AS y FROM (SELECT oid, CAST(t AS INT) AS t, x + vx * (t - ref_t) AS px, y + vy * (t - ref_t) AS py FROM c, range(11) r(t)) WHERE px >= 0 AND px < {S.EDGE} AND py >= 0 AND py < {S.EDGE}")
def _(spark, d):
    return motion.trajectories(_objs(spark, d), 0, 10)


@_register("speed_heading", f"WITH c AS ({carriers.carrier_sql()}) SELECT oid, round(sqrt(CAST(vx AS DOUBLE) * vx + CAST(vy AS DOUBLE) * vy), 6) AS speed, CAST(CASE WHEN vy >= 0 AND vx > vy THEN 0 WHEN vx > 0 AND vy >= vx THEN 1 WHEN vx <= 0 AND vy > -vx THEN 2 WHEN vy > 0 AND -vx >= vy THEN 3 WHEN vy <= 0 AND vx < vy THEN 4 WHEN vx < 0 AND vy <= vx THEN 5 WHEN vx >= 0 AND -vy > vx THEN 6 ELSE 7 END AS INT) AS octant FROM c")
def _(spark, d):
    return _objs(spark, d).select("oid", F.round(scalar.speed("vx", "vy"), 6).alias("speed"), scalar.heading_octant("vx", "vy").alias("octant"))


@_register("morton_keys", _with(S.positions(), "SELECT oid, CAST(list_sum(list_transform(range(16), lambda b: (((x // 10000) >> b) & 1) * (1::BIGINT << CAST(2 * b AS INT)) + (((y // 10000) >> b) & 1) * (1::BIGINT << CAST(2 * b + 1 AS INT)))) AS BIGINT) AS key FROM pos"))
def _(spark, d):
    return motion.positions_at(_objs(spark, d), 0).select("oid", scalar.morton(scalar.floor_div("x", 10_000), scalar.floor_div("y", 10_000)).alias("key"))


# --- definitions

_LATTICE = {50: 20, 10: 100}


def _lattice(spark: SparkSession, miles: int) -> DataFrame:
    n = _LATTICE[miles]
    return spark.range(n * n).select(F.lit(0).alias("t"), (F.expr(f"id % {n}") * miles * 1000).alias("px"), (F.expr(f"id div {n}") * miles * 1000).alias("py"))


def _probe_sql(miles: int, l: int) -> str:
    n = _LATTICE[miles]
    return f"{S.positions()}, probe AS (SELECT i * {miles * 1000} AS px, j * {miles * 1000} AS py FROM range({n}) a(i), range({n}) b(j)), seen AS (SELECT px, py, count(oid) AS n FROM probe LEFT JOIN pos ON x > px - {l // 2} AND x <= px + {l // 2} AND y > py - {l // 2} AND y <= py + {l // 2} GROUP BY ALL)"


for _l in (40_000, 60_000):
    _register(f"point_density_probe_{_l // 1000}", _with(_probe_sql(50, _l), "SELECT * FROM seen"))(lambda spark, d, l=_l: rangejoin.point_density(motion.positions_at(_objs(spark, d), 0), _lattice(spark, 50), l).select("px", "py", "n"))


@_register("dense_points_lattice", _with(_probe_sql(10, L), f"SELECT px, py FROM seen WHERE n >= {S.least(L, REL)}"))
def _(spark, d):
    objs = _objs(spark, d)
    seen = rangejoin.point_density(motion.positions_at(objs, 0), _lattice(spark, 10), L)
    return seen.where(F.col("n") >= _count(objs)).select("px", "py")


_HUBS = "SELECT q AS rid, 50000 + ((7 * q) % 25) * 37500 - 20000 AS x_lo, 50000 + ((7 * q) % 25) * 37500 + 20000 AS x_hi, 50000 + ((11 * q + 3) % 25) * 37500 - 20000 AS y_lo, 50000 + ((11 * q + 3) % 25) * 37500 + 20000 AS y_hi"


def _hubs(spark: SparkSession) -> DataFrame:
    q = F.col("id")
    at = {"x": 50000 + (7 * q % 25) * 37500, "y": 50000 + ((11 * q + 3) % 25) * 37500}
    return spark.range(25).select(q.alias("rid"), *((at[z] + s).alias(f"{z}_{n}") for z in "xy" for n, s in (("lo", -20000), ("hi", 20000))))


@_register("region_density", _with(f"{S.positions()}, hub AS ({_HUBS} FROM range(25) r(q))", "SELECT rid, count(oid) AS n, round(count(oid) / 1600.0, 6) AS per_mile FROM hub LEFT JOIN pos ON x >= x_lo AND x < x_hi AND y >= y_lo AND y < y_hi GROUP BY rid"))
def _(spark, d):
    got = rangejoin.region_density(motion.positions_at(_objs(spark, d), 0), _hubs(spark), 40_000)
    return got.select("rid", "n", F.round(F.col("n") / 1600.0, 6).alias("per_mile"))


@_register("relative_threshold", f"WITH carrier AS ({carriers.carrier_sql()}) SELECT CAST(rel AS INT) AS rel, round(count(*) * rel / 1e6, 9) AS per_mile, CAST((count(*) * rel * 1600 + 999999) // 1000000 AS BIGINT) AS min_count FROM carrier, range(1, 6) r(rel) GROUP BY rel")
def _(spark, d):
    n = _objs(spark, d).agg(F.count(F.lit(1)).alias("n"))
    rows = spark.range(1, 6).select(F.col("id").cast("int").alias("rel")).join(F.broadcast(n))
    return rows.select("rel", F.round(F.col("n") * F.col("rel") / 1e6, 9).alias("per_mile"), F.expr("(n * rel * 1600 + 999999) div 1000000").alias("min_count"))


# --- histograms and the filter step


@_register("histogram_now", _with(S.positions(), "SELECT CAST(0 AS INT) AS t, CAST(y // 10000 AS INT) AS ci, CAST(x // 10000 AS INT) AS cj, count(*) AS n FROM pos GROUP BY ALL"))
def _(spark, d):
    return histogram.build_histogram(_objs(spark, d))


@_register("histogram_horizon", f"WITH c AS ({carriers.carrier_sql()}) SELECT t, CAST(py // 10000 AS INT) AS ci, CAST(px // 10000 AS INT) AS cj, count(*) AS n FROM (SELECT CAST(t AS INT) AS t, x + vx * (t - ref_t) AS px, y + vy * (t - ref_t) AS py FROM c, range(31) r(t)) WHERE px >= 0 AND px < {S.EDGE} AND py >= 0 AND py < {S.EDGE} GROUP BY ALL")
def _(spark, d):
    return histogram.build_histogram(_objs(spark, d), GRID, 0, 30)


@_register("histogram_by_priority", _with(S.positions(), "SELECT o_orderpriority, CAST(y // 10000 AS INT) AS ci, CAST(x // 10000 AS INT) AS cj, count(*) AS n FROM pos GROUP BY ALL"))
def _(spark, d):
    return histogram.build_histogram(_objs(spark, d), GRID, 0, by=("o_orderpriority",)).drop("t")


_UPDATES = f"""ev AS MATERIALIZED ({carriers.carrier_sql('events')}), paired AS (SELECT *, lag(ref_t) OVER w AS o_t, lag(x) OVER w AS o_x, lag(y) OVER w AS o_y, lag(vx) OVER w AS o_vx, lag(vy) OVER w AS o_vy FROM ev WINDOW w AS (PARTITION BY oid ORDER BY ref_t, event_id)),
ups AS MATERIALIZED (SELECT 1 AS w, ref_t AS now, ref_t, x, y, vx, vy, ref_t + 30 AS last FROM paired UNION ALL SELECT -1, ref_t, o_t, o_x, o_y, o_vx, o_vy, o_t + 30 FROM paired WHERE o_t IS NOT NULL AND o_t + 30 >= ref_t),
moved AS (SELECT w, now, t, x + vx * (t - ref_t) AS x, y + vy * (t - ref_t) AS y FROM (SELECT *, unnest(range(now, last + 1)) AS t FROM ups)),
inside AS MATERIALIZED (SELECT w, now, CAST(t AS INT) AS t, x, y FROM moved WHERE x >= 0 AND x < {S.EDGE} AND y >= 0 AND y < {S.EDGE})"""


@_register("histogram_updates", _with(_UPDATES, f"SELECT t, CAST(y // 10000 AS INT) AS ci, CAST(x // 10000 AS INT) AS cj, CAST(sum(w) AS BIGINT) AS delta FROM inside WHERE now = {MAX_TICK} GROUP BY ALL HAVING sum(w) <> 0"))
def _(spark, d):
    ups = motion.pair_updates(_objs(spark, d, "events")).where(F.col("now") == MAX_TICK)
    return histogram.histogram_deltas(ups).withColumnRenamed("n", "delta")


@_register("histogram_replay", _with(_UPDATES, f"SELECT t, CAST(y // 10000 AS INT) AS ci, CAST(x // 10000 AS INT) AS cj, CAST(sum(w) AS BIGINT) AS n FROM inside WHERE now <= {MAX_TICK} AND t >= {MAX_TICK} GROUP BY ALL HAVING sum(w) <> 0"))
def _(spark, d):
    ups = motion.pair_updates(_objs(spark, d, "events")).where(F.col("now") <= MAX_TICK)
    # two steps, as a stream would take them
    first = histogram.histogram_deltas(ups.where(F.col("now") <= 20))
    return histogram.merge_histogram(first, histogram.histogram_deltas(ups.where(F.col("now") > 20)), MAX_TICK)


for _how, _l in (("window", 40_000), ("window", 50_000), ("window", 60_000), ("prefix", 50_000)):
    _register(f"neighborhood_{_how}_{_l // 1000}", _with(f"{S.positions()}, {S.sums(_l)}", "SELECT * FROM sums"))(lambda spark, d, how=_how, l=_l: histogram.neighborhood_sums(histogram.build_histogram(_objs(spark, d)), GRID, l, how).drop("t"))


@_register("neighborhood_scatter_50", _with(f"{S.positions()}, {S.sums(50_000)}", "SELECT * FROM sums WHERE n_exp > 0"))
def _(spark, d):
    return histogram.neighborhood_sums(histogram.build_histogram(_objs(spark, d)), GRID, 50_000, "scatter").drop("t")


@_register("cell_status", _with(S.filtered(), "SELECT ci, cj, status FROM cells"))
def _(spark, d):
    return _cells(spark, d).select("ci", "cj", "status")


@_register("cell_status_l60_t10", _with(S.filtered(t=10, l=60_000), "SELECT ci, cj, status FROM cells"))
def _(spark, d):
    return _cells(spark, d, 10, 60_000).select("ci", "cj", "status")


@_register("cell_status_workload", _with(f"{S.positions()}, {S.sums(L)}, q AS (SELECT CAST(rel AS INT) AS qid, (SELECT (count(*) * rel * 1600 + 999999) // 1000000 FROM carrier) AS b FROM range(1, 6) r(rel))", "SELECT qid, CASE WHEN n_cons >= b THEN 'accept' WHEN n_exp < b THEN 'reject' ELSE 'candidate' END AS status, count(*) AS cells FROM sums, q GROUP BY ALL"))
def _(spark, d):
    objs = _objs(spark, d)
    n = objs.count()
    q = spark.createDataFrame([(rel, min_count(abs_rho(rel, n), L)) for rel in range(1, 6)], "qid int, min_count long")
    return filtering.filter_step(objs, GRID, L, 0, q).groupBy("qid", "status").agg(F.count(F.lit(1)).alias("cells"))


@_register("query_times", "SELECT o_orderkey AS qid, CAST((o_orderkey * 7919) % 11 AS INT) AS qt FROM orders")
def _(spark, d):
    """One query for each order."""
    h, qid = Horizon(), F.col("o_orderkey")
    return spark.read.parquet(f"{d}/orders.parquet").select(qid.alias("qid"), (qid * 7919 % (h.window + 1)).cast("int").alias("qt"))


@_register("multilevel_filter", _with(f"{S.filtered()}, fine_hist AS (SELECT CAST(y // 5000 AS INT) AS ci, CAST(x // 5000 AS INT) AS cj, count(*) AS n FROM pos GROUP BY ALL), off AS (SELECT i AS di, j AS dj FROM range(-4, 5) a(i), range(-4, 5) b(j)), fine AS (SELECT CAST(h.ci + di AS INT) AS ci, CAST(h.cj + dj AS INT) AS cj, sum(h.n) AS n_exp, sum(CASE WHEN abs(di) < 4 AND abs(dj) < 4 THEN h.n ELSE 0 END) AS n_cons FROM fine_hist h, off GROUP BY ALL), wanted AS (SELECT CAST(ci * 2 + a AS INT) AS ci, CAST(cj * 2 + b AS INT) AS cj FROM cells, range(2) u(a), range(2) v(b) WHERE status = 'candidate')",
    "SELECT CAST(1 AS INT) AS level, ci, cj, status FROM cells WHERE status <> 'candidate' UNION ALL SELECT CAST(2 AS INT), w.ci, w.cj, CASE WHEN n_cons >= (SELECT b FROM bound) THEN 'accept' WHEN coalesce(n_exp, 0) < (SELECT b FROM bound) THEN 'reject' ELSE 'candidate' END FROM wanted w LEFT JOIN fine f USING (ci, cj)"))
def _(spark, d):
    objs = _objs(spark, d)
    return filtering.multilevel(objs, GRID, L, 0, _count(objs)).drop("t")


# --- refinement


@_register("candidate_fetch", _with(f"{S.filtered()}, {S.fetched(L)}", "SELECT CAST(ci AS INT) AS ci, CAST(cj AS INT) AS cj, count(*) AS objects FROM fetched GROUP BY ALL"))
def _(spark, d):
    return _fetched(spark, d).groupBy("ci", "cj").agg(F.count(F.lit(1)).alias("objects"))


@_register("block_range_query", _with(f"{S.positions(t=10)}, hub AS ({_HUBS} FROM range(25) r(q)), moved AS (SELECT oid, x + vx * 10 AS x, y + vy * 10 AS y FROM carrier)", "SELECT rid, oid FROM hub JOIN moved ON x >= x_lo AND x < x_hi AND y >= y_lo AND y < y_hi"))
def _(spark, d):
    return blocks.range_query(_objs(spark, d), _hubs(spark), 10)


@_register("x_stops", _with(f"{S.filtered()}, {S.fetched(L)}, {S.stops()}", "SELECT CAST(ci AS INT) AS ci, CAST(cj AS INT) AS cj, x_lo, x_hi FROM xpieces"))
def _(spark, d):
    return sweep.x_stops(_fetched(spark, d), GRID).drop("t")


@_register("band_counts", _with(f"{S.filtered(rel=5)}, {S.fetched(L)}, {S.stops()}, {S.pieces('(SELECT b FROM bound)')}", "SELECT DISTINCT CAST(ci AS INT) AS ci, CAST(cj AS INT) AS cj, x_lo, CAST(band AS BIGINT) AS band FROM bands WHERE band >= (SELECT b FROM bound)"))
def _(spark, d):
    least = _count(_objs(spark, d), 5)
    return sweep.band_counts(_fetched(spark, d, 5), GRID, least).select("ci", "cj", "x_lo", "band")


_AREA_SQL = "SELECT CAST(ci AS INT) AS ci, CAST(cj AS INT) AS cj, count(*) AS rects, CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS area FROM swept_rects GROUP BY ALL"


def _area(rects: DataFrame) -> DataFrame:
    return rects.groupBy("ci", "cj").agg(F.count(F.lit(1)).alias("rects"), F.sum(scalar.rect_area()).alias("area"))


for _impl in ("window", "arrow"):
    _register(f"refine_area_{_impl}", _with(S.exact(rel=5), _AREA_SQL))(lambda spark, d, impl=_impl: _area(api.exact_regions(_objs(spark, d), _count(_objs(spark, d), 5), L, impl=impl, refined_only=True)))


@_register("refine_area_tile", _with(S.exact(rel=5), _AREA_SQL))
def _(spark, d):
    objs = _objs(spark, d)
    least = _count(objs, 5)
    cand = filtering.filter_step(objs, GRID, L, 0, least).where("status = 'candidate'")
    return _area(sweep.refine_tiles(motion.positions_at(objs, 0), cand, GRID, L, least))


@_register("refine_area_two_levels", _with(S.exact(rel=5), "SELECT CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS area FROM exact"))
def _(spark, d):
    objs = _objs(spark, d)
    least = _count(objs, 5)
    cells, grid = filtering.finest(filtering.multilevel(objs, GRID, L, 0, least), GRID, 2)
    pieces = sweep.refine(sweep.fetch_for_cells(motion.positions_at(objs, 0), cells.where("status = 'candidate'"), grid, L), grid, least)
    both = pieces.select(*RECT).unionByName(regions.accepted_rects(cells.where("status = 'accept'"), grid).select(*RECT))
    return both.agg(F.sum(scalar.rect_area()).alias("area"))


_RECT_SQL = "SELECT x_lo, x_hi, y_lo, y_hi FROM exact"


@_register("exact_regions", _with(S.exact(), _RECT_SQL))
def _(spark, d):
    objs = _objs(spark, d)
    return api.dense_regions(objs, L, rel_rho=REL).select(*RECT)


@_register("exact_regions_lineitem", _with(S.exact("lineitem", rel=5), _RECT_SQL))
def _(spark, d):
    objs = _objs(spark, d, "lineitem")
    return api.dense_regions(objs, L, rel_rho=5).select(*RECT)


def _by_sql(name: str, column: str, values: tuple[str, ...], rel: int) -> str:
    one = lambda v: f"SELECT '{v}' AS {column}, count(*) AS rects, CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS area FROM (WITH {S.exact(name, rel=rel, where=f'{column} = {chr(39)}{v}{chr(39)}')} SELECT * FROM exact) HAVING count(*) > 0"
    return " UNION ALL ".join(one(v) for v in values)


def _by(spark: SparkSession, d: str, name: str, column: str, rel: int, method: str = "exact") -> DataFrame:
    got = api.dense_regions(_objs(spark, d, name), L, rel_rho=rel, by=(column,), method=method)
    return got.groupBy(column).agg(F.count(F.lit(1)).alias("rects"), F.sum(scalar.rect_area()).alias("area"))


@_register("exact_by_priority", _by_sql("orders", "o_orderpriority", ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"), 1))
def _(spark, d):
    return _by(spark, d, "orders", "o_orderpriority", 1)


@_register("exact_by_returnflag", _by_sql("lineitem", "l_returnflag", ("A", "N", "R"), 2))
def _(spark, d):
    return _by(spark, d, "lineitem", "l_returnflag", 2)


@_register("exact_by_event_type")
def _(spark, d):
    objs = motion.last_reports(_objs(spark, d, "events"), MAX_TICK)
    got = api.dense_regions(objs, 200_000, MAX_TICK, rel_rho=0.5, by=("event_type",), grid=GridSpec(20))
    return got.groupBy("event_type").agg(F.count(F.lit(1)).alias("rects"), F.sum(scalar.rect_area()).alias("area"))


@_register("exact_filter_levels", _with(S.exact(), "SELECT CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS area FROM exact"))
def _(spark, d):
    return api.dense_regions(_objs(spark, d), L, rel_rho=REL, filter_levels=2).agg(F.sum(scalar.rect_area()).alias("area"))


@_register("exact_in_parts", _with(S.exact(), "SELECT CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS area FROM exact"))
def _(spark, d):
    """Every cell that more than 100 objects can reach is decided in parts: the same rectangles."""
    objs = _objs(spark, d)
    return api.exact_regions(objs, _count(objs), L, hot=100).agg(F.sum(scalar.rect_area()).alias("area"))


_HALO_POS = f"carrier AS MATERIALIZED ({carriers.carrier_sql()}), pos AS MATERIALIZED (SELECT * FROM (SELECT * EXCLUDE (x, y), x + vx * 30 AS x, y + vy * 30 AS y FROM carrier) WHERE x >= -20000 AND x < {S.EDGE + 20_000} AND y >= -20000 AND y < {S.EDGE + 20_000})"


@_register("point_density_halo", _with(f"{_HALO_POS}, edge AS (SELECT i * 10000 AS px, j * {S.EDGE - 1} AS py FROM range(100) a(i), range(2) b(j))", "SELECT px, py, count(oid) AS n FROM edge LEFT JOIN pos ON x > px - 20000 AND x <= px + 20000 AND y > py - 20000 AND y <= py + 20000 GROUP BY ALL"))
def _(spark, d):
    """Points on the domain's lower and upper edge, with objects that have just left it."""
    pos = motion.positions_at(_objs(spark, d), 30, outside="halo", halo=L // 2)
    edge = spark.range(200).select(F.lit(30).alias("t"), (F.expr("id % 100") * 10_000).alias("px"), (F.expr("id div 100") * (S.EDGE - 1)).alias("py"))
    return rangejoin.point_density(pos, edge, L).select("px", "py", "n")


@_register("cell_status_halo", _with(f"{_HALO_POS}, bound AS MATERIALIZED (SELECT {S.least(L, REL)} AS b), cell AS (SELECT CAST(i AS INT) AS ci, CAST(j AS INT) AS cj FROM range(100) a(i), range(100) b(j)), hist AS (SELECT CAST(floor(y / 10000.0) AS INT) AS hi, CAST(floor(x / 10000.0) AS INT) AS hj, count(*) AS n FROM pos GROUP BY ALL), near AS (SELECT CAST(hi + di AS INT) AS ci, CAST(hj + dj AS INT) AS cj, sum(n) AS n_exp, sum(CASE WHEN abs(di) < 2 AND abs(dj) < 2 THEN n ELSE 0 END) AS n_cons FROM hist, {S.OFFSETS} o WHERE abs(di) <= 2 AND abs(dj) <= 2 GROUP BY ALL)", "SELECT ci, cj, CASE WHEN coalesce(n_cons, 0) >= (SELECT b FROM bound) THEN 'accept' WHEN coalesce(n_exp, 0) < (SELECT b FROM bound) THEN 'reject' ELSE 'candidate' END AS status FROM cell LEFT JOIN near USING (ci, cj)"))
def _(spark, d):
    objs = _objs(spark, d)
    return filtering.filter_step(objs, GRID, L, 30, _count(objs), outside="halo").select("ci", "cj", "status")


@_register("region_is_dense", _with(f"{S.exact()}, hub AS ({_HUBS} FROM range(25) r(q)), whole AS (SELECT 100 + row_number() OVER (ORDER BY x_lo, y_lo) AS rid, x_lo, x_hi, y_lo, y_hi FROM exact), asked AS (SELECT rid, greatest(x_lo, 0) AS x_lo, least(x_hi, {S.EDGE}) AS x_hi, greatest(y_lo, 0) AS y_lo, least(y_hi, {S.EDGE}) AS y_hi FROM hub UNION ALL SELECT * FROM whole), met AS (SELECT rid, CAST(sum((least(a.x_hi, b.x_hi) - greatest(a.x_lo, b.x_lo)) * (least(a.y_hi, b.y_hi) - greatest(a.y_lo, b.y_lo))) AS BIGINT) AS dense_area FROM asked a JOIN exact b ON a.x_lo < b.x_hi AND b.x_lo < a.x_hi AND a.y_lo < b.y_hi AND b.y_lo < a.y_hi GROUP BY rid)", "SELECT rid, coalesce(dense_area, 0) AS dense_area, coalesce(dense_area, 0) >= (x_hi - x_lo) * (y_hi - y_lo) AS is_dense FROM asked LEFT JOIN met USING (rid)"))
def _(spark, d):
    """The squares around the hubs, and every rectangle of the exact answer."""
    objs = _objs(spark, d)
    least = _count(objs)
    whole = api.exact_regions(objs, least, L).select((F.row_number().over(Window.orderBy("x_lo", "y_lo")) + 100).cast("long").alias("rid"), *RECT)
    return api.region_is_dense(objs, _hubs(spark).select("rid", *RECT).unionByName(whole), least, L).select("rid", "dense_area", "is_dense")


@_register("exact_no_filter", _with(S.exact(rel=5), "SELECT CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS area FROM exact"))
def _(spark, d):
    objs = _objs(spark, d)
    return api.exact_regions(objs, _count(objs, 5), L, use_filter=False, joined=False).agg(F.sum(scalar.rect_area()).alias("area"))


@_register("mass_conservation", _with(S.positions(), f"SELECT CAST(sum((least(x + 20000, {S.EDGE}) - greatest(x - 20000, 0)) * CAST(least(y + 20000, {S.EDGE}) - greatest(y - 20000, 0) AS HUGEINT)) AS BIGINT) AS mass_pieces, CAST(sum((least(x + 20000, {S.EDGE}) - greatest(x - 20000, 0)) * CAST(least(y + 20000, {S.EDGE}) - greatest(y - 20000, 0) AS HUGEINT)) AS BIGINT) AS mass_objects FROM pos"))
def _(spark, d):
    pos = motion.positions_at(_objs(spark, d), 0)
    half, edge = L // 2, GRID.domain.edge
    own = [F.least(F.col(z) + half, F.lit(edge)) - F.greatest(F.col(z) - half, F.lit(0)) for z in "xy"]
    total = pos.agg(F.sum(own[0] * own[1]).alias("mass_objects"))
    return sweep.cell_mass(sweep.spread(pos, L, GRID.cell, GRID.m), GRID, 1).agg(F.sum("mass").alias("mass_pieces")).join(total)


_TICKS = [f"e{t} AS MATERIALIZED (WITH {S.exact(t=t, rel=5)} SELECT ci, cj, x_lo AS xa, x_hi AS xb, y_lo AS ya, y_hi AS yb FROM cellrects)" for t in range(4)]


@_register("exact_interval_area", _with(f"{', '.join(_TICKS)}, fetched AS MATERIALIZED ({' UNION ALL '.join(f'SELECT * FROM e{t}' for t in range(4))}), {S.stops()}, {S.pieces('1')}", "SELECT CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS area FROM pieces"))
def _(spark, d):
    objs = _objs(spark, d)
    return api.dense_regions_interval(objs, L, 0, 3, rel_rho=5).agg(F.sum(scalar.rect_area()).alias("area"))


_T3 = [S.exact(t=t, rel=5) for t in (0, 3)]
_INTERVAL = (
    f"a AS MATERIALIZED (WITH {_T3[0]} SELECT ci, cj, x_lo, x_hi, y_lo, y_hi FROM cellrects), b AS MATERIALIZED (WITH {_T3[1]} SELECT ci, cj, x_lo, x_hi, y_lo, y_hi FROM cellrects), "
    "two AS (SELECT CAST(sum(greatest(0, least(a.x_hi, b.x_hi) - greatest(a.x_lo, b.x_lo)) * greatest(0, least(a.y_hi, b.y_hi) - greatest(a.y_lo, b.y_lo))) AS BIGINT) AS both_area FROM a JOIN b ON a.ci = b.ci AND a.cj = b.cj), "
    "s AS (SELECT (SELECT CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) FROM a) AS first_area, (SELECT CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) FROM b) AS last_area, both_area FROM two)"
)


@_register("region_algebra", _with(_INTERVAL, "SELECT first_area, last_area, both_area, first_area + last_area - both_area AS union_area, first_area - both_area AS gone_area FROM s"))
def _(spark, d):
    objs = _objs(spark, d)
    least = _count(objs, 5)
    a, b = (api.exact_regions(objs, least, L, t, joined=False).select(*RECT) for t in (0, 3))
    size = lambda df, name: df.agg(F.sum(scalar.rect_area()).cast("long").alias(name))
    out = size(a, "first_area").join(size(b, "last_area")).join(size(regions.intersection(a, b, GRID.cell, ()), "both_area"))
    return out.join(size(regions.union_regions(a.unionByName(b), GRID.cell), "union_area")).join(size(regions.difference(a, b, GRID.cell, ()), "gone_area"))


# --- Chebyshev model

@_register("cheb_basis", _with(f"{S.positions()}, p AS (SELECT oid, 2.0::DOUBLE * (x % {POLY.macro}) / {POLY.macro}::DOUBLE - 1.0::DOUBLE AS x FROM pos)", "SELECT oid, CAST(k AS INT) AS k, round(x, 6) AS x, round(cos(k * acos(x)), 7) + 0.0 AS t, round(cos(k * acos(x)), 7) + 0.0 AS t_cosine FROM p, range(6) r(k)"))
def _(spark, d):
    """The basis at each object's place in its macro cell."""
    xs = motion.positions_at(_objs(spark, d), 0).select("oid", (F.lit(2.0) * (F.col("x") % POLY.macro) / F.lit(float(POLY.macro)) - 1.0).alias("x"))
    vals = F.array(*(F.struct(F.lit(k).alias("k"), scalar.cheb_t(k, F.col("x")).alias("t"), scalar.cheb_t(k, F.col("x"), "cosine").alias("c")) for k in range(6)))
    return xs.select("oid", "x", F.explode(vals).alias("v")).select("oid", F.col("v.k").alias("k"), F.round("x", 6).alias("x"), (F.round("v.t", 7) + 0.0).alias("t"), (F.round("v.c", 7) + 0.0).alias("t_cosine"))


_ONE = PolySpec(g=1)


def _long_sql(poly: PolySpec, keys: str = "") -> str:
    k = f"{keys}, " if keys else ""
    return " UNION ALL ".join(f"SELECT {k}gx, gy, CAST({i} AS INT) AS i, CAST({j} AS INT) AS j, round(a_{i}_{j}, 6) + 0.0 AS a FROM coefs" for i, j in poly.terms)


def _long(coefs: DataFrame, poly: PolySpec) -> DataFrame:
    return cheb.term_rows(coefs, poly).select("gx", "gy", "i", "j", (F.round("a", 6) + 0.0).alias("a"))


@_register("delta_coefficients", _with(f"{S.positions('supplier')}, {S.coefs(L, _ONE, keys='oid')}", _long_sql(_ONE, "oid")))
def _(spark, d):
    got = cheb.build_coefs(_objs(spark, d, "supplier"), _ONE, L, by=("oid",))
    return cheb.term_rows(got, _ONE, ("oid",)).select("oid", "gx", "gy", "i", "j", (F.round("a", 6) + 0.0).alias("a"))


@_register("coef_single", _with(f"{S.positions()}, {S.coefs(L, _ONE)}", _long_sql(_ONE)))
def _(spark, d):
    return _long(cheb.build_coefs(_objs(spark, d), _ONE, L), _ONE)


@_register("coef_grid", _with(f"{S.positions()}, {S.coefs(L)}", _long_sql(POLY)))
def _(spark, d):
    return _long(cheb.build_coefs(_objs(spark, d), POLY, L), POLY)


_EMB = PolySpec(g=1, domain=Domain(2_000_000))


@_register("coef_embeddings", _with(f"{S.positions(sql=carriers.EMBEDDING_SQL, edge=2_000_000)}, {S.coefs(200_000, _EMB)}", _long_sql(_EMB)))
def _(spark, d):
    return _long(cheb.build_coefs(carriers.embedding_plane(spark, d), _EMB, 200_000), _EMB)


@_register("coef_updates", _with(f"{_UPDATES}, pos AS MATERIALIZED (SELECT w, t, x, y FROM inside WHERE now = {MAX_TICK} AND t <= {MAX_TICK} + 2), {S.coefs(L, source='pos', keys='t', weight='w')}", _long_sql(POLY, "t")))
def _(spark, d):
    return _coef_updates(spark, d).where(F.col("t") <= MAX_TICK + 2)


@_register("coef_updates_horizon")
def _coef_updates(spark, d):
    """All ticks that updates at the last tick touch; the SQL above checks the first three."""
    ups = motion.pair_updates(_objs(spark, d, "events")).where(F.col("now") == MAX_TICK)
    return cheb.term_rows(cheb.coef_deltas(ups, POLY, L), POLY).select("t", "gx", "gy", "i", "j", (F.round("a", 6) + 0.0).alias("a"))


def _replayed(spark: SparkSession, d: str, ticks: Column) -> DataFrame:
    """State of early updates merged with later ones, at these ticks."""
    ups = motion.pair_updates(_objs(spark, d, "events")).where(F.col("now") <= MAX_TICK)
    parts = [cheb.coef_deltas(ups.where(c), POLY, L).where(ticks) for c in ("now <= 20", "now > 20")]
    got = cheb.term_rows(cheb.merge_coefs(*parts, MAX_TICK), POLY).select("t", "gx", "gy", "i", "j", (F.round("a", 6) + 0.0).alias("a"))
    return got.where(F.abs("a") > 0.0005)  # what was inserted and deleted again sums to 0 only up to rounding


@_register("coef_replay", _with(f"{_UPDATES}, pos AS MATERIALIZED (SELECT w, t, x, y FROM inside WHERE now <= {MAX_TICK} AND t = {MAX_TICK}), {S.coefs(L, source='pos', weight='w')}", f"SELECT gx, gy, i, j, a FROM ({_long_sql(POLY)}) WHERE abs(a) > 0.0005"))
def _(spark, d):
    return _replayed(spark, d, F.col("t") == MAX_TICK).drop("t")


@_register("coef_replay_horizon")
def _(spark, d):
    """All ticks from the last one on; the SQL above checks the first."""
    return _replayed(spark, d, F.col("t") >= MAX_TICK)


_CENTRES = "centre AS (SELECT CAST(i AS INT) AS ri, CAST(j AS INT) AS rj, (j + 0.5::DOUBLE) * ({e}::DOUBLE / {n}) AS x, (i + 0.5::DOUBLE) * ({e}::DOUBLE / {n}) AS y FROM range({n}) a(i), range({n}) b(j))"


def _surface_sql(n: int) -> str:
    e = POLY.macro
    zx, zy = (f"least(1.0, greatest(-1.0, 2.0::DOUBLE * ({z} - g{z} * {e}) / {e}::DOUBLE - 1.0))" for z in "xy")
    return f"{_CENTRES.format(e=S.EDGE, n=n)}, placed AS (SELECT *, CAST(floor(x / {e}) AS INT) AS gx, CAST(floor(y / {e}) AS INT) AS gy FROM centre), dens AS (SELECT ri, rj, coalesce({S.model(POLY, zx, zy)}, 0) AS d FROM placed LEFT JOIN coefs USING (gx, gy))"


@_register("cheb_density_grid", _with(f"{S.positions()}, {S.coefs(L)}, {_surface_sql(100)}", "SELECT ri, rj, round(d, 6) + 0.0 AS d FROM dens"))
def _(spark, d):
    return cheb.density_surface(cheb.build_coefs(_objs(spark, d), POLY, L), POLY, 100).select("ri", "rj", (F.round("d", 6) + 0.0).alias("d"))


@_register("grid_regions", _with(f"{S.positions()}, {S.coefs(L)}, {_surface_sql(500)}", f"SELECT CAST(ri // 25 AS INT) AS gi, CAST(rj // 25 AS INT) AS gj, count(*) AS dense FROM dens WHERE d >= {S.real_bound(L, REL)} GROUP BY ALL"))
def _(spark, d):
    objs = _objs(spark, d)
    got = cheb.grid_regions(cheb.build_coefs(objs, POLY, L), POLY, _bound(objs))
    return got.groupBy(F.expr("cast(ri div 25 as int)").alias("gi"), F.expr("cast(rj div 25 as int)").alias("gj")).agg(F.count(F.lit(1)).alias("dense"))


_INTERVALS = f"{S.positions()}, iv AS (SELECT oid, 2.0::DOUBLE * greatest(x % {POLY.macro} - {L // 2}, 0) / {POLY.macro}::DOUBLE - 1.0::DOUBLE AS z1, 2.0::DOUBLE * least(x % {POLY.macro} + {L // 2}, {POLY.macro}) / {POLY.macro}::DOUBLE - 1.0::DOUBLE AS z2 FROM pos)"


@_register("interval_bounds", f"WITH {_INTERVALS}, k AS (SELECT oid, i, z1, z2, unnest(range(0, i + 1)) AS k FROM iv, range(1, 6) r(i)), inside AS (SELECT oid, i, bool_or(k % 2 = 1 AND cos(k * pi() / i) BETWEEN z1 AND z2) AS odd, bool_or(k % 2 = 0 AND cos(k * pi() / i) BETWEEN z1 AND z2) AS even, any_value(z1) AS z1, any_value(z2) AS z2 FROM k GROUP BY oid, i) SELECT oid, CAST(i AS INT) AS i, round(CASE WHEN odd THEN -1.0::DOUBLE ELSE least(cos(i * acos(z1)), cos(i * acos(z2))) END, 6) + 0.0 AS lo, round(CASE WHEN even THEN 1.0::DOUBLE ELSE greatest(cos(i * acos(z1)), cos(i * acos(z2))) END, 6) + 0.0 AS hi FROM inside")
def _(spark, d):
    """Bounds on the side of each object's square, as far as it lies in the object's macro cell."""
    at, edge = F.col("x") % POLY.macro, F.lit(float(POLY.macro))
    z1 = F.lit(2.0) * F.greatest(at - L // 2, F.lit(0)) / edge - 1.0
    z2 = F.lit(2.0) * F.least(at + L // 2, F.lit(POLY.macro)) / edge - 1.0
    rows = motion.positions_at(_objs(spark, d), 0).select("oid", z1.alias("z1"), z2.alias("z2"))
    vals = []
    for i in range(1, 6):
        lo, hi = cheb.interval_bounds(i, F.col("z1"), F.col("z2"))
        vals.append(F.struct(F.lit(i).alias("i"), (F.round(lo, 6) + 0.0).alias("lo"), (F.round(hi, 6) + 0.0).alias("hi")))
    return rows.select("oid", F.explode(F.array(*vals)).alias("v")).select("oid", "v.*")


def _poly_bounds_sql() -> str:
    lo = " + ".join(f"least({', '.join(f'a_{i}_{j} * {u} * {v}' for u in ((-1, 1) if i else (1,)) for v in ((-1, 1) if j else (1,)))}, 1e300)" for i, j in POLY.terms)
    hi = " + ".join(f"greatest({', '.join(f'a_{i}_{j} * {u} * {v}' for u in ((-1, 1) if i else (1,)) for v in ((-1, 1) if j else (1,)))}, -1e300)" for i, j in POLY.terms)
    return f"SELECT gx, gy, round({lo}, 6) + 0.0 AS lo, round({hi}, 6) + 0.0 AS hi FROM coefs"


@_register("poly_bounds", _with(f"{S.positions()}, {S.coefs(L)}", _poly_bounds_sql()))
def _(spark, d):
    return cheb.poly_bounds(cheb.build_coefs(_objs(spark, d), POLY, L), POLY).select("gx", "gy", (F.round("lo", 6) + 0.0).alias("lo"), (F.round("hi", 6) + 0.0).alias("hi"))


_LEAF_SQL = f"{S.positions()}, {S.coefs(L)}, {S.leaves(POLY, S.real_bound(L, REL))}"


@_register("bnb_regions", _with(_LEAF_SQL, "SELECT gx, gy, CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS area FROM leaf GROUP BY ALL"))
def _(spark, d):
    objs = _objs(spark, d)
    got = bnb.bnb_nodes(cheb.build_coefs(objs, POLY, L), POLY, _bound(objs)).where("state in ('accept', 'dense')")
    return got.groupBy("gx", "gy").agg(F.sum(scalar.rect_area()).alias("area"))


@_register("bnb_regions_folded", _with(_LEAF_SQL, "SELECT gx, gy, CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS area FROM leaf GROUP BY ALL"))
def _(spark, d):
    objs = _objs(spark, d)
    got = bnb.approx_regions_folded(cheb.build_coefs(objs, POLY, L), POLY, _bound(objs))
    return got.groupBy("gx", "gy").agg(F.sum(scalar.rect_area()).alias("area"))


@_register("bnb_nodes", f"WITH RECURSIVE {S.positions()}, {S.coefs(L)}, {S.nodes(POLY, f'SELECT CAST(rel AS INT) AS rel, (SELECT count(*) FROM carrier) * rel * {L}::DOUBLE * {L} / ({S.EDGE}::DOUBLE * {S.EDGE}) AS bound FROM range(1, 6) r(rel)')} SELECT CAST(level AS INT) AS level, state, count(*) AS nodes, rel FROM judged GROUP BY ALL")
def _(spark, d):
    objs = _objs(spark, d)
    coefs, out = cheb.build_coefs(objs, POLY, L), None
    n = objs.count()
    for rel in range(1, 6):
        one = bnb.bb_profile(coefs, POLY, float(abs_rho(rel, n) * L * L)).withColumn("rel", F.lit(rel))
        out = one if out is None else out.unionByName(one)
    return out


@_register("contours")
def _(spark, d):
    objs = _objs(spark, d)
    return bnb.contours(cheb.build_coefs(objs, POLY, L), POLY, [_bound(objs, r) for r in (1, 3, 5)])




# --- baselines


@_register("dense_cells", _with(f"{S.positions()}, bound AS (SELECT {S.least(L, REL)} AS b)", "SELECT CAST(y // 40000 AS INT) AS ci, CAST(x // 40000 AS INT) AS cj, count(*) AS n FROM pos GROUP BY ALL HAVING count(*) >= (SELECT b FROM bound)"))
def _(spark, d):
    objs = _objs(spark, d)
    return baselines.dense_cells(objs, L, _count(objs))


@_register("dense_cells_right", _with(f"{S.positions()}, bound AS (SELECT {S.least(L, REL)} AS b)", "SELECT CAST(floor((y - 1) / 40000.0) AS INT) AS ci, CAST(floor((x - 1) / 40000.0) AS INT) AS cj, count(*) AS n FROM pos GROUP BY ALL HAVING count(*) >= (SELECT b FROM bound)"))
def _(spark, d):
    objs = _objs(spark, d)
    return baselines.dense_cells(objs, L, _count(objs), closed="right")


@_register("dense_square_anchors", _with(f"{S.positions()}, bound AS (SELECT {S.least(L, REL)} AS b), a AS (SELECT i * 10000 AS ax FROM range(97) r(i)), ax AS (SELECT ax, oid, y FROM a JOIN pos ON x > ax AND x <= ax + 40000), ay AS (SELECT ax, b.ax AS ay, oid FROM ax JOIN a b ON y > b.ax AND y <= b.ax + 40000)", "SELECT ax, ay, count(*) AS n FROM (SELECT ax.ax AS ax, b.ax AS ay FROM ax JOIN a b ON y > b.ax AND y <= b.ax + 40000) GROUP BY ALL HAVING count(*) >= (SELECT b FROM bound)"))
def _(spark, d):
    objs = _objs(spark, d)
    return baselines.square_anchors(objs, L, _count(objs)).drop("t")


_ANCHORS = f"{S.positions()}, bound AS (SELECT {S.least(L, REL)} AS b), line AS (SELECT i * 10000 AS ax FROM range(97) r(i)), col AS (SELECT ax, oid, y FROM line JOIN pos ON x > ax AND x <= ax + 40000), anchor AS MATERIALIZED (SELECT ax, ay, count(*) AS n FROM (SELECT col.ax AS ax, b.ax AS ay FROM col JOIN line b ON y > b.ax AND y <= b.ax + 40000) GROUP BY ALL HAVING count(*) >= (SELECT b FROM bound))"
_STRATEGIES = {"scan_xy": "ax, ay", "scan_yx": "ay, ax", "densest": "n DESC, ax, ay"}


@_register("dense_squares", f"WITH RECURSIVE {_ANCHORS}, {S.squares(_STRATEGIES, L)} SELECT strategy, ax, ay, n FROM chosen")
def _(spark, d):
    objs = _objs(spark, d)
    anchors, out = baselines.square_anchors(objs, L, _count(objs)), None
    for s in ("scan_xy", "scan_yx", "densest"):
        one = baselines.dense_squares(anchors, L, s).select(F.lit(s).alias("strategy"), "ax", "ay", "n")
        out = one if out is None else out.unionByName(one)
    return out


for _mode, _cond in (("optimistic", "status <> 'reject'"), ("pessimistic", "status = 'accept'")):
    _register(f"hist_{_mode}", _with(S.filtered(), f"SELECT CAST(cj AS BIGINT) * 10000 AS x_lo, (CAST(cj AS BIGINT) + 1) * 10000 AS x_hi, CAST(ci AS BIGINT) * 10000 AS y_lo, (CAST(ci AS BIGINT) + 1) * 10000 AS y_hi FROM cells WHERE {_cond}"))(lambda spark, d, mode=_mode: baselines.hist_regions(_cells(spark, d), GRID, mode).select(*RECT))


@_register("centres_dense", _with(f"{S.positions()}, bound AS (SELECT {S.least(L, REL)} AS b), c AS (SELECT CAST(floor((x - 1) / 40000.0) AS BIGINT) * 40000 + 20000 AS px, CAST(floor((y - 1) / 40000.0) AS BIGINT) * 40000 + 20000 AS py, count(*) AS n FROM pos GROUP BY ALL HAVING count(*) >= (SELECT b FROM bound))", "SELECT min(n) AS least, count(*) AS centres, min(n) >= (SELECT b FROM bound) AS all_dense FROM c"))
def _(spark, d):
    objs = _objs(spark, d)
    least = _count(objs)
    cells = baselines.dense_cells(objs, L, least, closed="right")
    centres = cells.select(F.lit(0).alias("t"), (F.col("cj").cast("long") * L + L // 2).alias("px"), (F.col("ci").cast("long") * L + L // 2).alias("py"))
    return baselines.centres_are_dense(objs, centres, L).withColumn("all_dense", F.col("least") >= least)


@_register("dense_squares_rounds", f"WITH RECURSIVE {_ANCHORS}, {S.squares({'densest': _STRATEGIES['densest']}, L)} SELECT ax, ay, n FROM chosen")
def _(spark, d):
    objs = _objs(spark, d)
    return baselines.dense_squares_rounds(baselines.square_anchors(objs, L, _count(objs)), L, "densest").select("ax", "ay", "n")


_EXACT_AREA = "SELECT CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) FROM exact"


@_register("compare_definitions", f"WITH RECURSIVE {S.exact()}, {_ANCHORS.partition('AS b), ')[2]}, {S.squares({k: _STRATEGIES[k] for k in ('scan_xy', 'scan_yx')}, L)}, grid_cells AS (SELECT count(*) AS n FROM (SELECT y // 40000, x // 40000 FROM pos GROUP BY ALL HAVING count(*) >= (SELECT b FROM bound))) SELECT 'dense_cells' AS definition, n AS answers, n * {L * L} AS area FROM grid_cells UNION ALL SELECT 'dense_squares_' || strategy, count(*), count(*) * {L * L} FROM chosen GROUP BY strategy UNION ALL SELECT 'point_density', (SELECT count(*) FROM exact), ({_EXACT_AREA})")
def _(spark, d):
    objs = _objs(spark, d)
    return api.compare_definitions(objs, _count(objs), L)


# --- accuracy and cost

_AREAS = "SELECT '{m}' AS method, CAST({rel} AS INT) AS rel, t AS area_truth, a AS area_answer, CAST({both} AS BIGINT) AS area_both, round((a - {both}) / t::DOUBLE, 6) + 0.0 AS r_fp, round((t - {both}) / t::DOUBLE, 6) + 0.0 AS r_fn FROM (SELECT (SELECT CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) FROM cellrects) AS t, (SELECT CAST(count(*) AS BIGINT) * 100000000 FROM cells WHERE {cond}) AS a)"


def _hist_accuracy_sql() -> str:
    parts = []
    for rel in (3, 5):
        for m, cond, both in (("optimistic", "status <> ''reject''", "t"), ("pessimistic", "status = ''accept''", "a")):
            parts.append(f"(WITH {S.exact(rel=rel)} {_AREAS.format(m=m, rel=rel, both=both, cond=cond.replace(chr(39) * 2, chr(39)))})")
    return "SELECT * FROM (" + " UNION ALL ".join(f"SELECT * FROM {p}" for p in parts) + ")"


@_register("accuracy_hist", _hist_accuracy_sql())
def _(spark, d):
    objs = _objs(spark, d)
    got = experiments.accuracy_sweep(objs, objs.count(), rels=(3, 5), methods=("optimistic", "pessimistic"))
    return got.select("method", F.col("rel").cast("int").alias("rel"), "area_truth", "area_answer", "area_both", (F.round("r_fp", 6) + 0.0).alias("r_fp"), (F.round("r_fn", 6) + 0.0).alias("r_fn"))


def _cheb_accuracy_sql(poly: PolySpec = POLY) -> str:
    return _with(
        f"{S.exact()}, {S.coefs(L, poly)}, {S.leaves(poly, S.real_bound(L, REL))}, "
        "piece AS (SELECT *, unnest(range(x_lo // 10000, (x_hi - 1) // 10000 + 1)) AS cj FROM leaf), piece2 AS (SELECT *, unnest(range(y_lo // 10000, (y_hi - 1) // 10000 + 1)) AS ci FROM piece), "
        "cut AS MATERIALIZED (SELECT ci, cj, greatest(x_lo, cj * 10000) AS x_lo, least(x_hi, (cj + 1) * 10000) AS x_hi, greatest(y_lo, ci * 10000) AS y_lo, least(y_hi, (ci + 1) * 10000) AS y_hi FROM piece2), "
        "s AS (SELECT (SELECT CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) FROM cellrects) AS t, (SELECT CAST(coalesce(sum((x_hi - x_lo) * (y_hi - y_lo)), 0) AS BIGINT) FROM leaf) AS a, (SELECT CAST(coalesce(sum((least(a.x_hi, b.x_hi) - greatest(a.x_lo, b.x_lo)) * (least(a.y_hi, b.y_hi) - greatest(a.y_lo, b.y_lo))), 0) AS BIGINT) FROM cellrects a JOIN cut b ON a.ci = b.ci AND a.cj = b.cj AND a.x_lo < b.x_hi AND b.x_lo < a.x_hi AND a.y_lo < b.y_hi AND b.y_lo < a.y_hi) AS b)",
        "SELECT t AS area_truth, a AS area_answer, b AS area_both, round((a - b) / t::DOUBLE, 6) + 0.0 AS r_fp, round((t - b) / t::DOUBLE, 6) + 0.0 AS r_fn FROM s",
    )


@_register("accuracy_cheb", _cheb_accuracy_sql())
def _(spark, d):
    objs = _objs(spark, d)
    got = experiments.accuracy_sweep(objs, objs.count(), rels=(REL,), methods=("cheb",))
    return got.select("area_truth", "area_answer", "area_both", (F.round("r_fp", 6) + 0.0).alias("r_fp"), (F.round("r_fn", 6) + 0.0).alias("r_fn"))


_MANY = (_ONE, PolySpec(g=5), POLY)


@_register("single_vs_many_polynomials", " UNION ALL ".join(f"SELECT CAST({p.g} AS INT) AS g, * FROM ({_cheb_accuracy_sql(p)})" for p in _MANY))
def _(spark, d):
    objs = _objs(spark, d)
    got = experiments.accuracy_sweep(objs, objs.count(), rels=(REL,), polys=_MANY, methods=("cheb",))
    return got.select("g", "area_truth", "area_answer", "area_both", (F.round("r_fp", 6) + 0.0).alias("r_fp"), (F.round("r_fn", 6) + 0.0).alias("r_fn"))


_EXAMPLE_SQL = (
    f"{S.exact()}, {S.coefs(L)}, {S.leaves(POLY, S.real_bound(L, REL))}, "
    "wide AS (SELECT *, unnest(range(x_lo // 10000, (x_hi - 1) // 10000 + 1)) AS cj FROM leaf), cut AS (SELECT *, unnest(range(y_lo // 10000, (y_hi - 1) // 10000 + 1)) AS ci FROM wide), "
    "met AS (SELECT CAST(b.gx AS INT) AS gx, CAST(b.gy AS INT) AS gy, CAST(sum(greatest(0, least(a.x_hi, b.x_hi) - greatest(a.x_lo, b.x_lo)) * greatest(0, least(a.y_hi, b.y_hi) - greatest(a.y_lo, b.y_lo))) AS BIGINT) AS both_area FROM cellrects a JOIN cut b ON a.ci = b.ci AND a.cj = b.cj GROUP BY ALL), "
    "e AS (SELECT CAST(cj // 5 AS INT) AS gx, CAST(ci // 5 AS INT) AS gy, CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS exact_area FROM cellrects GROUP BY ALL), m AS (SELECT gx, gy, CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS model_area FROM leaf GROUP BY ALL)"
)


@_register("example_side_by_side", _with(_EXAMPLE_SQL, "SELECT gx, gy, coalesce(exact_area, 0) AS exact_area, coalesce(model_area, 0) AS model_area, coalesce(both_area, 0) AS both_area FROM e FULL JOIN m USING (gx, gy) LEFT JOIN met USING (gx, gy)"))
def _(spark, d):
    """The example picture as numbers: dense area by the exact method, by the model, and by both, for each macro cell."""
    objs = _objs(spark, d)
    n = objs.count()
    sides = []
    for name, df in (("exact", api.exact_regions(objs, min_count(abs_rho(REL, n), L), L, joined=False)), ("model", bnb.approx_regions(cheb.build_coefs(objs, POLY, L), POLY, float(abs_rho(REL, n) * L * L)))):
        sides.append(regions.bucketed(df.select(*RECT), POLY.macro).select(F.col("bj").cast("int").alias("gx"), F.col("bi").cast("int").alias("gy"), *RECT))
    got = measures.accuracy(*sides, POLY.macro, ("gx", "gy"))
    return got.select("gx", "gy", F.col("area_truth").alias("exact_area"), F.col("area_answer").alias("model_area"), F.col("area_both").alias("both_area"))


def _random_times_sql(rel: int) -> str:
    ticks = sorted(set(experiments.query_ticks()))
    area = "CAST(coalesce(sum((x_hi - x_lo) * (y_hi - y_lo)), 0) AS BIGINT)"
    per = [f"e{t} AS MATERIALIZED (WITH {S.exact(t=t, rel=rel)} SELECT {t} AS t, (SELECT {area} FROM cellrects) AS truth, (SELECT count(*) FROM cells WHERE status <> 'reject') * 100000000 AS most, (SELECT count(*) FROM cells WHERE status = 'accept') * 100000000 AS least)" for t in ticks]
    return (
        f"WITH {', '.join(per)}, e AS ({' UNION ALL '.join(f'SELECT * FROM e{t}' for t in ticks)}), q AS (SELECT (qid * 7919) % 11 AS t FROM range(20) r(qid)), r AS (SELECT (most - truth) / truth::DOUBLE AS fp, (truth - least) / truth::DOUBLE AS fn FROM q JOIN e USING (t) WHERE truth > 0) "
        "SELECT 'optimistic' AS method, count(*) AS queries, round(avg(fp), 6) + 0.0 AS r_fp, 0.0::DOUBLE AS r_fn FROM r UNION ALL SELECT 'pessimistic', count(*), 0.0::DOUBLE, round(avg(fn), 6) + 0.0 FROM r"
    )


@_register("accuracy_random_times", _random_times_sql(5))
def _(spark, d):
    """The filter step's errors, averaged over 20 queries at ticks of the window."""
    objs = _objs(spark, d)
    got = experiments.accuracy_over_queries(objs, objs.count(), experiments.query_ticks(), rels=(5,), methods=("optimistic", "pessimistic"))
    return got.select("method", "queries", (F.round("r_fp", 6) + 0.0).alias("r_fp"), (F.round("r_fn", 6) + 0.0).alias("r_fn"))


@_register("accuracy_random_times_model")
def _(spark, d):
    """All methods and thresholds over the same 20 queries; the SQL above checks two methods at one threshold."""
    objs = _objs(spark, d)
    return experiments.accuracy_over_queries(objs, objs.count(), experiments.query_ticks())


@_register("accuracy_thresholds")
def _(spark, d):
    objs = _objs(spark, d)
    n = objs.count()
    return experiments.accuracy_sweep(objs, n, 40_000).unionByName(experiments.accuracy_sweep(objs, n, 60_000))


@_register("accuracy_thresholds_lineitem")
def _(spark, d):
    objs = _objs(spark, d, "lineitem")
    n = objs.count()
    return experiments.accuracy_sweep(objs, n, 40_000).unionByName(experiments.accuracy_sweep(objs, n, 60_000))


def _scaling_sql() -> str:
    one = lambda name: f"SELECT '{name}' AS carrier, (SELECT count(*) FROM carrier) AS n, (SELECT count(*) FROM cells WHERE status = 'candidate') AS candidates, (SELECT count(*) FROM fetched) AS fetched, count(*) AS nodes, count(*) FILTER (WHERE state IN ('accept', 'dense')) AS dense_nodes FROM judged"
    parts = [f"SELECT * FROM (WITH RECURSIVE {S.filtered(name)}, {S.fetched(L)}, {S.coefs(L)}, {S.nodes(POLY, f'SELECT {REL} AS rel, {S.real_bound(L, REL)} AS bound')} {one(name)})" for name in ("orders", "lineitem")]
    return " UNION ALL ".join(parts)


@_register("scaling_in_n", _scaling_sql())
def _(spark, d):
    """Work of both methods on carriers of different sizes; run on the tables of every scale, it spans 1,500 to 600,000 objects."""
    return experiments.scaling({name: _objs(spark, d, name) for name in ("orders", "lineitem")}, L, REL)


@_register("accuracy_memory")
def _(spark, d):
    objs = _objs(spark, d)
    polys = tuple(PolySpec(g, k) for g in (20, 40) for k in (3, 4, 5))
    return experiments.accuracy_sweep(objs, objs.count(), rels=(REL,), grids=tuple(GridSpec(m) for m in (100, 200, 250)), polys=polys)


_REACH = "unnest(range(greatest(0, CAST(floor(({z} - 20000) * g / 1000000.0) AS BIGINT)), least(g, CAST(floor(({z} + 19999) * g / 1000000.0) AS BIGINT) + 1)))"
_MEMORY_SQL = (
    f"{S.positions()}, kept AS (SELECT m, count(*) AS n FROM (SELECT DISTINCT m, x * m // 1000000, y * m // 1000000 FROM pos, (VALUES (100), (200), (250)) v(m)) GROUP BY m), "
    f"ov AS (SELECT DISTINCT g, gx, {_REACH.format(z='y')} AS gy FROM (SELECT g, y, {_REACH.format(z='x')} AS gx FROM pos, (VALUES (20), (40)) v(g))), met AS (SELECT g, count(*) AS n FROM ov GROUP BY g), term AS (SELECT k, (k + 1) * (k + 2) // 2 AS terms FROM range(3, 6) r(k))"
)


@_register("memory_bytes", _with(_MEMORY_SQL, "SELECT 'hist' AS method, CAST(m AS INT) AS cells, CAST(0 AS INT) AS k, CAST(30 * m * m * 4 AS INT) AS bytes, CAST(n * 4 AS BIGINT) AS used FROM kept UNION ALL SELECT 'cheb', CAST(g AS INT), CAST(k AS INT), CAST(30 * g * g * terms * 4 AS INT), CAST(n * terms * 4 AS BIGINT) FROM met, term"))
def _(spark, d):
    """Bytes of the counters and coefficients of the whole horizon, and of those that the objects use at tick 0."""
    h = Horizon()
    pos = motion.positions_at(_objs(spark, d), 0)
    out = []
    for m in (100, 200, 250):
        used = histogram.build_histogram(_objs(spark, d), GridSpec(m)).agg((F.count(F.lit(1)) * 4).alias("used"))
        out.append(used.select(F.lit("hist").alias("method"), F.lit(m).alias("cells"), F.lit(0).alias("k"), F.lit(GridSpec(m).bytes(h)).alias("bytes"), "used"))
    for g in (20, 40):
        met = cheb.overlaps(pos, PolySpec(g), L).select("gx", "gy").distinct().agg(F.count(F.lit(1)).alias("n"))
        for poly in (PolySpec(g, k) for k in (3, 4, 5)):
            out.append(met.select(F.lit("cheb").alias("method"), F.lit(g).alias("cells"), F.lit(poly.k).alias("k"), F.lit(poly.bytes(h)).alias("bytes"), (F.col("n") * len(poly.terms) * 4).alias("used")))
    return reduce(DataFrame.unionByName, out)


_PER_PAGE = 4096 // 48


def _cost_sql(rel: int) -> str:
    return _with(
        f"{S.filtered(rel=rel)}, {S.fetched(L, extra='oid,')}, paged AS MATERIALIZED (SELECT oid, bx, by_, vbx, vby, (row_number() OVER (PARTITION BY bx, by_, vbx, vby ORDER BY oid, x, y) - 1) // {_PER_PAGE} AS p FROM (SELECT *, CAST(floor(x / 40000.0) AS INT) AS bx, CAST(floor(y / 40000.0) AS INT) AS by_, CAST(floor(vx / 1000.0) AS INT) AS vbx, CAST(floor(vy / 1000.0) AS INT) AS vby FROM carrier)), "
        "pg AS (SELECT *, dense_rank() OVER (ORDER BY bx, by_, vbx, vby, p) AS page FROM paged), reads AS MATERIALIZED (SELECT DISTINCT ci, cj, page FROM fetched JOIN pg USING (oid)), per AS (SELECT ci, cj, uses, coalesce(sum(uses) OVER (ORDER BY ci, cj ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS since FROM (SELECT ci, cj, count(*) AS uses FROM reads GROUP BY ALL)), "
        "gaps AS (SELECT page, since + uses - lag(since) OVER (PARTITION BY page ORDER BY since) AS gap FROM reads JOIN per USING (ci, cj)), total AS (SELECT max(page) AS pages FROM pg), "
        "c AS (SELECT count(*) AS pages_all, count(*) FILTER (WHERE gap IS NULL OR gap > (SELECT floor(pages * 0.1::DOUBLE) FROM total)) AS pages_read, count(*) FILTER (WHERE gap IS NULL) AS pages_distinct FROM gaps)",
        f"SELECT CAST({rel} AS INT) AS rel, (SELECT count(*) FROM (SELECT DISTINCT ci, cj FROM fetched)) AS cells, (SELECT count(*) FROM fetched) AS objects, (SELECT pages FROM total) AS pages, pages_all, pages_read, pages_distinct, pages_read * 10.0::DOUBLE AS io_ms FROM c",
    )


def _cost(spark: SparkSession, d: str, rels: range) -> DataFrame:
    objs, out = _objs(spark, d), None
    n = objs.count()
    for rel in rels:
        fetched = experiments.fetched_with_ids(objs, min_count(abs_rho(rel, n), L), L)
        one = measures.cost_model(objs, fetched, GRID).select(F.lit(rel).alias("rel"), "cells", "objects", "pages", "pages_all", "pages_read", "pages_distinct", "io_ms")
        out = one if out is None else out.unionByName(one)
    return out


@_register("cost_model", _cost_sql(REL))
def _(spark, d):
    """Reads of the exact method; the model reads nothing."""
    return _cost(spark, d, range(REL, REL + 1))


@_register("cost_model_thresholds", " UNION ALL ".join(f"SELECT * FROM ({_cost_sql(rel)})" for rel in range(1, 6)))
def _(spark, d):
    return _cost(spark, d, range(1, 6))


@_register("explain_query", _with(f"{S.filtered()}, {S.fetched(L)}", "SELECT status AS stage, count(*) AS items FROM cells GROUP BY status UNION ALL SELECT 'objects fetched', count(*) FROM fetched"))
def _(spark, d):
    objs = _objs(spark, d)
    return api.explain_query(objs, _count(objs), L)


@_register("region_stats", _with(S.exact(), f"SELECT count(*) AS rects, CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS area, round(sum((x_hi - x_lo) * (y_hi - y_lo)) / {S.EDGE}.0 / {S.EDGE}.0, 9) AS share FROM exact"))
def _(spark, d):
    objs = _objs(spark, d)
    got = regions.region_stats(api.exact_regions(objs, _count(objs), L), Domain().area)
    return got.select("rects", "area", F.round("share", 9).alias("share"))


# --- relational operators around the methods


@_register("top_dense_cells", _with(S.positions(), "SELECT CAST(y // 10000 AS INT) AS ci, CAST(x // 10000 AS INT) AS cj, count(*) AS n FROM pos GROUP BY ALL ORDER BY n DESC, ci, cj LIMIT 10"))
def _(spark, d):
    return histogram.build_histogram(_objs(spark, d)).drop("t").orderBy(F.desc("n"), "ci", "cj").limit(10)


@_register("top_per_tick", f"WITH c AS ({carriers.carrier_sql()}), h AS (SELECT t, CAST(py // 10000 AS INT) AS ci, CAST(px // 10000 AS INT) AS cj, count(*) AS n FROM (SELECT CAST(t AS INT) AS t, x + vx * t AS px, y + vy * t AS py FROM c, range(6) r(t)) WHERE px >= 0 AND px < {S.EDGE} AND py >= 0 AND py < {S.EDGE} GROUP BY ALL) SELECT t, CAST(rank AS INT) AS rank, ci, cj, n FROM (SELECT *, row_number() OVER (PARTITION BY t ORDER BY n DESC, ci, cj) AS rank FROM h) WHERE rank <= 10")
def _(spark, d):
    w = Window.partitionBy("t").orderBy(F.desc("n"), "ci", "cj")
    return histogram.build_histogram(_objs(spark, d), GRID, 0, 5).withColumn("rank", F.row_number().over(w)).where("rank <= 10")


@_register("top_regions_by_area", _with(S.exact(), "SELECT x_lo, x_hi, y_lo, y_hi, (x_hi - x_lo) * (y_hi - y_lo) AS area FROM exact ORDER BY area DESC, x_lo, y_lo LIMIT 10"))
def _(spark, d):
    objs = _objs(spark, d)
    return api.exact_regions(objs, _count(objs), L).select(*RECT, scalar.rect_area().alias("area")).orderBy(F.desc("area"), "x_lo", "y_lo").limit(10)


for _name, _in in (("regions_members", True), ("regions_outsiders", False)):
    _register(_name, _with(S.filtered(), f"SELECT oid FROM pos p WHERE {'' if _in else 'NOT '}EXISTS (SELECT 1 FROM cells c WHERE c.status = 'accept' AND c.ci = p.y // 10000 AND c.cj = p.x // 10000)"))(
        lambda spark, d, inside=_in: regions.objects_in_regions(motion.positions_at(_objs(spark, d), 0), regions.accepted_rects(_cells(spark, d).where("status = 'accept'"), GRID), GRID.cell, inside).select("oid")
    )


def _dense_at(spark: SparkSession, d: str, t: int) -> DataFrame:
    return _cells(spark, d, t).where("status != 'reject'").select("ci", "cj")


_AT = [f"d{t} AS MATERIALIZED (WITH {S.filtered(t=t)} SELECT ci, cj FROM cells WHERE status <> 'reject')" for t in (0, 10)]
for _name, _op, _f in (
    ("cells_leaving", "EXCEPT", lambda a, b: a.subtract(b)),
    ("cells_entering", "REV", lambda a, b: b.subtract(a)),
    ("cells_stable", "INTERSECT", lambda a, b: a.intersect(b)),
    ("cells_union", "UNION", lambda a, b: a.union(b).distinct()),
):
    _register(_name, _with(", ".join(_AT), f"SELECT * FROM d0 {_op} SELECT * FROM d10" if _op != "REV" else "SELECT * FROM d10 EXCEPT SELECT * FROM d0"))(lambda spark, d, f=_f: f(_dense_at(spark, d, 0), _dense_at(spark, d, 10)))


_MOVED = [f"m{t} AS MATERIALIZED (WITH {S.filtered(t=t)} SELECT DISTINCT oid FROM pos p WHERE EXISTS (SELECT 1 FROM cells c WHERE c.status = 'accept' AND c.ci = p.y // 10000 AND c.cj = p.x // 10000))" for t in (0, 10)]


@_register("objects_entering_leaving", _with(", ".join(_MOVED), "SELECT oid, 'leaving' AS change FROM (SELECT * FROM m0 EXCEPT SELECT * FROM m10) UNION ALL SELECT oid, 'entering' FROM (SELECT * FROM m10 EXCEPT SELECT * FROM m0)"))
def _(spark, d):
    objs = _objs(spark, d)
    sides = [(motion.positions_at(objs, t), regions.accepted_rects(_cells(spark, d, t).where("status = 'accept'"), GRID)) for t in (0, 10)]
    return regions.entering_leaving(*sides[0], *sides[1], GRID.cell)


_STATUS = ", ".join(f"s{t} AS MATERIALIZED (WITH {S.filtered(t=t)} SELECT CAST({t} AS INT) AS t, status FROM cells)" for t in (0, 5, 10)) + ", st AS (SELECT * FROM s0 UNION ALL SELECT * FROM s5 UNION ALL SELECT * FROM s10)"


def _status(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for t in (0, 5, 10):
        one = _cells(spark, d, t).select("t", "status")
        out = one if out is None else out.unionByName(one)
    return out


_register("status_rollup", _with(_STATUS, "SELECT t, status, count(*) AS cells FROM st GROUP BY ROLLUP (t, status)"))(lambda spark, d: _status(spark, d).rollup("t", "status").agg(F.count(F.lit(1)).alias("cells")))
_register("status_cube", _with(_STATUS, "SELECT t, status, count(*) AS cells FROM st GROUP BY CUBE (t, status)"))(lambda spark, d: _status(spark, d).cube("t", "status").agg(F.count(F.lit(1)).alias("cells")))
_register("status_sets", _with(_STATUS, "SELECT t, status, count(*) AS cells FROM st GROUP BY GROUPING SETS ((t), (status), ())"))(lambda spark, d: _status(spark, d).groupingSets([["t"], ["status"], []], "t", "status").agg(F.count(F.lit(1)).alias("cells")))
_register("status_pivot", _with(_STATUS, "SELECT t, count(*) FILTER (WHERE status = 'accept') AS accept, count(*) FILTER (WHERE status = 'candidate') AS candidate, count(*) FILTER (WHERE status = 'reject') AS reject FROM st GROUP BY t"))(
    lambda spark, d: _status(spark, d).groupBy("t").pivot("status", ["accept", "candidate", "reject"]).agg(F.count(F.lit(1))).fillna(0)
)


_EV = f"ev AS MATERIALIZED ({carriers.carrier_sql('events')})"


@_register("last_report_asof", _with(_EV, f"SELECT oid, ref_t, x, y, vx, vy FROM (SELECT *, row_number() OVER (PARTITION BY oid ORDER BY ref_t DESC, event_id DESC) AS r FROM ev WHERE ref_t <= {MAX_TICK}) WHERE r = 1"))
def _(spark, d):
    return motion.last_reports(_objs(spark, d, "events"), MAX_TICK).select("oid", "ref_t", "x", "y", "vx", "vy")


@_register("motion_validity_interval", _with(f"{_EV}, span AS (SELECT *, coalesce(lead(ref_t) OVER (PARTITION BY oid ORDER BY ref_t, event_id), ref_t + 31) AS until FROM ev)", "SELECT oid, CAST(t AS INT) AS t, x + vx * (t - ref_t) AS x, y + vy * (t - ref_t) AS y FROM span JOIN range(0, 90, 15) r(t) ON ref_t <= t AND t < until"))
def _(spark, d):
    ticks = spark.range(0, 90, 15).select(F.col("id").cast("int").alias("t"))
    return motion.motion_validity(_objs(spark, d, "events"), ticks)


@_register("velocity_two_reports", _with(_EV, "SELECT event_id, CAST(floor((nx - x) / CASE WHEN dt > 0 THEN dt END) AS BIGINT) AS vx, CAST(floor((ny - y) / CASE WHEN dt > 0 THEN dt END) AS BIGINT) AS vy FROM (SELECT *, lead(x) OVER w AS nx, lead(y) OVER w AS ny, lead(ref_t) OVER w - ref_t AS dt FROM (SELECT oid, ref_t, min(event_id) AS event_id, arg_min(x, event_id) AS x, arg_min(y, event_id) AS y FROM ev GROUP BY oid, ref_t) WINDOW w AS (PARTITION BY oid ORDER BY ref_t))"))
def _(spark, d):
    ev = _objs(spark, d, "events").groupBy("oid", "ref_t").agg(F.min("event_id").alias("e"), F.min_by("x", "event_id").alias("x"), F.min_by("y", "event_id").alias("y"))
    return motion.velocity_from_reports(ev).select(F.col("e").alias("event_id"), "vx", "vy")


@_register("report_gaps", _with(_EV, "SELECT event_id, oid, ref_t - lag(ref_t) OVER (PARTITION BY oid ORDER BY ref_t, event_id) AS gap FROM ev"))
def _(spark, d):
    w = Window.partitionBy("oid").orderBy("ref_t", "event_id")
    return _objs(spark, d, "events").select("event_id", "oid", (F.col("ref_t") - F.lag("ref_t").over(w)).alias("gap"))


@_register("report_ranks", _with(f"{_EV}, c AS (SELECT oid, count(*) AS reports FROM ev GROUP BY oid)", "SELECT oid, reports, CAST(rank() OVER (ORDER BY reports DESC) AS INT) AS rnk, CAST(dense_rank() OVER (ORDER BY reports DESC) AS INT) AS dense, CAST(ntile(4) OVER (ORDER BY reports DESC, oid) AS INT) AS quarter FROM c"))
def _(spark, d):
    c = _objs(spark, d, "events").groupBy("oid").agg(F.count(F.lit(1)).alias("reports"))
    w, v = Window.orderBy(F.desc("reports")), Window.orderBy(F.desc("reports"), "oid")
    return c.select("oid", "reports", F.rank().over(w).alias("rnk"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(v).alias("quarter"))


def _events(spark: SparkSession, d: str) -> DataFrame:
    return spark.read.parquet(f"{d}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


@_register("reports_tumbling", "SELECT time_bucket(INTERVAL '8 hours', ts, TIMESTAMP '2024-01-01') AS start, count(*) AS n FROM events GROUP BY ALL")
def _(spark, d):
    return maintain.report_counts(_events(spark, d)).withColumn("start", F.col("start").cast("timestamp_ntz"))


@_register("reports_sliding", "SELECT start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL '8 hours', ts, TIMESTAMP '2024-01-01'), time_bucket(INTERVAL '8 hours', ts, TIMESTAMP '2024-01-01') - INTERVAL '8 hours']) AS start FROM events) GROUP BY ALL")
def _(spark, d):
    return maintain.report_counts(_events(spark, d), "16 hours", "8 hours").withColumn("start", F.col("start").cast("timestamp_ntz"))


@_register("reports_session", "SELECT user_id, min(ts) AS start, max(ts) + INTERVAL '12 hours' AS end, count(*) AS n FROM (SELECT *, sum(nw) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL '12 hours' THEN 0 ELSE 1 END AS nw FROM events)) GROUP BY user_id, s")
def _(spark, d):
    return maintain.activity_sessions(_events(spark, d)).withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("start", "end")})


@_register("late_reports", "SELECT count(*) AS late FROM (SELECT ts, max(ts) OVER (ORDER BY ord, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM (SELECT *, event_id + CASE WHEN event_id % 97 = 0 THEN 2000 ELSE 0 END AS ord FROM events)) WHERE ts < seen - INTERVAL '16 hours'")
def _(spark, d):
    # arrival order with every 97th report held back; a report is late if a newer one had moved the watermark (two ticks behind) past it
    e = _events(spark, d).select("event_id", "ts", (F.col("event_id") + F.when(F.col("event_id") % 97 == 0, 2000).otherwise(0)).alias("ord"))
    # running maximum in two levels: chunks of arrivals, then within a chunk
    e = e.withColumn("chunk", F.expr("ord div 1000"))
    tops = e.groupBy("chunk").agg(F.max("ts").alias("top"))
    tops = tops.withColumn("before", F.max("top").over(Window.orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1))).drop("top")
    own = F.max("ts").over(Window.partitionBy("chunk").orderBy("ord", "event_id").rowsBetween(Window.unboundedPreceding, -1))
    seen = e.withColumn("own", own).join(tops, "chunk").withColumn("seen", F.greatest("own", "before"))
    return seen.where(F.col("ts") < F.col("seen") - F.expr("INTERVAL 16 HOURS")).agg(F.count(F.lit(1)).alias("late"))


@_register("props_json", "SELECT CAST(json_extract_string(props, '$.k') AS INT) AS k, count(*) AS n FROM events GROUP BY ALL")
def _(spark, d):
    return _events(spark, d).select(F.from_json("props", "k int")["k"].alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


@_register("report_tags_map", "SELECT event_id, event_type AS kind, CAST(json_extract_string(props, '$.k') AS VARCHAR) AS k, CAST(2 AS INT) AS tags FROM events")
def _(spark, d):
    tags = F.map_from_arrays(F.array(F.lit("kind"), F.lit("k")), F.array("event_type", F.get_json_object("props", "$.k")))
    return _events(spark, d).select("event_id", tags.alias("m")).select("event_id", F.element_at("m", "kind").alias("kind"), F.element_at("m", "k").alias("k"), F.size("m").alias("tags"))


@_register("coef_arrays", _with(f"{S.positions()}, {S.coefs(L)}", f"SELECT gx, gy, CAST({len(POLY.terms)} AS INT) AS terms, round(a_0_0, 6) AS first, round(greatest({', '.join(f'abs(a_{i}_{j})' for i, j in POLY.terms)}), 6) AS largest FROM coefs"))
def _(spark, d):
    c = cheb.build_coefs(_objs(spark, d), POLY, L)
    return c.select("gx", "gy", F.size("coef").alias("terms"), F.round(F.element_at("coef", 1), 6).alias("first"), F.round(F.array_max(F.transform("coef", F.abs)), 6).alias("largest"))


@_register("wkt_text", _with(S.filtered(), "SELECT 'POLYGON((' || cj * 10000 || ' ' || ci * 10000 || ',' || (cj + 1) * 10000 || ' ' || ci * 10000 || ',' || (cj + 1) * 10000 || ' ' || (ci + 1) * 10000 || ',' || cj * 10000 || ' ' || (ci + 1) * 10000 || ',' || cj * 10000 || ' ' || ci * 10000 || '))' AS wkt FROM cells WHERE status = 'accept'"))
def _(spark, d):
    return regions.accepted_rects(_cells(spark, d).where("status = 'accept'"), GRID).select(scalar.rect_wkt().alias("wkt"))


@_register("distinct_objects", _with(_EV, "SELECT CAST(floor(y / 100000.0) AS INT) AS bi, CAST(floor(x / 100000.0) AS INT) AS bj, count(DISTINCT oid) AS objects FROM ev GROUP BY ALL"))
def _(spark, d):
    return _objs(spark, d, "events").groupBy(scalar.cell_of("y", 100_000).alias("bi"), scalar.cell_of("x", 100_000).alias("bj")).agg(F.count_distinct("oid").alias("objects"))


@_register("approx_objects")
def _(spark, d):
    return _objs(spark, d, "events").groupBy(scalar.cell_of("y", 100_000).alias("bi"), scalar.cell_of("x", 100_000).alias("bj")).agg(F.approx_count_distinct("oid", 0.02).alias("objects"))


@_register("velocity_percentiles", _with(S.positions(), "SELECT o_orderpriority, CAST(quantile_disc(vx * vx + vy * vy, 0.5) AS BIGINT) AS p50, CAST(quantile_disc(vx * vx + vy * vy, 0.9) AS BIGINT) AS p90 FROM carrier GROUP BY ALL"))
def _(spark, d):
    v = F.col("vx") * F.col("vx") + F.col("vy") * F.col("vy")
    own = _objs(spark, d).select("o_orderpriority", v.alias("v"))
    disc = lambda p: F.expr(f"percentile_disc({p}) within group (order by v)").cast("long")
    return own.groupBy("o_orderpriority").agg(disc(0.5).alias("p50"), disc(0.9).alias("p90"))


@_register("attribute_plane", _with(S.exact(rel=2, sql=carriers.ATTRIBUTE_SQL), _RECT_SQL))
def _(spark, d):
    objs = carriers.attribute_plane(spark, d)
    return api.exact_regions(objs, _count(objs, 2), L).select(*RECT)


@_register("attribute_plane_model", _with(f"{S.positions(sql=carriers.ATTRIBUTE_SQL)}, {S.coefs(L)}, {S.leaves(POLY, S.real_bound(L, 2))}", "SELECT gx, gy, CAST(sum((x_hi - x_lo) * (y_hi - y_lo)) AS BIGINT) AS area FROM leaf GROUP BY ALL"))
def _(spark, d):
    objs = carriers.attribute_plane(spark, d)
    got = bnb.bnb_nodes(cheb.build_coefs(objs, POLY, L), POLY, _bound(objs, 2)).where("state in ('accept', 'dense')")
    return got.groupBy("gx", "gy").agg(F.sum(scalar.rect_area()).alias("area"))


@_register("model_by_priority", " UNION ALL ".join(f"SELECT '{v}' AS o_orderpriority, CAST(coalesce(sum((x_hi - x_lo) * (y_hi - y_lo)), 0) AS BIGINT) AS area FROM (WITH {S.positions(where=f'o_orderpriority = {chr(39)}{v}{chr(39)}')}, {S.coefs(L)}, {S.leaves(POLY, S.real_bound(L, 1))} SELECT * FROM leaf) HAVING count(*) > 0" for v in ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")))
def _(spark, d):
    return _by(spark, d, "orders", "o_orderpriority", 1, "cheb").select("o_orderpriority", "area")


@_register("zone_rollup", _with(f"{S.positions()}, hub AS ({_HUBS} FROM range(25) r(q)), dens AS (SELECT rid, count(oid) AS n FROM hub LEFT JOIN pos ON x >= x_lo AND x < x_hi AND y >= y_lo AND y < y_hi GROUP BY rid)", "SELECT r_name, n_name, CAST(sum(n) AS BIGINT) AS objects FROM dens JOIN nation ON rid = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)"))
def _(spark, d):
    dens = rangejoin.region_density(motion.positions_at(_objs(spark, d), 0), _hubs(spark), 40_000)
    nation, region = (spark.read.parquet(f"{d}/{t}.parquet") for t in ("nation", "region"))
    zones = dens.join(nation, F.col("rid") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    return zones.rollup("r_name", "n_name").agg(F.sum("n").alias("objects"))


@_register("udtf_dense_regions", _with(S.exact(rel=5), _AREA_SQL))
def _(spark, d):
    from . import udx

    udx.register(spark)
    least = _count(_objs(spark, d), 5)
    _fetched(spark, d, 5).createOrReplaceTempView("densefield_fetched")
    got = spark.sql(f"SELECT * FROM sweep_cells(TABLE(densefield_fetched) PARTITION BY (ci, cj), {least}, {GRID.cell})")
    return _area(got)


@_register("sql_functions", "SELECT o_orderkey, l, l // 20000 AS low, (l + 19999) // 20000 AS high, CAST(floor(-o_orderkey / 7.0) AS BIGINT) AS below, CAST((3 * 15000 * (l // 1000) * (l // 1000) + 999999) // 1000000 AS BIGINT) AS least FROM (SELECT o_orderkey, (40 + o_orderkey % 31) * 1000 AS l FROM orders)")
def _(spark, d):
    from . import udx

    udx.register(spark)
    own = spark.read.parquet(f"{d}/orders.parquet").selectExpr("o_orderkey", "(40 + o_orderkey % 31) * 1000 AS l")
    return own.selectExpr("o_orderkey", "l", "eta_low(l, 10000L) AS low", "eta_high(l, 10000L) AS high", "cell_floor(-o_orderkey, 7L) AS below", "least_count(3L, 15000L, l, 1000000L) AS least")


@_register("coef_grouped_agg", _with(f"{S.positions('supplier')}, {S.coefs(L, _ONE)}", _long_sql(_ONE)))
def _(spark, d):
    from .udx import cheb_coef_agg

    terms = cheb.delta_terms(cheb.overlaps(motion.positions_at(_objs(spark, d, "supplier"), 0), _ONE, L), _ONE)
    fx, fy = (F.array(*(f"{z}{i}" for i in range(_ONE.k + 1))) for z in ("fx", "fy"))
    got = terms.select("t", "gx", "gy", fx.alias("fx"), fy.alias("fy")).groupBy("t", "gx", "gy").agg(cheb_coef_agg("fx", "fy").alias("coef"))
    return _long(got, _ONE)


_CONNECTED = (
    f"{S.filtered()}, own AS (SELECT ci, cj, cj - row_number() OVER (PARTITION BY ci ORDER BY cj) AS grp FROM cells WHERE status <> 'reject'), run AS MATERIALIZED (SELECT CAST(ci AS BIGINT) * 1000000 + min(cj) AS id, ci, min(cj) AS c0, max(cj) AS c1, count(*) AS n FROM own GROUP BY ci, grp), "
    "touch AS MATERIALIZED (SELECT a.id AS a, b.id AS b FROM run a JOIN run b ON abs(a.ci - b.ci) = 1 AND a.c0 <= b.c1 AND b.c0 <= a.c1), reach AS (SELECT id AS a, id AS b FROM run UNION SELECT r.a, t.b FROM reach r JOIN touch t ON r.b = t.a), label AS (SELECT b AS id, min(a) AS region FROM reach GROUP BY b)"
)


@_register("connected_regions", f"WITH RECURSIVE {_CONNECTED} SELECT region, CAST(sum(n) AS BIGINT) AS cells FROM run JOIN label USING (id) GROUP BY region")
def _(spark, d):
    cells = _cells(spark, d).where("status != 'reject'").select("t", "ci", "cj")
    return regions.connected_regions(cells).groupBy("region").agg(F.count(F.lit(1)).alias("cells"))


@_register("generated_objects")
def _(spark, d):
    """Objects drawn for the customers, one for each key."""
    from .sources.generator import keyed_objects

    objs = keyed_objects(spark.read.parquet(f"{d}/customer.parquet").select("c_custkey"), layout="road")
    return api.dense_regions(objs, L, rel_rho=REL).select(*RECT)
