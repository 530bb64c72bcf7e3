"""DuckDB text of the methods, as common table expressions: what the registered queries are checked against.

It is written apart from the operators: neighbourhoods are scattered, sweeps are joins and running sums, polynomials are evaluated on every leaf.
"""

from __future__ import annotations

from math import pi

from ..config import GridSpec, PolySpec
from ..sources.carriers import carrier_sql

EDGE = 1_000_000
OFFSETS = "(SELECT i AS di, j AS dj FROM range(-5, 6) a(i), range(-5, 6) b(j))"


def positions(name: str = "orders", t: int = 0, sql: str | None = None, edge: int = EDGE, where: str = "true") -> str:
    sql = sql or carrier_sql(name)
    return f"carrier AS MATERIALIZED ({sql}), pos AS MATERIALIZED (SELECT * FROM (SELECT * EXCLUDE (x, y), x + vx * ({t} - ref_t) AS x, y + vy * ({t} - ref_t) AS y FROM carrier) WHERE x >= 0 AND x < {edge} AND y >= 0 AND y < {edge} AND {where})"


def least(l: int, rel: int, edge: int = EDGE) -> str:
    return f"(SELECT (count(*) * {rel} * {l} * {l} + CAST({edge} AS HUGEINT) * {edge} - 1) // (CAST({edge} AS HUGEINT) * {edge}) FROM carrier)"


def sums(l: int, grid: GridSpec = GridSpec(), edge: int = EDGE) -> str:
    lo, hi = grid.eta(l)
    c = grid.cell
    return (
        f"hist AS MATERIALIZED (SELECT CAST(y // {c} AS INT) AS ci, CAST(x // {c} AS INT) AS cj, count(*) AS n FROM pos GROUP BY ALL), "
        f"grid AS (SELECT CAST(i AS INT) AS ci, CAST(j AS INT) AS cj FROM range({grid.m}) a(i), range({grid.m}) b(j)), "
        f"near AS (SELECT CAST(h.ci + o.di AS INT) AS ci, CAST(h.cj + o.dj AS INT) AS cj, sum(h.n) AS n_exp, sum(CASE WHEN abs(di) < {lo} AND abs(dj) < {lo} THEN h.n ELSE 0 END) AS n_cons FROM hist h, {OFFSETS} o WHERE abs(di) <= {hi} AND abs(dj) <= {hi} GROUP BY ALL), "
        f"sums AS MATERIALIZED (SELECT g.ci, g.cj, CAST(coalesce(h.n, 0) AS BIGINT) AS n, CAST(coalesce(s.n_cons, 0) AS BIGINT) AS n_cons, CAST(coalesce(s.n_exp, 0) AS BIGINT) AS n_exp FROM grid g LEFT JOIN hist h USING (ci, cj) LEFT JOIN near s USING (ci, cj))"
    )


def status(bound: str) -> str:
    return f"cells AS MATERIALIZED (SELECT *, CASE WHEN n_cons >= {bound} THEN 'accept' WHEN n_exp < {bound} THEN 'reject' ELSE 'candidate' END AS status FROM sums)"


def fetched(l: int, grid: GridSpec = GridSpec(), only: str = "status = 'candidate'", extra: str = "") -> str:
    h, c, m = l // 2, grid.cell, grid.m
    return (
        f"spread AS (SELECT {extra} x, y, unnest(range(greatest(0, CAST(floor((y - {h}) / {c}.0) AS BIGINT)), least({m}, CAST(floor((y + {h} - 1) / {c}.0) AS BIGINT) + 1))) AS ci FROM pos), "
        f"spread2 AS (SELECT {extra} x, y, ci, unnest(range(greatest(0, CAST(floor((x - {h}) / {c}.0) AS BIGINT)), least({m}, CAST(floor((x + {h} - 1) / {c}.0) AS BIGINT) + 1))) AS cj FROM spread), "
        f"fetched AS MATERIALIZED (SELECT {extra} s.ci, s.cj, greatest(x - {h}, s.cj * {c}) AS xa, least(x + {h}, (s.cj + 1) * {c}) AS xb, greatest(y - {h}, s.ci * {c}) AS ya, least(y + {h}, (s.ci + 1) * {c}) AS yb FROM spread2 s JOIN (SELECT * FROM cells WHERE {only}) q ON s.ci = q.ci AND s.cj = q.cj)"
    )


def stops(grid: GridSpec = GridSpec()) -> str:
    c = grid.cell
    return f"stops AS MATERIALIZED (SELECT ci, cj, x_lo, lead(x_lo) OVER (PARTITION BY ci, cj ORDER BY x_lo) AS x_hi FROM (SELECT ci, cj, xa AS x_lo FROM fetched UNION SELECT ci, cj, xb FROM fetched UNION SELECT ci, cj, cj * {c} FROM fetched UNION SELECT ci, cj, (cj + 1) * {c} FROM fetched)), xpieces AS (SELECT * FROM stops WHERE x_hi IS NOT NULL)"


def pieces(bound: str) -> str:
    return (
        "bands AS (SELECT p.ci, p.cj, p.x_lo, p.x_hi, f.ya, f.yb, count(*) OVER (PARTITION BY p.ci, p.cj, p.x_lo) AS band FROM xpieces p JOIN fetched f ON p.ci = f.ci AND p.cj = f.cj AND f.xa <= p.x_lo AND p.x_lo < f.xb), "
        f"ev AS (SELECT ci, cj, x_lo, x_hi, y, sum(d) AS d FROM (SELECT ci, cj, x_lo, x_hi, ya AS y, 1 AS d FROM bands WHERE band >= {bound} UNION ALL SELECT ci, cj, x_lo, x_hi, yb, -1 FROM bands WHERE band >= {bound}) GROUP BY ALL), "
        "swept AS (SELECT ci, cj, x_lo, x_hi, y AS y_lo, lead(y) OVER w AS y_hi, sum(d) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS n FROM ev WINDOW w AS (PARTITION BY ci, cj, x_lo ORDER BY y)), "
        f"pieces AS MATERIALIZED (SELECT * FROM swept WHERE y_hi IS NOT NULL AND n >= {bound})"
    )


def joined(source: str, name: str, keys: str = "") -> str:
    """Rectangles of ``source`` joined along y, then x, within ``keys``, as ``name``."""
    k = f"{keys}, " if keys else ""
    return (
        f"{name}_a AS (SELECT *, sum(nw) OVER (PARTITION BY {k}x_lo, x_hi ORDER BY y_lo) AS run FROM (SELECT {k}x_lo, x_hi, y_lo, y_hi, CASE WHEN lag(y_hi) OVER (PARTITION BY {k}x_lo, x_hi ORDER BY y_lo) = y_lo THEN 0 ELSE 1 END AS nw FROM {source})), "
        f"{name}_b AS (SELECT {k}x_lo, x_hi, min(y_lo) AS y_lo, max(y_hi) AS y_hi FROM {name}_a GROUP BY {k}x_lo, x_hi, run), "
        f"{name}_c AS (SELECT *, sum(nw) OVER (PARTITION BY {k}y_lo, y_hi ORDER BY x_lo) AS run FROM (SELECT *, CASE WHEN lag(x_hi) OVER (PARTITION BY {k}y_lo, y_hi ORDER BY x_lo) = x_lo THEN 0 ELSE 1 END AS nw FROM {name}_b)), "
        f"{name} AS MATERIALIZED (SELECT {k}min(x_lo) AS x_lo, max(x_hi) AS x_hi, y_lo, y_hi FROM {name}_c GROUP BY {k}y_lo, y_hi, run)"
    )


def filtered(name: str = "orders", t: int = 0, l: int = 40_000, rel: int = 3, grid: GridSpec = GridSpec(), sql: str | None = None, edge: int = EDGE, where: str = "true") -> str:
    b = "(SELECT b FROM bound)"
    return f"{positions(name, t, sql, edge, where)}, bound AS MATERIALIZED (SELECT {least(l, rel, edge)} AS b), {sums(l, grid, edge)}, {status(b)}"


def exact(name: str = "orders", t: int = 0, l: int = 40_000, rel: int = 3, grid: GridSpec = GridSpec(), sql: str | None = None, edge: int = EDGE, only: str = "status = 'candidate'", where: str = "true") -> str:
    """Up to ``cellrects`` (per cell, with ci, cj) and ``exact`` (joined across cells)."""
    c = grid.cell
    b = "(SELECT b FROM bound)"
    return (
        f"{filtered(name, t, l, rel, grid, sql, edge, where)}, {fetched(l, grid, only)}, {stops(grid)}, {pieces(b)}, {joined('pieces', 'swept_rects', 'ci, cj')}, "
        f"cellrects AS MATERIALIZED (SELECT ci, cj, x_lo, x_hi, y_lo, y_hi FROM swept_rects" + (f" UNION ALL SELECT ci, cj, CAST(cj AS BIGINT) * {c}, (CAST(cj AS BIGINT) + 1) * {c}, CAST(ci AS BIGINT) * {c}, (CAST(ci AS BIGINT) + 1) * {c} FROM cells WHERE status = 'accept'" if only != "true" else "") + f"), {joined('cellrects', 'exact')}"
    )


def basis(k: int, x: str) -> str:
    return f"cos({k} * acos({x}))" if k else "CAST(1 AS DOUBLE)"


def coefs(l: int, poly: PolySpec = PolySpec(), source: str = "pos", keys: str = "", weight: str = "1", fine: str = "") -> str:
    """``coefs(gx, gy, a_i_j...)`` in counts, from positions."""
    h, e, g = l // 2, poly.macro, poly.g
    k = f"{keys}, " if keys else ""
    reach = lambda z: f"unnest(range(greatest(0, CAST(floor(({z} - {h}) / {e}.0) AS BIGINT)), least({g}, CAST(floor(({z} + {h} - 1) / {e}.0) AS BIGINT) + 1)))"
    side = lambda z, gz, low: f"acos(2.0::DOUBLE * ({'greatest' if low else 'least'}({z} {'-' if low else '+'} {h}, ({gz}{'' if low else ' + 1'}) * {e}) - {gz} * {e}) / {e}::DOUBLE - 1.0::DOUBLE)"
    fac = lambda z, i: f"({z}1 - {z}2)" if i == 0 else f"({2.0 / i!r}::DOUBLE * (sin({i} * {z}1) - sin({i} * {z}2)))"
    terms = ", ".join(f"sum({weight} * {fac('x', i)} * {fac('y', j)}) / {pi * pi!r}::DOUBLE AS a_{i}_{j}" for i, j in poly.terms)
    return (
        f"ov AS (SELECT {k}x, y, {weight if weight != '1' else '1'} AS wt, {reach('x')} AS gx FROM {source}), ov2 AS (SELECT *, {reach('y')} AS gy FROM ov), "
        f"ang AS (SELECT {k}gx, gy, wt, {side('x', 'gx', True)} AS x1, {side('x', 'gx', False)} AS x2, {side('y', 'gy', True)} AS y1, {side('y', 'gy', False)} AS y2 FROM ov2), "
        f"coefs AS MATERIALIZED (SELECT {k}CAST(gx AS INT) AS gx, CAST(gy AS INT) AS gy, {terms.replace('sum(1 * ', 'sum(').replace(f'sum({weight} * ', 'sum(wt * ') if weight != '1' else terms.replace('sum(1 * ', 'sum(')} FROM ang GROUP BY {k}gx, gy)"
    )


def model(poly: PolySpec, zx: str, zy: str) -> str:
    return " + ".join(f"a_{i}_{j} * {basis(i, zx)} * {basis(j, zy)}" for i, j in poly.terms)


def leaves(poly: PolySpec, bound: str) -> str:
    """``leaf(gx, gy, x_lo, x_hi, y_lo, y_hi)``: dense leaves of every macro cell."""
    cuts = poly.offsets()
    rows = ", ".join(f"({i}, {a}, {b})" for i, (a, b) in enumerate(zip(cuts, cuts[1:])))
    e = poly.macro
    tx = ", ".join(f"{basis(i, f'(a + b) / {e}::DOUBLE - 1.0::DOUBLE')} AS t{i}" for i in range(poly.k + 1))
    value = " + ".join(f"a_{i}_{j} * u.t{i} * v.t{j}" for i, j in poly.terms)
    return (
        f"leafcut(n, a, b) AS (VALUES {rows}), base AS MATERIALIZED (SELECT a, b, {tx} FROM leafcut), "
        f"leaf AS MATERIALIZED (SELECT gx, gy, gx::BIGINT * {e} + u.a AS x_lo, gx::BIGINT * {e} + u.b AS x_hi, gy::BIGINT * {e} + v.a AS y_lo, gy::BIGINT * {e} + v.b AS y_hi FROM coefs, base u, base v WHERE {value} >= {bound})"
    )


def _bounded(poly: PolySpec, source: str) -> str:
    """Nodes of ``source`` with ``lo`` and ``hi``, what the terms' least and greatest values on the rectangle add up to."""
    e, degrees = poly.macro, range(1, poly.k + 1)
    angles = ", ".join(f"acos(greatest(-1.0::DOUBLE, least(1.0::DOUBLE, 2.0::DOUBLE * {z}{n} / {e} - 1.0::DOUBLE))) AS {z}a{n}" for z in "xy" for n in (0, 1))
    ends = []
    for z in "xy":
        ends += [f"1.0::DOUBLE AS {z}l0", f"1.0::DOUBLE AS {z}h0"]
        for i in degrees:
            a, b = f"{i} * {z}a1 / pi()", f"{i} * {z}a0 / pi()"
            c, d = f"cos({i} * {z}a0)", f"cos({i} * {z}a1)"
            ends += [f"CASE WHEN floor(({b} - 1) / 2) >= ceil(({a} - 1) / 2) THEN -1.0::DOUBLE ELSE least({c}, {d}) END AS {z}l{i}", f"CASE WHEN floor({b} / 2) >= ceil({a} / 2) THEN 1.0::DOUBLE ELSE greatest({c}, {d}) END AS {z}h{i}"]
    sums = [" + ".join(f"{f}({', '.join(f'a_{i}_{j} * {u}{i} * {v}{j}' for u in ('xl', 'xh') for v in ('yl', 'yh'))})" for i, j in poly.terms) for f in ("least", "greatest")]
    return f"(SELECT gx, gy, rel, bound, level, x0, x1, y0, y1, {sums[0]} AS lo, {sums[1]} AS hi FROM (SELECT *, {', '.join(ends)} FROM (SELECT *, {angles} FROM {source} JOIN coefs USING (gx, gy))))"


def nodes(poly: PolySpec, bounds: str) -> str:
    """``node``: every rectangle a branch and bound visits, by recursion; ``judged`` adds its state. ``bounds`` gives rows ``rel, bound``."""
    open_ = f"lo < bound AND hi >= bound AND greatest(x1 - x0, y1 - y0) > {poly.leaf}"
    centre = {z: f"({z}0 + {z}1) / {poly.macro}::DOUBLE - 1.0::DOUBLE" for z in "xy"}
    return (
        f"node AS (SELECT gx, gy, rel, bound, 0 AS level, 0::BIGINT AS x0, {poly.macro}::BIGINT AS x1, 0::BIGINT AS y0, {poly.macro}::BIGINT AS y1 FROM coefs, ({bounds}) UNION ALL "
        "SELECT gx, gy, rel, bound, level + 1, CASE WHEN q % 2 = 0 THEN x0 ELSE (x0 + x1) // 2 END, CASE WHEN q % 2 = 0 THEN (x0 + x1) // 2 ELSE x1 END, CASE WHEN q < 2 THEN y0 ELSE (y0 + y1) // 2 END, CASE WHEN q < 2 THEN (y0 + y1) // 2 ELSE y1 END "
        f"FROM (SELECT * FROM {_bounded(poly, 'node')} WHERE {open_}), range(4) r(q)), "
        f"judged AS (SELECT n.gx, n.gy, rel, level, x0, x1, y0, y1, CASE WHEN lo >= bound THEN 'accept' WHEN hi < bound THEN 'reject' WHEN greatest(x1 - x0, y1 - y0) > {poly.leaf} THEN 'open' WHEN {model(poly, centre['x'], centre['y'])} >= bound THEN 'dense' ELSE 'sparse' END AS state FROM {_bounded(poly, 'node')} n JOIN coefs c ON n.gx = c.gx AND n.gy = c.gy)"
    )


def squares(strategies: dict[str, str], l: int) -> str:
    """``chosen(strategy, ax, ay, n)`` from ``anchor(ax, ay, n)``: of the anchors in a strategy's order, one by one, the next that overlaps none taken before."""
    ranked = " UNION ALL ".join(f"SELECT '{s}' AS strategy, row_number() OVER (ORDER BY {o}) AS r, ax, ay, n FROM anchor" for s, o in strategies.items())
    first = " UNION ALL ".join(f"SELECT '{s}' AS strategy, 0::BIGINT AS r, []::BIGINT[] AS xs, []::BIGINT[] AS ys" for s in strategies)
    free = f"len(list_filter(range(1, len(p.xs) + 1), lambda i: abs(p.xs[i] - a.ax) < {l} AND abs(p.ys[i] - a.ay) < {l})) = 0"
    return (
        f"ranked AS MATERIALIZED ({ranked}), pick AS ({first} UNION ALL SELECT p.strategy, min(a.r), list_append(any_value(p.xs), arg_min(a.ax, a.r)), list_append(any_value(p.ys), arg_min(a.ay, a.r)) FROM pick p JOIN ranked a ON a.strategy = p.strategy AND a.r > p.r WHERE {free} GROUP BY p.strategy), "
        "chosen AS (SELECT strategy, ax, ay, n FROM pick JOIN ranked USING (strategy, r))"
    )


def real_bound(l: int, rel: int, edge: int = EDGE) -> str:
    return f"(SELECT count(*) * {rel} * {l}::DOUBLE * {l} / ({edge}::DOUBLE * {edge}) FROM carrier)"
