"""Moving objects derived from the given tables: skewed points on roads between 25 hubs, in whole units, equal in Spark and DuckDB.

The expressions are kept once, as text that both engines read; only whole division is spelled differently.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_P = 1000003
#: suppliers, two numbers each, up to which they are broadcast
_BROADCAST_HUBS = 1_000_000
#: coefficients of the four hashes
_HASHES = {"u1": (48271, 16807, 11), "u2": (30269, 69621, 23), "u3": (40692, 39373, 37), "u4": (52774, 26993, 53)}

# name -> (tables and joins, key, origin hub, destination hub, oid, reference tick, further columns)
CARRIERS = {
    "orders": ("orders JOIN customer ON o_custkey = c_custkey", "o_orderkey", "c_nationkey", "(o_orderkey * 17 + 5) % 25", "o_orderkey", "0", {"o_orderpriority": "o_orderpriority"}),
    "lineitem": (
        "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey",
        "l_orderkey * 131 + l_linenumber * 31 + l_partkey * 7 + l_suppkey", "c_nationkey", "s_nationkey", "l_orderkey * 131 + l_linenumber * 31 + l_partkey * 7 + l_suppkey", "0", {"l_returnflag": "l_returnflag"},
    ),
    "events": ("events", "event_id", "user_id % 25", "{prop} % 25", "user_id", "{tick}", {"event_id": "event_id", "event_type": "event_type"}),
    "supplier": ("supplier", "s_suppkey", "s_nationkey", "(s_suppkey * 17 + 5) % 25", "s_suppkey", "0", {}),
}
_PROP = {"spark": "CAST(get_json_object(props, '$.k') AS BIGINT)", "duckdb": "CAST(json_extract_string(props, '$.k') AS BIGINT)"}
_TICK = {"spark": "CAST(floor((unix_micros(CAST(ts AS TIMESTAMP)) - 1704067200000000) / 28800000000) AS INT)", "duckdb": "CAST(floor((epoch_us(ts) - 1704067200000000) / 28800000000) AS INT)"}


def _steps(name: str, engine: str) -> list[dict[str, str]]:
    _, key, o, d, oid, ref, more = CARRIERS[name]
    fill = {"prop": _PROP[engine], "tick": _TICK[engine]}
    div = (lambda a, b: f"(({a}) div ({b}))") if engine == "spark" else (lambda a, b: f"(({a}) // ({b}))")
    key, o, d, oid, ref = (x.format(**fill) for x in (key, o, d, oid, ref))
    first = {"k": f"CAST({key} AS BIGINT) % {_P}", "o": f"CAST({o} AS BIGINT)", "d": f"CAST({d} AS BIGINT)", "oid": f"CAST({oid} AS BIGINT)", "ref_t": f"CAST({ref} AS INT)", **more}
    second = {u: f"(k * k * {a} + k * {b} + {c}) % {_P}" for u, (a, b, c) in _HASHES.items()}
    second |= {f"{h}{axis}": f"50000 + (({mul} * {h} + {add}) % 25) * 37500" for h in "od" for axis, mul, add in (("x", 7, 0), ("y", 11, 3))}
    third = {"f": div("u1 * u1", str(_P)), "ex": "CASE WHEN o = d THEN u2 - 500001 ELSE dx - ox END", "ey": "CASE WHEN o = d THEN u3 - 500001 ELSE dy - oy END", "s": "250 + " + div(div("u4 * u4", str(_P)) + " * 1417", str(_P))}
    fourth = {z: div(f"o{z} * ({_P} - f) + d{z} * f", str(_P)) + " + " + div(f"60000 * {u}", str(_P)) + " - 30000" for z, u in (("x", "u2"), ("y", "u3"))}
    fourth |= {f"v{z}": f"CAST(floor(s * e{z} / sqrt(CAST(greatest(ex * ex + ey * ey, 1) AS DOUBLE))) AS BIGINT)" for z in "xy"}
    return [first, second, third, fourth]


def carrier(spark: SparkSession, sf_dir: str, name: str = "orders") -> DataFrame:
    """``oid, ref_t, x, y, vx, vy`` and the carrier's group column. Unknown keys join nothing and are left out."""
    base = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("orders", "customer", "lineitem", "supplier", "events") if t in CARRIERS[name][0]}
    first, *rest = _steps(name, "spark")
    if name == "orders":
        df = base["orders"].join(base["customer"], F.col("o_custkey") == F.col("c_custkey"))
    elif name == "lineitem":
        # lines are sent as few short columns: what only the key needs is folded into it before lines meet orders, whose hubs are found first
        line = base["lineitem"].select("l_orderkey", "l_suppkey", *(F.expr(first[c]).alias(c) for c in ("k", "oid")), *CARRIERS[name][6])
        first |= {"k": "k", "oid": "oid"}
        home = base["orders"].join(base["customer"], F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_nationkey")
        hub = base["supplier"].select("s_suppkey", "s_nationkey")
        hub = hub.hint("broadcast") if hub.count() <= _BROADCAST_HUBS else hub
        df = line.join(hub, F.col("l_suppkey") == F.col("s_suppkey")).drop("l_suppkey").join(home, F.col("l_orderkey") == F.col("o_orderkey"))
    else:
        df = base[name]
    more = list(CARRIERS[name][6])
    df = df.select(*(F.expr(e).alias(c) for c, e in first.items()))
    for step in rest:
        df = df.select("*", *(F.expr(e).alias(c) for c, e in step.items()))
    # a one-row generator keeps filters on x and y from being pushed down as copies of the whole derivation
    return df.select("oid", "ref_t", *more, F.inline(F.array(F.struct("x", "y", "vx", "vy")))).select("oid", "ref_t", "x", "y", "vx", "vy", *more)


def carrier_sql(name: str = "orders") -> str:
    """The same as a DuckDB query."""
    first, *rest = _steps(name, "duckdb")
    q = f"SELECT {', '.join(f'{e} AS {c}' for c, e in first.items())} FROM {CARRIERS[name][0]}"
    for step in rest:
        q = f"SELECT *, {', '.join(f'{e} AS {c}' for c, e in step.items())} FROM ({q})"
    return f"SELECT {', '.join(['oid', 'ref_t', 'x', 'y', 'vx', 'vy', *CARRIERS[name][6]])} FROM ({q})"


def embedding_plane(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Static points: the first two components of each embedding, scaled by a million and shifted into ``[0, 2_000_000)²``."""
    e = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    at = [F.floor(F.col("embedding")[i].cast("double") * 1_000_000).cast("long") + 1_000_000 for i in (0, 1)]
    return e.select(F.col("vec_id").alias("oid"), F.lit(0).alias("ref_t"), at[0].alias("x"), at[1].alias("y"), F.lit(0).cast("long").alias("vx"), F.lit(0).cast("long").alias("vy"))


EMBEDDING_SQL = "SELECT vec_id AS oid, 0 AS ref_t, CAST(floor(CAST(embedding[1] AS DOUBLE) * 1000000) AS BIGINT) + 1000000 AS x, CAST(floor(CAST(embedding[2] AS DOUBLE) * 1000000) AS BIGINT) + 1000000 AS y, CAST(0 AS BIGINT) AS vx, CAST(0 AS BIGINT) AS vy FROM embeddings"


def attribute_plane(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Static points of a plane that is no map: quantity (50 values, so many ties) against price in cents scaled into a million."""
    li = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    x, y = F.floor(F.col("l_quantity") * 10000).cast("long"), F.floor(F.col("l_extendedprice") * 9).cast("long")
    zero = F.lit(0).cast("long")
    return li.select(F.col("l_orderkey").alias("oid"), F.lit(0).alias("ref_t"), x.alias("x"), y.alias("y"), zero.alias("vx"), zero.alias("vy"))


ATTRIBUTE_SQL = "SELECT l_orderkey AS oid, 0 AS ref_t, CAST(floor(l_quantity * 10000) AS BIGINT) AS x, CAST(floor(l_extendedprice * 9) AS BIGINT) AS y, CAST(0 AS BIGINT) AS vx, CAST(0 AS BIGINT) AS vy FROM lineitem"
