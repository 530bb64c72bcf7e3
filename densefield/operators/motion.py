"""Linear motion: positions, trajectories, pairs of old and new motion."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import Domain, Horizon

OBJECT_COLUMNS = {"oid": "bigint", "ref_t": "int", "x": "bigint", "y": "bigint", "vx": "bigint", "vy": "bigint"}


def validate_objects(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(good, bad) rows: names and types are checked now, null fields part the rows. Other columns stay."""
    have = dict(df.dtypes)
    wrong = {c: have.get(c) for c, t in OBJECT_COLUMNS.items() if have.get(c) != t}
    if wrong:
        raise TypeError(f"expected {OBJECT_COLUMNS}, but found {wrong}")
    whole = F.lit(True)
    for c in OBJECT_COLUMNS:
        whole = whole & F.col(c).isNotNull()
    return df.where(whole), df.where(~whole)


def scaled(df: DataFrame, scale: float) -> DataFrame:
    """Float positions and velocities as whole units (rounded down)."""
    return df.withColumns({c: F.floor(F.col(c) * scale).cast("long") for c in ("x", "y", "vx", "vy")})


def in_domain(x: Column, y: Column, dom: Domain, outside: str = "drop", halo: int = 0) -> Column:
    """Inside ``[0, edge)²``, with ``outside="halo"`` inside the domain widened by ``halo`` units, with ``"all"`` anywhere."""
    if outside not in ("drop", "halo", "all"):
        raise ValueError(f"unknown way {outside}")
    if outside == "all":
        return F.lit(True)
    ring = halo if outside == "halo" else 0
    return (x >= -ring) & (x < dom.edge + ring) & (y >= -ring) & (y < dom.edge + ring)


def positions_at(objs: DataFrame, t: int, dom: Domain = Domain(), by: tuple[str, ...] = (), outside: str = "drop", halo: int = 0) -> DataFrame:
    """``[by...], oid, t, x, y[, w]`` of the objects that are in the domain at tick ``t``."""
    keep = [*by, "oid", *(["w"] if "w" in objs.columns else [])]
    dt = F.lit(t) - F.col("ref_t")
    x, y = F.col("x") + F.col("vx") * dt, F.col("y") + F.col("vy") * dt
    return objs.select(*keep, F.lit(t).alias("t"), x.alias("x"), y.alias("y")).where(in_domain(F.col("x"), F.col("y"), dom, outside, halo))


def trajectories(objs: DataFrame, t1: Column | int, t2: Column | int, dom: Domain = Domain(), by: tuple[str, ...] = (), outside: str = "drop", halo: int = 0) -> DataFrame:
    """``[by...], oid, t, x, y[, w]`` for every tick of ``[t1, t2]``; rows whose last tick is before the first have none (``sequence`` would count down)."""
    t1, t2 = (F.lit(v) if isinstance(v, int) else v for v in (t1, t2))
    keep = [*by, "oid", *(["w"] if "w" in objs.columns else [])]
    rows = objs.where(t2 >= t1).select(*keep, "ref_t", "x", "y", "vx", "vy", F.explode(F.sequence(t1.cast("int"), t2.cast("int"))).alias("t"))
    dt = F.col("t") - F.col("ref_t")
    rows = rows.select(*keep, "t", (F.col("x") + F.col("vx") * dt).alias("x"), (F.col("y") + F.col("vy") * dt).alias("y"))
    return rows.where(in_domain(F.col("x"), F.col("y"), dom, outside, halo))


def positions_between(objs: DataFrame, t1: int, t2: int | None = None, dom: Domain = Domain(), by: tuple[str, ...] = (), outside: str = "drop", halo: int = 0) -> DataFrame:
    """``positions_at`` one tick, or at every tick of ``[t1, t2]``."""
    if t2 is None or t2 == t1:
        return positions_at(objs, t1, dom, by, outside, halo)
    return trajectories(objs, t1, t2, dom, by, outside, halo)


def velocity_from_reports(reports: DataFrame) -> DataFrame:
    """Velocity of each report from the object's next position: ``(x2 - x1) / dt``, rounded down; the last report of an object has none."""
    w = Window.partitionBy("oid").orderBy("ref_t")
    dt = F.lead("ref_t").over(w) - F.col("ref_t")
    return reports.withColumns({f"v{z}": F.floor((F.lead(z).over(w) - F.col(z)) / F.when(dt > 0, dt)) for z in "xy"})


def pair_updates(reports: DataFrame, order: str = "event_id", horizon: Horizon = Horizon(), new: str | None = None) -> DataFrame:
    """Reports as updates: each inserts its motion, and deletes the object's previous one if that still reaches this tick.

    ``op, now, ref_t, oid, x, y, vx, vy``: the deletion has the new report's tick as ``now`` and the old motion's numbers. ``new`` names a
    flag: rows without it are known motions that only serve as predecessors.
    """
    w = Window.partitionBy("oid").orderBy("ref_t", order)
    motion = ["ref_t", "x", "y", "vx", "vy"]
    old = F.lag(F.struct(*motion)).over(w)
    both = reports.select("oid", *motion, old.alias("old"), *([new] if new else []))
    both = both.where(new) if new else both
    ins = both.select(F.lit("I").alias("op"), F.col("ref_t").alias("now"), "ref_t", "oid", "x", "y", "vx", "vy")
    gone = both.where(F.col("old").isNotNull() & (F.col("old.ref_t") + horizon.length >= F.col("ref_t")))
    gone = gone.select(F.lit("D").alias("op"), F.col("ref_t").alias("now"), F.col("old.ref_t").alias("ref_t"), "oid", *(F.col(f"old.{c}").alias(c) for c in motion[1:]))
    return ins.unionByName(gone)


def last_reports(reports: DataFrame, t: int, order: str = "event_id") -> DataFrame:
    """As-of: each object's last report at or before tick ``t``."""
    w = Window.partitionBy("oid").orderBy(F.desc("ref_t"), F.desc(order))
    return reports.where(F.col("ref_t") <= t).withColumn("_r", F.row_number().over(w)).where("_r = 1").drop("_r")


def motion_validity(reports: DataFrame, ticks: DataFrame, order: str = "event_id") -> DataFrame:
    """Interval join of ``ticks(t)`` with each motion's validity from its report to the next one: ``oid, t, x, y``.

    A motion meets ``t`` if ``ref_t <= t < next``; each motion is spread over its own ticks, so the join is on equality.
    """
    w = Window.partitionBy("oid").orderBy("ref_t", order)
    until = F.coalesce(F.lead("ref_t").over(w), F.col("ref_t") + Horizon().length + 1)
    spans = reports.withColumn("until", until).where("until > ref_t").withColumn("t", F.explode(F.sequence(F.col("ref_t"), F.col("until") - 1)))
    dt = F.col("t") - F.col("ref_t")
    return spans.join(ticks, "t").select("oid", "t", (F.col("x") + F.col("vx") * dt).alias("x"), (F.col("y") + F.col("vy") * dt).alias("y"))
