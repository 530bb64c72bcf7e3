"""Sinks for regions and state: Parquet by tick, WKT text, GeoJSON lines."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.scalar import rect_wkt


def write_by_tick(df: DataFrame, path: str, mode: str = "overwrite") -> None:
    """Parquet partitioned by ``t``: reading one tick prunes the others."""
    df.write.mode(mode).partitionBy("t").parquet(path)


def write_wkt(rects: DataFrame, path: str) -> None:
    """One polygon per line."""
    rects.select(rect_wkt().alias("value")).write.mode("overwrite").text(path)


def geojson(rects: DataFrame, keys: tuple[str, ...] = ("t",)) -> DataFrame:
    """``value``: one GeoJSON feature per rectangle, other columns named in ``keys`` as properties."""
    x, y = ([F.col(f"{z}_{s}") for s in ("lo", "hi")] for z in "xy")
    ring = F.array(*(F.array(a, b) for a, b in ((x[0], y[0]), (x[1], y[0]), (x[1], y[1]), (x[0], y[1]), (x[0], y[0]))))
    shape = F.struct(F.lit("Polygon").alias("type"), F.array(ring).alias("coordinates"))
    return rects.select(F.to_json(F.struct(F.lit("Feature").alias("type"), shape.alias("geometry"), F.struct(*keys).alias("properties"))).alias("value"))


def write_geojson(rects: DataFrame, path: str, keys: tuple[str, ...] = ("t",)) -> None:
    geojson(rects, keys).write.mode("overwrite").text(path)
