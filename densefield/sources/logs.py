"""Update logs as CSV or JSON lines."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

UPDATE_SCHEMA = "op string, now int, ref_t int, oid long, x long, y long, vx long, vy long"


def read_updates(spark: SparkSession, path: str, form: str = "csv", bad_path: bool = False) -> DataFrame:
    """Insertions and deletions of a log. Malformed lines and rows with a null field are left out; with ``bad_path`` they are what is returned."""
    reader = spark.read.schema(UPDATE_SCHEMA + ", _bad string").option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_bad")
    rows = reader.csv(path, header=True) if form == "csv" else reader.json(path)
    names = [c for c in rows.columns if c != "_bad"]
    whole = " and ".join(f"{c} is not null" for c in names) + " and op in ('I', 'D') and _bad is null"
    return rows.where(f"not coalesce({whole}, false)") if bad_path else rows.where(whole).select(names)


def write_updates(updates: DataFrame, path: str, form: str = "csv") -> None:
    writer = updates.write.mode("overwrite")
    writer.csv(path, header=True) if form == "csv" else writer.json(path)
