"""Incremental maintenance: reports stream in, and counters, coefficients and each object's last motion are kept as versions of Parquet tables.

A micro-batch pairs its reports with the kept last motions, turns them into insertions and deletions, adds their deltas to the state and writes the next version; its
batch id names the version, so a batch that is run again writes the same version once more.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..config import GridSpec, Horizon, PolySpec
from ..operators import cheb, histogram
from ..operators.motion import pair_updates

_MOTION = "oid long, ref_t int, x long, y long, vx long, vy long, event_id long"
_HIST = "t int, ci int, cj int, n long"
_COEF = "t int, gx int, gy int, coef array<double>, l long"


class Maintainer:
    """Keeps state under ``path``: ``hist``, ``coef`` and ``motion`` tables, each in a folder per version with a mark once it is whole."""

    def __init__(self, path: str, horizon: Horizon = Horizon(), grid: GridSpec = GridSpec(), poly: PolySpec | None = PolySpec(), l: int = 40_000, keep: int = 2) -> None:
        self.path, self.horizon, self.grid, self.poly, self.l, self.keep = path.rstrip("/"), horizon, grid, poly, l, keep

    def _versions(self, spark: SparkSession) -> list[int]:
        root = spark._jvm.org.apache.hadoop.fs.Path(self.path)
        fs = root.getFileSystem(spark._jsc.hadoopConfiguration())
        if not fs.exists(root):
            return []
        names = [s.getPath().getName() for s in fs.listStatus(root)]
        whole = [int(n[1:]) for n in names if n.startswith("v") and n[1:].isdigit()]
        return sorted(v for v in whole if fs.exists(spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/v{v}/motion/_SUCCESS")))

    def read(self, spark: SparkSession, table: str, version: int | None = None) -> DataFrame:
        """A kept table, of the last whole version unless another is named; empty before the first batch."""
        schema = {"hist": _HIST, "coef": _COEF, "motion": _MOTION}[table]
        have = self._versions(spark)
        at = have[-1] if version is None and have else version
        return spark.createDataFrame([], schema) if at is None or at not in have else spark.read.schema(schema).parquet(f"{self.path}/v{at}/{table}")

    def apply(self, batch: DataFrame, batch_id: int) -> None:
        """One micro-batch of reports ``event_id, oid, ref_t, x, y, vx, vy``.

        A report that is older than its object's kept motion is late: its motion ended where that began, before any tick that is kept, so it changes nothing. The present
        tick never goes back.
        """
        spark = batch.sparkSession
        before = [v for v in self._versions(spark) if v < batch_id]
        old = before[-1] if before else -1
        state = {t: self.read(spark, t, old) for t in ("hist", "motion", *(["coef"] if self.poly is not None else []))}
        reports = batch.select("event_id", "oid", "ref_t", "x", "y", "vx", "vy").dropDuplicates(["event_id"])
        ticks = [df.agg(F.max("ref_t")).first()[0] for df in (reports, state["motion"])]
        if ticks == [None, None]:
            return
        now = max(t for t in ticks if t is not None)
        kept = state["motion"].select("oid", F.struct("ref_t", "event_id").alias("last"))
        reports = reports.join(kept, "oid", "left").where(F.col("last").isNull() | (F.struct("ref_t", "event_id") > F.col("last"))).drop("last")
        both = reports.withColumn("new", F.lit(True)).unionByName(state["motion"].withColumn("new", F.lit(False)))
        ups = pair_updates(both, "event_id", self.horizon, "new")  # pairs within the batch and with the kept motions
        target = f"{self.path}/v{batch_id}"
        hist = histogram.merge_histogram(state["hist"], histogram.histogram_deltas(ups, self.grid, self.horizon), now)
        hist.write.mode("overwrite").partitionBy("t").parquet(f"{target}/hist")
        if self.poly is not None:
            coef = cheb.merge_coefs(state["coef"].drop("l"), cheb.coef_deltas(ups, self.poly, self.l, self.horizon), now)
            coef.withColumn("l", F.lit(self.l).cast("long")).write.mode("overwrite").parquet(f"{target}/coef")
        last = both.groupBy("oid").agg(F.max_by(F.struct("ref_t", "x", "y", "vx", "vy", "event_id"), F.struct("ref_t", "event_id")).alias("m")).select("oid", "m.*")
        # an object silent past its horizon is forgotten: its counters have run out too
        last.where(F.col("ref_t") + self.horizon.length >= now).select("oid", "ref_t", "x", "y", "vx", "vy", "event_id").write.mode("overwrite").parquet(f"{target}/motion")
        for v in self._versions(spark)[: -self.keep]:
            p = spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/v{v}")
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)

    def start(self, reports: DataFrame, checkpoint: str, once: bool = True) -> StreamingQuery:
        """Runs over a streaming DataFrame of reports; ``once`` ends when what is there has been read."""
        writer = reports.writeStream.foreachBatch(self.apply).option("checkpointLocation", checkpoint)
        return (writer.trigger(availableNow=True) if once else writer).start()


def report_counts(events: DataFrame, width: str = "8 hours", slide: str | None = None, late: str = "16 hours") -> DataFrame:
    """Reports per tumbling or sliding window of event time; on a stream, rows later than ``late`` behind the newest are dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def activity_sessions(events: DataFrame, gap: str = "12 hours", late: str = "16 hours") -> DataFrame:
    """Sessions of each user's reports."""
    w = F.session_window("ts", gap)
    return events.withWatermark("ts", late).groupBy("user_id", w.alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def unique_reports(events: DataFrame, late: str = "16 hours") -> DataFrame:
    """Each event once, as far back as the watermark reaches."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events.dropDuplicates(["event_id"])
