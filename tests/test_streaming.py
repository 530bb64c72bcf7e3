"""Maintenance by a stream equals the batch build; sources and sinks."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from densefield.config import GridSpec, Horizon, PolySpec
from densefield.operators import cheb, histogram, motion
from densefield.plans import api
from densefield.sources.carriers import carrier
from densefield.sources.generator import MovingObjects
from densefield.sources.logs import read_updates, write_updates
from densefield.streaming.maintain import Maintainer, report_counts, unique_reports
from densefield.streaming.motions import paired_stream

from .conftest import DATA

GRID, POLY = GridSpec(20), PolySpec(4, 3, 20)
COLS = ["event_id", "oid", "ref_t", "x", "y", "vx", "vy"]


@pytest.fixture(scope="module")
def reports(spark):
    return carrier(spark, DATA, "events").where("ref_t < 12").select(*COLS)


def cells(df):
    return {(r.t, r.ci, r.cj): r.n for r in df.collect()}


def test_stream_equals_batch(spark, reports, tmp_path):
    source = str(tmp_path / "in")
    for n, (lo, hi) in enumerate(((0, 4), (4, 8), (8, 12))):
        reports.where((F.col("ref_t") >= lo) & (F.col("ref_t") < hi)).coalesce(1).write.mode("append").parquet(source)
    stream = spark.readStream.schema(reports.schema).option("maxFilesPerTrigger", 1).parquet(source)
    keeper = Maintainer(str(tmp_path / "state"), Horizon(), GRID, POLY, 100_000)
    query = keeper.start(stream, str(tmp_path / "check"))
    query.awaitTermination()
    ups = motion.pair_updates(reports)
    want = histogram.histogram_deltas(ups, GRID).where("t >= 11")
    assert cells(keeper.read(spark, "hist")) == cells(want)
    ours = {(r.t, r.gx, r.gy): r.coef for r in keeper.read(spark, "coef").collect()}
    for r in cheb.coef_deltas(ups, POLY, 100_000).where("t >= 11").collect():
        assert ours[r.t, r.gx, r.gy] == pytest.approx(r.coef, abs=1e-9)
    last = motion.last_reports(reports, 11)
    # within the window the kept counters are those of all last reports
    now = histogram.build_histogram(last, GRID, 11)
    assert cells(keeper.read(spark, "hist").where("t = 11")) == cells(now)
    kept = api.dense_regions(last, 100_000, 11, rho=2e-10, grid=GRID, state=keeper.read(spark, "hist"))
    assert {tuple(r) for r in kept.collect()} == {tuple(r) for r in api.dense_regions(last, 100_000, 11, rho=2e-10, grid=GRID).collect()}
    with pytest.raises(ValueError):
        api.dense_regions(last, 60_000, 11, rho=2e-10, method="cheb", poly=POLY, state=keeper.read(spark, "coef"))
    # a batch that is run again leaves the same state
    again = cells(keeper.read(spark, "hist"))
    keeper.apply(spark.read.schema(reports.schema).parquet(source).where("ref_t >= 8"), keeper._versions(spark)[-1])
    assert cells(keeper.read(spark, "hist")) == again


def test_shuffled_reports(spark, reports, tmp_path):
    """Reports in any order: late ones change nothing, the present never goes back, and the state is that of the batch replay."""
    keeper = Maintainer(str(tmp_path / "state"), Horizon(4, 2), GRID, POLY, 100_000)
    bare = Maintainer(str(tmp_path / "bare"), Horizon(4, 2), GRID, None)
    rows = reports.withColumn("part", F.pmod(F.xxhash64("event_id"), F.lit(3)))
    for n in range(3):
        keeper.apply(rows.where(F.col("part") == n).drop("part"), n)
        bare.apply(rows.where(F.col("part") == n).drop("part"), n)
    ups = motion.pair_updates(reports, horizon=Horizon(4, 2))
    want = cells(histogram.histogram_deltas(ups, GRID, Horizon(4, 2)).where("t >= 11"))
    assert cells(keeper.read(spark, "hist")) == cells(bare.read(spark, "hist")) == want and want
    ours = {(r.t, r.gx, r.gy): r.coef for r in keeper.read(spark, "coef").collect()}
    for r in cheb.coef_deltas(ups, POLY, 100_000, Horizon(4, 2)).where("t >= 11").collect():
        # what a replay inserts and deletes again leaves zeros; the stream never had it
        assert ours.get((r.t, r.gx, r.gy), [0.0] * len(r.coef)) == pytest.approx(r.coef, abs=1e-9)
    keeper.apply(reports.where("ref_t < 3"), 3)
    assert cells(keeper.read(spark, "hist")) == want
    one = spark.createDataFrame([(1, 1, 10, 500_000, 500_000, 0, 0)], reports.schema)
    late = spark.createDataFrame([(2, 1, 5, 500_000, 500_000, 0, 0)], reports.schema)
    single = Maintainer(str(tmp_path / "one"), Horizon(4, 2), GRID, None)
    single.apply(one, 0)
    single.apply(late, 1)
    assert set(cells(single.read(spark, "hist")).values()) == {1} and min(t for t, _, _ in cells(single.read(spark, "hist"))) == 10


def test_functions_import_without_a_session():
    import subprocess
    import sys

    assert subprocess.run([sys.executable, "-c", "import densefield.udx"], capture_output=True, cwd=".").returncode == 0


def test_stateful_pairs(spark, tmp_path):
    events = spark.read.parquet(f"{DATA}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    rows = carrier(spark, DATA, "events").where("ref_t < 9").join(events, "event_id").select("ts", *COLS)
    source = str(tmp_path / "in")
    rows.coalesce(1).write.parquet(source)
    out = paired_stream(spark.readStream.schema(rows.schema).parquet(source))
    query = out.writeStream.format("memory").queryName("pairs").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination()
    want = motion.pair_updates(rows)
    cols = want.columns
    assert sorted(map(tuple, spark.table("pairs").select(cols).collect())) == sorted(map(tuple, want.collect()))


def test_windows_on_a_stream(spark, tmp_path):
    events = spark.read.parquet(f"{DATA}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    source = str(tmp_path / "in")
    events.union(events.limit(50)).coalesce(1).write.parquet(source)
    stream = unique_reports(spark.readStream.schema(events.schema).parquet(source))
    counts = stream.groupBy(F.window("ts", "8 hours")).agg(F.count(F.lit(1)).alias("n"))
    query = counts.writeStream.format("memory").queryName("counts").outputMode("complete").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert sorted((r.window.start, r.n) for r in spark.table("counts").collect()) == sorted((r.start, r.n) for r in report_counts(events).collect())


def test_generator_and_logs(spark, tmp_path):
    spark.dataSource.register(MovingObjects)
    read = lambda layout: spark.read.format("moving_objects").option("rows", 500).option("layout", layout).load()
    assert {tuple(r) for r in read("hub").collect()} == {tuple(r) for r in read("hub").collect()}
    assert read("uniform").where("x between 0 and 999999 and y between 0 and 999999").count() == 500
    speed = read("road").select(F.sqrt(F.col("vx") * F.col("vx") + F.col("vy") * F.col("vy")).alias("s")).agg(F.min("s"), F.max("s")).first()
    assert speed[0] > 240 and speed[1] < 1680
    stream = spark.readStream.format("moving_objects").option("rows", 100).option("ticks", 3).load()
    query = stream.writeStream.format("memory").queryName("gen").option("checkpointLocation", str(tmp_path / "c")).start()
    try:
        query.processAllAvailable()
    finally:
        query.stop()
    assert spark.table("gen").count() >= 10
    ups = motion.pair_updates(carrier(spark, DATA, "events").where("ref_t < 3"))
    for form in ("csv", "json"):
        path = str(tmp_path / form)
        write_updates(ups, path, form)
        assert sorted(map(tuple, read_updates(spark, path, form).select(ups.columns).collect())) == sorted(map(tuple, ups.collect()))
    (tmp_path / "bad.csv").write_text("op,now,ref_t,oid,x,y,vx,vy\nI,1,1,1,2,3,4,5\nX,1,1,1,2,3,4,5\nI,1,1,1,zz,3,4,5\nI,1,,1,2,3,4,5\n")
    assert read_updates(spark, str(tmp_path / "bad.csv")).count() == 1
    assert read_updates(spark, str(tmp_path / "bad.csv"), bad_path=True).count() == 3


def test_sinks(spark, tmp_path):
    import json

    from densefield.sources.sinks import write_by_tick, write_geojson, write_wkt

    rects = spark.createDataFrame([(0, 1, 3, 2, 5), (1, 4, 6, 0, 1)], "t int, x_lo long, x_hi long, y_lo long, y_hi long")
    write_by_tick(rects, str(tmp_path / "p"))
    assert spark.read.parquet(str(tmp_path / "p")).where("t = 1").count() == 1
    write_wkt(rects.where("t = 0"), str(tmp_path / "w"))
    assert spark.read.text(str(tmp_path / "w")).first().value == "POLYGON((1 2,3 2,3 5,1 5,1 2))"
    write_geojson(rects.where("t = 0"), str(tmp_path / "g"))
    got = json.loads(spark.read.text(str(tmp_path / "g")).first().value)
    assert got["geometry"]["coordinates"] == [[[1, 2], [3, 2], [3, 5], [1, 5], [1, 2]]] and got["properties"] == {"t": 0}
