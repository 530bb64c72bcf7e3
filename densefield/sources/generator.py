"""Python data source ``moving_objects``: seeded objects, uniform, around hubs or on roads; batches and streams of reports."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

_SCHEMA = "oid long, ref_t int, x long, y long, vx long, vy long"
_ROWS = 100_000


def objects(first: int, last: int, seed: int, layout: str, edge: int = 1_000_000, tick: int = 0) -> list[np.ndarray]:
    """Columns of objects ``first`` to ``last``."""
    return numbered(np.arange(first, last, dtype=np.uint64), seed, layout, edge, tick)


def numbered(ids: np.ndarray, seed: int, layout: str, edge: int = 1_000_000, tick: int = 0) -> list[np.ndarray]:
    """Columns of the objects with these ids: each object's numbers depend on its id, the seed and the tick only."""
    ids = ids.astype(np.uint64)

    def u(salt: int) -> np.ndarray:
        with np.errstate(over="ignore"):
            z = (ids + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15) + np.uint64((seed * 1_000_003 + tick * 7919 + salt) % 2**63)
            z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return ((z ^ (z >> np.uint64(31))) >> np.uint64(11)).astype(np.float64) / 2.0**53

    x, y = u(1), u(2)
    angle = 2 * np.pi * u(3)
    if layout != "uniform":
        hub = (u(4) ** 2 * 25).astype(int)
        hx, hy = 0.05 + (7 * hub % 25) * 0.0375, 0.05 + ((11 * hub + 3) % 25) * 0.0375
        if layout == "hub":
            r = 0.08 * u(5) ** 2
            x, y = hx + r * np.cos(angle), hy + r * np.sin(angle)
        elif layout == "road":
            to = (u(6) * 25).astype(int)
            tx, ty = 0.05 + (7 * to % 25) * 0.0375, 0.05 + ((11 * to + 3) % 25) * 0.0375
            f = u(5) ** 2
            x, y = hx + (tx - hx) * f + 0.02 * (u(7) - 0.5), hy + (ty - hy) * f + 0.02 * (u(8) - 0.5)
            angle = np.arctan2(ty - hy, tx - hx)
        else:
            raise ValueError(f"unknown layout {layout}")
    speed = 250 + 1417 * u(9) ** 2
    clip = lambda v: np.clip((v * edge).astype(np.int64), 0, edge - 1)
    return [ids.astype(np.int64), np.full(len(ids), tick, np.int32), clip(x), clip(y), np.floor(speed * np.cos(angle)).astype(np.int64), np.floor(speed * np.sin(angle)).astype(np.int64)]


def keyed_objects(keys: DataFrame, seed: int = 42, layout: str = "hub") -> DataFrame:
    """Objects with the (whole, not null) keys of a table's one column as ids, drawn in the tasks that read it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in numbered(b.column(0).to_numpy(zero_copy_only=False), seed, layout)], ["oid", "ref_t", "x", "y", "vx", "vy"])

    return keys.where(keys[keys.columns[0]].isNotNull()).mapInArrow(run, _SCHEMA)


class _Part(InputPartition):
    def __init__(self, first: int, last: int) -> None:
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.rows, self.seed, self.layout = int(options.get("rows", 10_000)), int(options.get("seed", 42)), options.get("layout", "hub")

    def partitions(self) -> list[InputPartition]:
        return [_Part(a, min(a + _ROWS, self.rows)) for a in range(0, max(self.rows, 1), _ROWS)]

    def read(self, part: _Part) -> Iterator[pa.RecordBatch]:
        yield pa.RecordBatch.from_arrays([pa.array(c) for c in objects(part.first, part.last, self.seed, self.layout)], ["oid", "ref_t", "x", "y", "vx", "vy"])


class _Stream(SimpleDataSourceStreamReader):
    """One tick of reports per batch: the share of objects that is due."""

    def __init__(self, options: dict) -> None:
        self.rows, self.seed, self.layout = int(options.get("rows", 1000)), int(options.get("seed", 42)), options.get("layout", "hub")
        self.every, self.ticks = int(options.get("every", 10)), int(options.get("ticks", 30))

    def initialOffset(self) -> dict:
        return {"tick": 0}

    def _tick(self, tick: int) -> Iterator[tuple]:
        cols = [c[tick % self.every :: self.every].tolist() for c in objects(0, self.rows, self.seed, self.layout, tick=tick)]
        return zip(*cols)

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        tick = start["tick"]
        if tick >= self.ticks:
            return iter(()), start
        return self._tick(tick), {"tick": tick + 1}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return (row for tick in range(start["tick"], end["tick"]) for row in self._tick(tick))

    def commit(self, end: dict) -> None:
        pass


class MovingObjects(DataSource):
    """``spark.read.format("moving_objects").option("rows", n).option("layout", "uniform" | "hub" | "road")``; register with ``spark.dataSource.register(MovingObjects)``."""

    @classmethod
    def name(cls) -> str:
        return "moving_objects"

    def schema(self) -> str:
        return _SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return _Stream(self.options)
