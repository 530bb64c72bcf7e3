"""Positions of many objects as one binary value for each key: sorted, as differences, weights of equal positions added up, compressed. About three bytes an object instead of a row."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.scalar import floor_div
from .cuts import cut

#: rows held before they are packed
_HELD = 1_000_000
_WIDE = 1 << 16


def _planes(v: np.ndarray) -> tuple[int, bytes]:
    """How many low bytes the values take, and these bytes, all lowest ones first."""
    k = 8 if v.min() < 0 else max(1, -(-int(v.max()).bit_length() // 8))
    return k, np.ascontiguousarray(v, "<i8").view(np.uint8).reshape(-1, 8)[:, :k].T.tobytes()


def merged(at: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values in order, and the sums of their weights."""
    order = np.argsort(at, kind="stable")
    at, w = at[order], w[order]
    first = np.flatnonzero(np.append(True, at[1:] != at[:-1])) if len(at) else np.zeros(0, np.int64)
    return at[first], np.add.reduceat(w, first) if len(first) else w


def packed_values(at: np.ndarray, w: np.ndarray) -> bytes:
    """``at`` ascending and not negative."""
    (a, first), (b, second) = _planes(np.diff(at, prepend=0)), _planes(w)
    return bytes((a, b)) + zlib.compress(first + second, 1)


def values(pack: bytes) -> tuple[np.ndarray, np.ndarray]:
    a, b = pack[0], pack[1]
    raw = np.frombuffer(zlib.decompress(pack[2:]), np.uint8)
    n = len(raw) // (a + b)
    out = []
    for k, own in ((a, raw[: a * n]), (b, raw[a * n :])):
        wide = np.zeros((n, 8), np.uint8)
        wide[:, :k] = own.reshape(k, n).T
        out.append(wide.view("<i8").ravel())
    return np.cumsum(out[0]), out[1]


def pack(rows: DataFrame, keys: list[str], span: int) -> DataFrame:
    """``keys.., rx, ry[, w]``, with ``rx`` and ``ry`` in ``[0, span)``, as ``keys.., pack``: one row for each key and some hundred thousand rows of a task, no shuffle."""
    w = ["w"] if "w" in rows.columns else []

    def flush(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        table = pa.Table.from_batches(held)
        code = np.zeros(len(table), np.int64)
        for k in keys:
            own = table.column(k).combine_chunks().dictionary_encode(null_encoding="encode").indices.to_numpy().astype(np.int64)
            code = np.unique(code * (own.max() + 1) + own, return_inverse=True)[1] if code.any() else own
        at = table.column("rx").to_numpy() * span + table.column("ry").to_numpy()
        weight = table.column("w").to_numpy().astype(np.int64) if w else np.ones(len(at), np.int64)
        order = np.argsort(code, kind="stable")
        ends = np.flatnonzero(np.diff(code[order], append=-1)) + 1
        groups = [order[a:b] for a, b in zip(np.append(0, ends[:-1]), ends)]
        got = pa.array([packed_values(*merged(at[g], weight[g])) for g in groups], pa.binary())
        some = table.select(keys).take(pa.array([g[0] for g in groups])).combine_chunks()
        return pa.RecordBatch.from_arrays([*(c.combine_chunks() for c in some.columns), got], [*keys, "pack"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in batches:
            if len(b):
                held.append(b)
            if sum(map(len, held)) >= _HELD:
                yield flush(held)
                held = []
        if held:
            yield flush(held)

    schema = ", ".join([f"`{k}` {rows.schema[k].dataType.simpleString()}" for k in keys] + ["pack binary"])
    return rows.select(*keys, "rx", "ry", *w).mapInArrow(run, schema)


def unpacked(column: pa.ChunkedArray, span: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``rx``, ``ry`` and weights of all packs together, by ``rx``, equal positions once."""
    got = [values(p) for p in column.to_pylist()]
    at, w = merged(*(np.concatenate(v) for v in zip(*got))) if got else (np.zeros(0, np.int64),) * 2
    return at // span, at % span, w


def kept_positions(pos: DataFrame) -> DataFrame:
    """``t, x, y, w`` of ``pos(t, x, y)`` from a reliable checkpoint of packs: what ``pos`` is derived from is read, and joined, once. Equal positions of a pack are one row."""
    tiles = pos.select("t", floor_div("x", _WIDE).alias("tj"), floor_div("y", _WIDE).alias("ti"), "x", "y")
    rel = {r: (F.col(z) - F.col(c) * _WIDE).cast("long") for r, z, c in (("rx", "x", "tj"), ("ry", "y", "ti"))}
    kept = cut(pack(tiles.select("t", "ti", "tj", *(v.alias(k) for k, v in rel.items())), ["t", "ti", "tj"], _WIDE))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for t, ti, tj, p in zip(*(b.column(c).to_pylist() for c in ("t", "ti", "tj", "pack"))):
                at, w = values(p)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), t, np.int32)), pa.array(at // _WIDE + tj * _WIDE), pa.array(at % _WIDE + ti * _WIDE), pa.array(w)], ["t", "x", "y", "w"])

    return kept.mapInArrow(run, "t int, x long, y long, w long")
