"""Shared helpers: the cluster's shared folder, written tables, word hashing and sorted-run iteration over Arrow batches."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_MULTIPLIERS = np.array(
    [0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3],
    dtype=np.uint64,
)
_own: dict[str, str] = {}
_PIECE, _BASE = 1 << 20, 0xD1342543DE82EF95
_grown: dict[str, np.ndarray] = {}
_IS_SPACE = np.isin(np.arange(256), [9, 10, 11, 12, 13, 32])
_LETTERS = np.random.default_rng(20240101).integers(1, 2**63, 256).astype(np.uint64) * np.uint64(2) + np.uint64(1)


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: ``spark.checkpoint.dir``, or a folder of our own only where that is unset (tests in local mode)."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if path:
        return path.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    if "dir" not in _own:
        _own["dir"] = tempfile.mkdtemp(prefix="densefield-")
        atexit.register(shutil.rmtree, _own["dir"], True)
    return "file://" + _own["dir"]


def new_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder."""
    return f"{shared_dir(spark)}/densefield-{name}-{uuid.uuid4().hex}"


def open_fs(uri: str) -> tuple[pafs.FileSystem, str]:
    """File system and path of a URI or an absolute path."""
    if uri.startswith("/"):
        return pafs.LocalFileSystem(), uri
    if uri.startswith("file:"):
        return pafs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    return pafs.FileSystem.from_uri(uri)


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a path of ``new_path`` through Hadoop's file system, wherever it lives."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def private(name: str) -> str:
    """A column name that no table has."""
    return f"_{name}_{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """Writes a table to the shared folder and reads it back: cuts the lineage and survives the loss of executors. The second value is its path, for ``remove``."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def mix64(x: np.ndarray) -> np.ndarray:
    """Finalising bit mixer of 64-bit values."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def spread_join(rows: DataFrame, keyed: DataFrame, keys: list[str], weight: str, total: int) -> DataFrame:
    """Inner join of ``rows`` with ``keyed``, which has one row per key and in ``weight`` the number of ``rows`` with this key; ``total`` is the number of ``rows``.

    Keys that hold 1/4096 of all rows or more are at most 4096, whatever the input: they are broadcast, and their rows stay where they are. The others meet by key, and none
    of them makes a large partition. ``rows`` is read twice, so it should be a written table.
    """
    hot = keyed.where(F.col(weight) * 4096 >= total).drop(weight)
    cold = keyed.where(F.col(weight) * 4096 < total).drop(weight)
    rest = rows.join(hot.select(keys).hint("broadcast"), keys, "left_anti")
    return rows.join(hot.hint("broadcast"), keys).unionByName(rest.join(cold.hint("merge"), keys))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first ``n`` powers of the base and of its inverse."""
    if len(_grown.get("up", ())) < n:
        size = min(_PIECE, max(1 << 16, 2 * n))
        for name, base in (("up", _BASE), ("down", pow(_BASE, -1, 1 << 64))):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            _grown[name] = np.cumprod(steps, dtype=np.uint64)
    return _grown["up"][:n], _grown["down"][:n]


def _long_word(data: np.ndarray) -> int:
    """The polynomial of one word of any length, a piece at a time."""
    total = 0
    for at in range(0, len(data), _PIECE):
        part = data[at : at + _PIECE]
        total += int((_LETTERS[part] * _powers(len(part))[0]).sum(dtype=np.uint64)) * pow(_BASE, at, 1 << 64)
    return total % (1 << 64)


def _piece_hashes(data: np.ndarray, space: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and hashes of the words of a piece that cuts no word: polynomials of table values of the bytes, by differences of one running sum."""
    edge = np.empty(len(data) + 1, bool)
    edge[0], edge[-1] = not space[0], not space[-1]
    np.not_equal(space[1:], space[:-1], out=edge[1:-1])
    marks = np.flatnonzero(edge)
    start, end = marks[0::2], marks[1::2]
    up, down = _powers(len(data))
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_LETTERS[data] * up, dtype=np.uint64)])
    return start, mix64((total[end] - total[start]) * down[start] + (end - start).astype(np.uint64) * _MULTIPLIERS[6])


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words of all texts in their order, and where each text's words start (one more entry than texts).

    Words are what ASCII white space parts, A-Z lower-cased (both are what ``bytes`` methods do). No Python object is made for a word.
    """
    data = np.frombuffer(b" ".join(texts).lower(), np.uint8)
    space = _IS_SPACE[data]
    starts, hashes, at = [], [], 0
    while at < len(data):
        end = min(at + _PIECE, len(data))
        if end < len(data):
            gaps = np.flatnonzero(space[at:end])
            if len(gaps):
                end = at + int(gaps[-1]) + 1
            else:  # one word fills the piece
                after = np.flatnonzero(space[end:])
                end = end + int(after[0]) if len(after) else len(data)
                first = at
                starts.append(np.array([first]))
                hashes.append(mix64(np.array([_long_word(data[first:end])], np.uint64) + np.array([end - first], np.uint64) * _MULTIPLIERS[6]))
                at = end
                continue
        s, h = _piece_hashes(data[at:end], space[at:end])
        starts.append(s + at)
        hashes.append(h)
        at = end
    start = np.concatenate(starts) if starts else np.zeros(0, np.int64)
    offsets = np.cumsum([0, *(len(t) + 1 for t in texts)])
    return np.concatenate(hashes) if hashes else np.zeros(0, np.uint64), np.searchsorted(start, offsets)


def shingle_sets(texts: list[bytes | None], width: int = 5) -> list[np.ndarray]:
    """Sorted distinct 64-bit hashes of the word shingles of each UTF-8 text.

    Fewer words than ``width``: the whole sequence is one shingle. No words, or null: empty.
    """
    h, at = word_hashes([t or b"" for t in texts])

    def run(first: np.ndarray, span: int) -> np.ndarray:
        total = h[first] * _MULTIPLIERS[0]
        for i in range(1, span):
            total = mix64(total) + h[first + i] * _MULTIPLIERS[i % 8]
        return mix64(total + np.uint64(span))

    full = run(np.arange(max(0, len(h) - width + 1)), width)
    out = []
    for a, b in zip(at[:-1].tolist(), at[1:].tolist()):
        n = b - a
        out.append(np.unique(full[a : b - width + 1]) if n >= width else run(np.array([a]), n) if n else np.empty(0, np.uint64))
    return out


def shingle_set(text: bytes | None, width: int = 5) -> np.ndarray:
    """``shingle_sets`` of one text."""
    return shingle_sets([text], width)[0]


def sorted_runs(batches: Iterable[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Cuts batches that come sorted by ``keys`` (64-bit integers) into one table per run of equal keys; a run may cross batches."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        cols = [batch.column(k).to_numpy(zero_copy_only=False) for k in keys]
        change = np.zeros(batch.num_rows, bool)
        for c in cols:
            change[1:] |= c[1:] != c[:-1]
        cuts = [0, *np.flatnonzero(change).tolist(), batch.num_rows]
        for a, b in zip(cuts, cuts[1:]):
            key = tuple(c[a] for c in cols)
            if last is not None and key != last:
                yield pa.Table.from_batches(held)
                held = []
            last = key
            held.append(batch.slice(a, b - a))
    if held:
        yield pa.Table.from_batches(held)
