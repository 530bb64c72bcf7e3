"""Benchmark decontamination (operator 1): pigeonhole edit matching.

A test item within k edits of some stretch of a text shares with it, unchanged, at least one of any k + 1 pieces of the item. All pieces of a block of items are found
in one pass over a text (Aho-Corasick); each hit names the window where its item must lie, and Myers' bit-parallel distance verifies it.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left, bisect_right
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import new_path, open_fs

_WORD = re.compile(r"[^\W_]+")
_BLOCK_CHARS, _HELD_BYTES = 1_000_000, 64 << 20
_WINDOWS_KEPT = 20_000


def normalised(text: str) -> str:
    """Lower-cased runs of letters and digits, one space between."""
    return " ".join(_WORD.findall(text.lower()))


def pieces(item: str, budget: int) -> list[tuple[int, str]]:
    """``budget + 1`` consecutive pieces of nearly equal length that make up the item, with their offsets."""
    cuts = [len(item) * i // (budget + 1) for i in range(budget + 2)]
    return [(a, item[a:b]) for a, b in zip(cuts, cuts[1:])]


def _columns(item: str) -> dict[str, int]:
    where: dict[str, int] = {}
    for i, c in enumerate(item):
        where[c] = where.get(c, 0) | 1 << i
    return where


def least_distance(item: str, window: str, where: dict[str, int] | None = None) -> tuple[int, int]:
    """Least edit distance of ``item`` to any stretch of ``window``, and the end of the first such stretch (bit-parallel over the item's letters)."""
    m = len(item)
    where = where or _columns(item)
    mask, top = (1 << m) - 1, 1 << (m - 1)
    plus, minus, score = mask, 0, m
    best, end = m, 0
    get = where.get
    for i, c in enumerate(window, 1):
        eq = get(c, 0)
        flat = eq | minus
        cross = (((eq & plus) + plus) ^ plus) | eq
        up = minus | (~(cross | plus) & mask)
        down = plus & cross
        if up & top:
            score += 1
        elif down & top:
            score -= 1
        up = (up << 1) & mask
        down = (down << 1) & mask
        plus = down | (~(flat | up) & mask)
        minus = up & flat
        if score < best:
            best, end = score, i
    return best, end


class Matcher:
    """All items of one block: (item_id, normalised text). Items shorter than ``exact_below`` characters must stand as they are, between blanks."""

    def __init__(self, items: list[tuple[int, str]], rate: float, exact_below: int = 20) -> None:
        same: dict[str, list[int]] = {}
        for item_id, text in items:
            if text:
                same.setdefault(text, []).append(item_id)
        self.exact_below = exact_below
        self.items = [(sorted(set(ids)), text, int(rate * len(text)) if len(text) >= exact_below else 0, _columns(text), text[::-1], _columns(text[::-1])) for text, ids in sorted(same.items())]
        found: dict[str, list[tuple[int, int]]] = {}
        for n, (_, text, budget, *_) in enumerate(self.items):
            for offset, piece in pieces(text, budget):
                found.setdefault(piece, []).append((n, offset))
        self.automaton = ahocorasick.Automaton()
        for piece, at in found.items():
            self.automaton.add_word(piece, (len(piece), at))
        if found:
            self.automaton.make_automaton()
        self.empty = not found
        self.seen: dict[tuple[int, str], tuple[int, int, int] | None] = {}

    def _verify(self, n: int, window: str) -> tuple[int, int, int] | None:
        """(distance, start, end) in the window of its best stretch within the budget."""
        key = (n, window)
        if key in self.seen:
            return self.seen[key]
        _, item, budget, where, back, back_where = self.items[n]
        at = window.find(item)
        if at >= 0:
            out = (0, at, at + len(item))
        else:
            best, end = least_distance(item, window, where)
            out = None
            if best <= budget:
                head = window[:end]
                out = (best, end - least_distance(back, head[::-1], back_where)[1], end)
        if len(self.seen) >= _WINDOWS_KEPT:
            self.seen.clear()
        self.seen[key] = out
        return out

    def search(self, text: str) -> list[tuple[int, int, int, int]]:
        """(item number, distance, start, end) of the best match of each item in a normalised text."""
        if self.empty or not text:
            return []
        tried: dict[int, set[int]] = {}
        best: dict[int, tuple[int, int, int]] = {}
        for last, (length, uses) in self.automaton.iter(text):
            for n, offset in uses:
                item, budget = self.items[n][1], self.items[n][2]
                begin = last + 1 - length - offset
                if len(item) < self.exact_below:  # one piece, the item itself: whole words only
                    if n not in best and (begin == 0 or text[begin - 1] == " ") and (last + 1 == len(text) or text[last + 1] == " "):
                        best[n] = (0, begin, last + 1)
                    continue
                # windows start at multiples of the budget, so hits of one alignment share a window
                step = budget + 1
                begin -= begin % step
                done = tried.setdefault(n, set())
                if begin in done:
                    continue
                done.add(begin)
                lo = max(0, begin - budget)
                got = self._verify(n, text[lo : begin + step + len(item) + budget])
                if got and (n not in best or (got[0], lo + got[1]) < best[n][:2]):
                    best[n] = (got[0], lo + got[1], lo + got[2])
        return [(n, *b) for n, b in sorted(best.items())]


_BLOCK = "block long, item_id long, text string"


def write_blocks(bench: DataFrame) -> tuple[str, int]:
    """Writes the benchmark's items, normalised, to the shared folder in blocks of about ``_BLOCK_CHARS`` characters: (path, number of blocks). The driver sees their number only."""
    rows = bench.where(F.col("text").isNotNull() & F.col("item_id").isNotNull()).select(F.col("item_id").cast("long").alias("item_id"), "text")
    total = rows.agg(F.sum(F.char_length("text"))).first()[0] or 0
    blocks = max(1, math.ceil(total / _BLOCK_CHARS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([normalised(t) for t in b.column(2).to_pylist()], pa.string())], ["block", "item_id", "text"])

    block = F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks))
    path = new_path(bench.sparkSession, "benchmark")
    rows.select(block.alias("block"), "item_id", "text").mapInArrow(run, _BLOCK).where("text != ''").repartition("block").write.partitionBy("block").parquet(path)
    return path, blocks


def _block_items(path: str, block: int) -> list[tuple[int, str]]:
    fs, root = open_fs(f"{path}/block={block}")
    files = fs.get_file_info(pafs.FileSelector(root, allow_not_found=True))
    out: list[tuple[int, str]] = []
    for f in files:
        if f.base_name.endswith(".parquet"):
            with fs.open_input_file(f.path) as file:
                table = pq.read_table(file, columns=["item_id", "text"])
            out += zip(table.column("item_id").to_pylist(), table.column("text").to_pylist())
    return sorted(out)


class _Blocks:
    """Matchers of all blocks, one in memory at a time; it lives in the tasks."""

    def __init__(self, path: str, blocks: int, rate: float, exact_below: int) -> None:
        self.path, self.blocks, self.rate, self.exact_below = path, blocks, rate, exact_below
        self.at: int | None = None

    def __iter__(self) -> Iterator[Matcher]:
        for block in range(self.blocks):
            if self.at != block:
                self.matcher, self.at = Matcher(_block_items(self.path, block), self.rate, self.exact_below), block
            yield self.matcher


def _held(batches: Iterator[pa.RecordBatch], blocks: int) -> Iterator[list[pa.RecordBatch]]:
    """Batches about ``_HELD_BYTES`` together, so that a block is loaded once for all of them; with a single block, which stays, one by one."""
    held, size = [], 0
    for b in batches:
        held.append(b)
        size += b.nbytes
        if blocks == 1 or size >= _HELD_BYTES:
            yield held
            held, size = [], 0
    if held:
        yield held


def _spans(text: str) -> tuple[list[tuple[int, int]], list[int]]:
    """Words of a text, and the end of each in its normalised form."""
    low = text.lower()
    words = [(m.start(), m.end()) for m in _WORD.finditer(low if len(low) == len(text) else text)]
    ends, at = [], 0
    for a, b in words:
        at += b - a
        ends.append(at)
        at += 1
    return words, ends


def find_leaks(docs: DataFrame, bench: DataFrame, rate: float = 0.08, exact_below: int = 20) -> DataFrame:
    """``doc_id, item_id, distance, item_chars, start, end``: the best match of each item in each row's whole text, within ``rate`` edits per character of the item.

    Texts and items are compared as lower-cased words with single spaces; distance and item_chars count in that form, start and end are code points of the text (whole
    words, end exclusive). Items of fewer than ``exact_below`` characters in that form are found as whole words without an edit, as edits would turn them into other words.
    Items that are null or hold no word match nothing; equal items are all reported. Null and empty texts match nothing; null and repeated doc_ids are rows like others.
    The texts are read once and stay where they are; each task takes one block of items after another from the shared folder.
    """
    path, blocks = write_blocks(bench)
    schema = T.StructType([T.StructField(c, T.LongType()) for c in ("doc_id", "item_id", "distance", "item_chars", "start", "end")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matchers = _Blocks(path, blocks, rate, exact_below)
        for held in _held(batches, blocks):
            for matcher in matchers:
                for batch in held:
                    rows = []
                    for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                        found = matcher.search(normalised(text)) if text else []
                        words, ends = _spans(text) if found else ([], [])
                        for n, distance, start, end in found:
                            first, last = words[bisect_right(ends, start)][0], words[min(bisect_left(ends, end), len(words) - 1)][1]
                            rows += [(doc_id, i, distance, len(matcher.items[n][1]), first, last) for i in matcher.items[n][0]]
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in zip(*rows)], schema.names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)


def remove_leaks(docs: DataFrame, bench: DataFrame, rate: float = 0.08, exact_below: int = 20) -> DataFrame:
    """``docs`` without the rows whose text holds a benchmark item, as ``find_leaks`` finds them; all columns stay, whatever their names."""
    path, blocks = write_blocks(bench)
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matchers = _Blocks(path, blocks, rate, exact_below)
        for held in _held(batches, blocks):
            for matcher in matchers:
                held = [b.filter(pa.array([not (t and matcher.search(normalised(t))) for t in b.column(at).to_pylist()], pa.bool_())) for b in held]
            yield from held

    return docs.mapInArrow(run, docs.schema)
