"""Substring dedup (operator 3): paragraph MinHash banding, and verified passages inside other text.

Paragraphs are lines of enough words. Their MinHash bands are tuned for recall at the similarity asked for, colliding paragraphs are compared on full shingle sets, and
components of the links are the clusters. That finds no passage that was set into the middle of other text, so a second step looks for those: texts are cut where the hash of
two neighbouring words is least among its neighbours, which depends on a few words only; equal segments (marks of 128 bits over words and their order) lead to the least
document that holds them, and runs of segments are measured there word by word, to both sides, before a passage is reported.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import mix64, remove, spread_join, word_hashes, written
from .near import near_groups

_RADIUS = 4
_REPEATED = 20  # words of a repeated phrase that make one segment
_C1, _C2, _C3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0x165667B19E3779F9)


def tuned_bands(similarity: float, rows: int = 3, recall: float = 0.9998) -> int:
    """Least number of bands of ``rows`` registers that bring a pair of this similarity together with probability ``recall``."""
    bands, miss = 1, 1 - similarity**rows
    while 1 - miss**bands < recall:
        bands += 1
    return bands


def near_paragraphs(docs: DataFrame, min_words: int = 50, percent: int = 80) -> DataFrame:
    """``doc_id, line`` (number of the line, from 0) ``, cluster_doc, cluster_line`` of each paragraph that another document has nearly too.

    A paragraph counts if it has ``min_words`` words, however often they repeat.
    """
    lines = docs.where("doc_id is not null").select("doc_id", F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n", -1)).alias("line", "text"))
    # so many words need so much white space between them; only lines that pass are counted word by word
    gaps = F.length("text") - F.length(F.replace("text", F.lit(" "), F.lit("")))
    other = F.lit(False)
    for c in "\t\x0b\f\r":
        other = other | F.contains("text", F.lit(c))
    lines = lines.where(((gaps >= min_words - 1) | other) & (F.char_length("text") >= 2 * min_words - 1))
    lines = lines.where(F.regexp_count("text", F.lit(r"[^ \t\x0B\f\r]+")) >= min_words).select(F.struct("doc_id", "line").alias("k"), "text")
    rows = 3
    groups, clean = near_groups(lines, percent, "minhash", rows * tuned_bands(percent / 100, rows), rows)
    groups, _ = written(groups.where("component is not null"), "paragraphs")
    clean()
    across = groups.groupBy("component").agg(F.min("k.doc_id").alias("lo"), F.max("k.doc_id").alias("hi"), F.count(F.lit(1)).alias("rows")).where("lo < hi").select("component", "rows")
    across, _ = written(across, "clusters")
    return spread_join(groups, across, ["component"], "rows", groups.count()).select(F.col("k.doc_id").alias("doc_id"), F.col("k.line").alias("line"), F.col("component.doc_id").alias("cluster_doc"), F.col("component.line").alias("cluster_line"))


def _ordered(h: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit marks of each segment of words ``h[a:b]``: sums over words mixed with their place in the segment, so that another order gives other marks."""
    if not len(a):
        return np.zeros(0, np.uint64), np.zeros(0, np.uint64)
    place = (np.arange(len(h)) - np.repeat(a, b - a)).astype(np.uint64)  # segments follow each other without a gap
    mixed = mix64(h + (place + np.uint64(1)) * _C1)
    return np.add.reduceat(mixed, a), np.add.reduceat(mix64(mixed ^ _C3), a)


def _cut(docs: list[int], marks: list[int], texts: list[bytes]) -> pa.RecordBatch:
    """Segments of some documents: marks, document and mark of its text, first word and number of words."""
    h, first = word_hashes(texts)
    n, of = len(h), np.repeat(np.arange(len(texts)), np.diff(first))
    # documents stand so far apart that none sees another's words
    gap = _RADIUS + 1
    at = np.arange(n) + of * gap
    total = (n + len(texts) * gap) + gap
    spread = np.zeros(total, np.uint64)
    spread[at] = h
    pair = mix64(spread[:-1] * _C1 + spread[1:] * _C2) >> np.uint64(1)
    real = np.zeros(total, bool)
    real[at] = True
    real = real[:-1] & real[1:]
    pair[~real] = np.iinfo(np.uint64).max
    # a cut before the second word of each pair whose hash is least among its neighbours: that depends on a few words only
    least = real.copy()
    for k in range(1, _RADIUS + 1):
        least[k:] &= pair[k:] <= pair[:-k]  # a phrase of up to 4 words over and over ties with itself: each turn is cut
        least[:-k] &= pair[:-k] <= pair[k:]
    word = np.zeros(total, np.int64)
    word[at] = np.arange(n)
    cuts = np.union1d(word[np.flatnonzero(least) + 1], first[:-1][np.diff(first) > 0])
    a, b = cuts, np.append(cuts[1:], n)
    # turns of a repeated phrase are taken together, about 20 words a segment: a single turn elsewhere doesn't vouch for a long repetition
    s1, s2 = _ordered(h, a, b)
    turn = np.zeros(len(a), bool)
    turn[1:] = (s1[1:] == s1[:-1]) & (s2[1:] == s2[:-1]) & (b[1:] - a[1:] == b[:-1] - a[:-1]) & (b[1:] - a[1:] <= _REPEATED // 2) & (of[a[1:]] == of[a[:-1]])
    head = np.flatnonzero(~turn)
    nth = np.arange(len(a)) - np.repeat(head, np.diff(np.append(head, len(a))))
    a = a[nth % -(-_REPEATED // (b - a)) == 0]
    b = np.append(a[1:], n)
    s1, s2 = _ordered(h, a, b)
    doc, mark = np.array(docs, np.int64)[of[a]], np.array(marks, np.int64)[of[a]]
    return pa.RecordBatch.from_arrays([pa.array(s1.view(np.int64)), pa.array(s2.view(np.int64)), pa.array(doc), pa.array(mark), pa.array((a - first[of[a]]).astype(np.int32)), pa.array((b - a).astype(np.int32))], ["s1", "s2", "doc_id", "mark", "pos", "n"])


def _texts(batches: Iterator[pa.RecordBatch], held_bytes: int = 1_000_000) -> Iterator[list[tuple]]:
    """Rows ``doc_id, mark, text, ...`` with words in their texts, about a megabyte at a time; texts as bytes."""
    rows: list[tuple] = []
    held = 0
    for batch in batches:
        cols = [c.cast(pa.large_binary()).to_pylist() if n == "text" else c.to_pylist() for n, c in zip(batch.schema.names, batch.columns)]
        for row in zip(*cols):
            if not row[2] or not row[2].strip():
                continue
            rows.append(row)
            held += len(row[2])
            if held >= held_bytes:
                yield rows
                rows, held = [], 0
    if rows:
        yield rows


def _segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for rows in _texts(batches):
        yield _cut(*(list(c) for c in zip(*rows)))


def _sides(reach: int):
    """Of each asked stretch of a text, up to ``reach`` words before it (the nearest first) and after it, as 32-bit hashes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _texts(batches):
            h, first = word_hashes([r[2] for r in rows])
            h = (h >> np.uint64(32)).astype(np.uint32).view(np.int32)
            out: list[list] = [[] for _ in range(6)]
            for (doc_id, mark, _, asked), a, b in zip(rows, first[:-1].tolist(), first[1:].tolist()):
                for x in asked:
                    lo, hi = a + x["pos"], a + x["pos"] + x["n"]
                    for o, v in zip(out, (doc_id, mark, x["pos"], x["n"], h[max(a, lo - reach) : lo][::-1], h[hi : min(b, hi + reach)])):
                        o.append(v)
            kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.list_(pa.int32()), pa.list_(pa.int32())]
            yield pa.RecordBatch.from_arrays([pa.array(o, k) for o, k in zip(out, kinds)], ["doc_id", "mark", "pos", "n", "before", "after"])

    return run


def _common(a: str, b: str) -> Column:
    """Number of first elements that two arrays have in common."""
    same = F.zip_with(a, b, lambda x, y: F.coalesce(x == y, F.lit(False)))
    return F.when(F.array_position(same, F.lit(False)) > 0, F.array_position(same, F.lit(False)) - 1).otherwise(F.size(same)).cast("int")


def shared_passages(docs: DataFrame, min_words: int = 50, min_run: int = 10) -> DataFrame:
    """``doc_id, pos`` (first word, from 0) ``, n_words, cluster_doc, removed`` of passages of at least ``min_words`` words that another document holds word for word.

    A segment's keeper is the least document holding it. Runs of at least ``min_run`` words of a document's segments that stand in the same order at their keeper's are
    measured there, up to ``min_words`` words to each side; what reaches ``min_words`` is removed, and a row with removed = false names the keeper's own passage. Stretches that
    overlap or touch and have the same keeper are one row; stretches of different keepers are rows of their own and may overlap. Each removed word stands in a document with
    a smaller id, at the same place of the same passage, so that a word which is removed there as well stands in a still smaller one: nothing is lost.
    """
    spark = docs.sparkSession
    rows = docs.where("doc_id is not null and text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("mark"), "text")
    cut, cut_path = written(rows.mapInArrow(_segments, "s1 long, s2 long, doc_id long, mark long, pos int, n int"), "segments")
    shared = cut.groupBy("s1", "s2").agg(F.min(F.struct("doc_id", "mark", "pos")).alias("at"), F.max("doc_id").alias("hi"), F.count(F.lit(1)).alias("held")).where("at.doc_id < hi").drop("hi")
    shared, shared_path = written(shared, "shared")
    held = spread_join(cut, shared, ["s1", "s2"], "held", cut.count()).where("doc_id > at.doc_id")
    held = held.select("doc_id", "mark", "pos", "n", F.col("at.doc_id").alias("k_doc"), F.col("at.mark").alias("k_mark"), F.col("at.pos").alias("k_pos")).distinct()
    order = Window.partitionBy("doc_id", "mark").orderBy("pos")
    before = F.lag(F.struct((F.col("pos") + F.col("n")).alias("pos"), "k_doc", "k_mark", (F.col("k_pos") + F.col("n")).alias("k_pos"))).over(order)
    new = F.when(before.eqNullSafe(F.struct("pos", "k_doc", "k_mark", "k_pos")), 0).otherwise(1)
    runs = held.withColumn("new", new).withColumn("run", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    runs = runs.groupBy("doc_id", "mark", "run", "k_doc", "k_mark").agg(F.min("pos").alias("pos"), F.sum("n").cast("int").alias("n"), F.min("k_pos").alias("k_pos")).where(F.col("n") >= min_run).drop("run")
    runs, runs_path = written(runs, "runs")
    for path in (cut_path, shared_path):
        remove(spark, path)
    keepers = runs.groupBy(F.col("k_doc").alias("doc_id"), F.col("k_mark").alias("mark"), F.col("k_pos").alias("pos"), "n").agg(F.count(F.lit(1)).alias("askers"))
    keepers, keepers_path = written(keepers, "keepers")
    asked = runs.select("doc_id", "mark", "pos", "n").unionByName(keepers.drop("askers")).distinct().groupBy("doc_id", "mark").agg(F.collect_list(F.struct("pos", "n")).alias("asked"))
    # rows that repeat a document hold the same words: any of them answers
    sides = rows.join(asked.hint("merge"), ["doc_id", "mark"]).dropDuplicates(["doc_id", "mark"]).select("doc_id", "mark", "text", "asked").mapInArrow(_sides(min_words), "doc_id long, mark long, pos int, n int, before array<int>, after array<int>")
    sides, _ = written(sides, "sides")
    key = ["doc_id", "mark", "pos", "n"]
    own = runs.join(sides.hint("merge"), key).select(F.col("doc_id").alias("d"), F.col("pos").alias("p"), F.col("mark").alias("m"), "n", F.col("k_doc").alias("doc_id"), F.col("k_mark").alias("mark"), F.col("k_pos").alias("pos"), F.col("before").alias("b"), F.col("after").alias("a"))
    own, own_path = written(own, "own-sides")
    there = keepers.join(sides.hint("merge"), key)
    both = spread_join(own, there, ["doc_id", "mark", "pos", "n"], "askers", own.count()).withColumns({"left": _common("b", "before"), "right": _common("a", "after")})
    both = both.withColumn("n_words", F.col("n") + F.col("left") + F.col("right")).where(F.col("n_words") >= min_words)
    ends = F.array(*(F.struct(F.col(d).alias("doc_id"), F.col(m).alias("mark"), (F.col(p) - F.col("left")).alias("pos"), F.lit(r).alias("removed")) for d, m, p, r in (("d", "m", "p", True), ("doc_id", "mark", "pos", False))))
    found = both.select(F.col("doc_id").alias("cluster_doc"), "n_words", F.explode(ends).alias("e")).select("e.*", (F.col("e.pos") + F.col("n_words")).alias("end"), "cluster_doc").distinct()
    found, _ = written(found, "passages")
    for path in (runs_path, keepers_path, own_path):
        remove(spark, path)
    place = Window.partitionBy("doc_id", "mark", "cluster_doc", "removed").orderBy("pos", "end")
    upto = F.max("end").over(place.rowsBetween(Window.unboundedPreceding, -1))
    found = found.withColumn("new", F.when(F.col("pos") <= upto, 0).otherwise(1)).withColumn("run", F.sum("new").over(place.rowsBetween(Window.unboundedPreceding, 0)))
    found = found.groupBy("doc_id", "mark", "cluster_doc", "removed", "run").agg(F.min("pos").alias("pos"), (F.max("end") - F.min("pos")).alias("n_words"))
    return found.select("doc_id", "pos", "n_words", "cluster_doc", "removed")


def repeated_passages(docs: DataFrame, min_words: int = 50, percent: int = 80) -> DataFrame:
    """``doc_id, kind, pos, n_words, cluster_doc, removed``: every stretch of a document that other documents repeat; a document without one has no row.

    kind ``paragraph``: line number ``pos`` of at least ``min_words`` words, in one component of links of ``percent`` % Jaccard similarity of 5-word shingles with a
    paragraph of another document; n_words is null. kind ``passage``: ``n_words`` words from word ``pos`` that stand word for word in document cluster_doc too, wherever in its
    text; see ``shared_passages``. A passage whose every segment of words has a keeper that lacks the rest of it is not found, nor is one that holds no run of 10 words of whole
    segments (about 1 in 5000 of the shortest). removed is false in the document that keeps the stretch, cluster_doc, the least doc_id of its cluster. Null doc_ids, and null or
    empty texts, give no rows; rows that repeat a doc_id count as one document. Words are parted by ASCII white space, A-Z lower-cased.
    """
    a = near_paragraphs(docs, min_words, percent).select("doc_id", F.lit("paragraph").alias("kind"), F.col("line").alias("pos"), F.lit(None).cast("long").alias("n_words"), "cluster_doc", ((F.col("doc_id") != F.col("cluster_doc")) | (F.col("line") != F.col("cluster_line"))).alias("removed"))
    b = shared_passages(docs, min_words).select("doc_id", F.lit("passage").alias("kind"), "pos", F.col("n_words").cast("long").alias("n_words"), "cluster_doc", "removed")
    return a.unionByName(b)
