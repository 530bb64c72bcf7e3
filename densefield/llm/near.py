"""Exact near-duplicate links behind a banded sketch, for any table of keyed texts.

1. Each text becomes a shingle set, its 128-bit mark, and one key per band of its sketch. Only these small rows are shuffled.
2. Equal sets collapse to their least key.
3. Keys that share a band key form a bucket. Buckets of one and buckets with the same members as another are dropped.
4. Each bucket is dealt in blocks of about ``BLOCK`` keys, the bucket's least key in every block; a task compares a block's full sets and emits a spanning forest
   of its links, never pairs. This is linear in the bucket's size.
5. Only buckets of several blocks whose keys are not yet all connected get a second pass over pairs of blocks, so that no link is lost whatever the group's size.
6. Components of all links.

Joins of texts and bands are hinted to sort-merge: each side grows with the corpus, so none is ever broadcast, and the plan is the same at every size.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import remove, shingle_sets, sorted_runs, written
from .components import Forest, components
from .sketches import band_keys, minhash, set_marks, super_minhash

BLOCK = 192
_BYTES_HELD = 1_000_000
_SKETCHES = {"super_minhash": super_minhash, "minhash": minhash}


def _sketcher(kind: str, registers: int, rows: int) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, texts = batch.column(0), batch.column(1).cast(pa.large_binary()).to_pylist()
            first = 0
            while first < len(texts):
                held, i = 0, first
                while i < len(texts) and held < _BYTES_HELD:
                    held += len(texts[i] or b"")
                    i += 1
                sets = shingle_sets(texts[first:i])
                starts = np.concatenate([[0], np.cumsum([len(s) for s in sets])]).astype(np.int64)
                values = np.concatenate(sets)
                h1, h2 = set_marks(values, starts)
                bands = band_keys(_SKETCHES[kind](values, starts, registers), rows)
                full = np.diff(starts) > 0
                width = bands.shape[1]
                offsets = np.concatenate([[0], np.cumsum(np.where(full, width, 0))]).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(bands[full].ravel()))
                yield pa.RecordBatch.from_arrays([keys.slice(first, i - first), pa.array(np.diff(starts)), pa.array(h1), pa.array(h2), lists], ["k", "n", "h1", "h2", "bands"])
                first = i

    return run


def sketch(items: DataFrame, kind: str = "super_minhash", registers: int = 64, rows: int = 4) -> DataFrame:
    """``items(k, text)`` -> ``k, n`` (set size), ``h1, h2`` (mark of the set), ``bands`` (array of 64-bit keys; empty for empty sets). Null text: empty set."""
    schema = T.StructType([T.StructField("k", items.schema["k"].dataType), *(T.StructField(c, T.LongType()) for c in ("n", "h1", "h2")), T.StructField("bands", T.ArrayType(T.LongType()))])
    return items.select("k", "text").mapInArrow(_sketcher(kind, registers, rows), schema)


def linked(sets: list[np.ndarray], percent: int, first: int | None = None) -> Iterator[tuple[int, int]]:
    """Index pairs with 100 * intersection >= percent * union; with ``first``, only those across ``sets[:first]`` and ``sets[first:]``."""
    n = len(sets)
    sizes = np.array([len(s) for s in sets], np.int64)
    if n == 2:
        a, b = sets
        common = len(a) + len(b) - len(np.unique(np.concatenate([a, b])))
        if 100 * common >= percent * (sizes.sum() - common) > 0:
            yield 0, 1
        return
    values, where = np.unique(np.concatenate(sets), return_inverse=True)
    owner = np.repeat(np.arange(n), sizes)
    often = np.bincount(where, minlength=len(values)) > 1  # an element of one set only is in no intersection
    number = np.cumsum(often) - 1
    keep = often[where]
    where, owner, width = number[where[keep]], owner[keep], int(often.sum())
    common = np.zeros((n, n), np.float64)
    order = np.argsort(where, kind="stable")
    where, owner = where[order], owner[order]
    for lo in range(0, width, 4096):
        a, b = np.searchsorted(where, [lo, lo + 4096])
        hit = np.zeros((n, min(4096, width - lo)), np.float32)
        hit[owner[a:b], where[a:b] - lo] = 1
        common += hit @ hit.T
    common = common.astype(np.int64)
    union = sizes[:, None] + sizes[None, :] - common
    good = (100 * common >= percent * union) & (union > 0)
    good = np.triu(good, 1) if first is None else np.pad(good[:first, first:], ((0, 0), (first, 0)))
    yield from zip(*(x.tolist() for x in np.nonzero(good)))


def _forest_of(percent: int, across: bool) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a: list = []
        b: list = []
        kind = None
        for group in sorted_runs(batches, ["bucket", "block"]):
            kind = group.column("k").type
            texts = group.column("text").cast(pa.large_binary()).to_pylist()
            want = group.column("h1").to_numpy()
            sets = shingle_sets(texts)
            marks = set_marks(np.concatenate(sets), np.concatenate([[0], np.cumsum([len(s) for s in sets])]).astype(np.int64))[0]
            rows = np.flatnonzero(marks == want)  # a row that shares its key with another text is not the one meant
            if len(rows) < 2:
                continue
            forest = Forest()
            first = None
            if across:
                side = group.column("side").to_numpy()[rows]
                rows = rows[np.argsort(side, kind="stable")]
                first = int((side == 0).sum())
                comp = group.column("comp").to_pylist()
                known: dict = {}
                for i, r in enumerate(rows):
                    name = comp[r] if not isinstance(comp[r], dict) else tuple(comp[r].values())
                    forest.union(known.setdefault(name, i), i)
            keys = group.column("k").take(pa.array(rows)).to_pylist()
            for i, j in linked([sets[r] for r in rows], percent, first):
                if forest.union(i, j):
                    a.append(keys[i])
                    b.append(keys[j])
            if len(a) >= 5000:
                yield pa.RecordBatch.from_arrays([pa.array(a, kind), pa.array(b, kind)], ["a", "b"])
                a, b = [], []
        if a:
            yield pa.RecordBatch.from_arrays([pa.array(a, kind), pa.array(b, kind)], ["a", "b"])

    return run


def _links(rows: DataFrame, percent: int, across: bool) -> DataFrame:
    key = rows.schema["k"].dataType
    dealt = rows.repartition(F.col("bucket"), F.col("block")).sortWithinPartitions("bucket", "block")
    return dealt.mapInArrow(_forest_of(percent, across), T.StructType([T.StructField("a", key), T.StructField("b", key)]))


def near_groups(items: DataFrame, percent: int, kind: str = "super_minhash", registers: int = 64, rows: int = 4, least: int = 0) -> tuple[DataFrame, Callable[[], None]]:
    """``items(k, text)`` -> ``(k, n, h1, h2, component)`` for every row, and a function that deletes the tables written on the way.

    component is the least key reachable over links with 100 * intersection >= percent * union of the sets of 5-word shingles; rows with empty sets are linked
    with nothing. Rows whose sets have fewer than ``least`` elements are left out. Null keys: component null. Rows that repeat a key are texts of their own.
    """
    spark = items.sparkSession
    paths: dict[str, list[str]] = {}

    def kept(df: DataFrame, name: str) -> DataFrame:
        df, path = written(df, name)
        paths.setdefault(name, []).append(path)
        return df

    def clean(*names: str) -> None:
        for name in names or list(paths):
            for path in paths.pop(name, []):
                remove(spark, path)

    marks = sketch(items, kind, registers, rows)
    marks = kept(marks.where(F.col("n") >= least) if least else marks, "sketch")
    # the copies of one set have the same bands: the row of the least key stands for all
    sets = marks.where("n > 0 and k is not null").groupBy("h1", "h2", "n").agg(F.min(F.struct("k", "bands")).alias("least")).select("h1", "h2", "n", F.col("least.k").alias("k"), F.col("least.bands").alias("bands"))
    sets = kept(sets, "sets")
    member = sets.select("k", "h1", F.explode("bands").alias("bucket"))
    # most buckets hold one key: they go before anything wider than a key and a count is shuffled
    shared = member.groupBy("bucket").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    member = kept(member.join(shared.hint("merge"), "bucket"), "members")
    id1, id2 = F.xxhash64("k", "h1"), F.xxhash64(F.lit(1), "h1", "k")
    buckets = member.groupBy("bucket", "size").agg(F.min("k").alias("least"), F.bit_xor(id1).alias("x1"), F.bit_xor(id2).alias("x2"))
    buckets = buckets.groupBy("size", "least", "x1", "x2").agg(F.min("bucket").alias("bucket")).select("bucket", "least")
    blocks = F.ceil(F.col("size") / F.lit(BLOCK))
    placed = member.join(buckets.hint("merge"), "bucket").select("bucket", "k", "h1", blocks.alias("blocks"), F.pmod(F.xxhash64(F.lit(5), "k", "h1"), blocks).cast("long").alias("block"), (F.col("k") == F.col("least")).alias("first"))
    at = F.struct("bucket", "blocks", "block", "first")
    placed = kept(placed.groupBy("k", "h1").agg(F.collect_list(at).alias("at")), "placed")
    texts = kept(items.select("k", "text").join(placed.hint("merge"), "k").select("k", "h1", "text", "at"), "texts")
    spread = texts.select("k", "h1", "text", F.explode("at").alias("p")).select("k", "h1", "text", "p.*")
    own = F.when(F.col("first"), F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).otherwise(F.array("block"))
    once = spread.select("k", "h1", "text", "bucket", F.explode(own).alias("block"))
    links = kept(_links(once, percent, False), "links")
    labels = components(links)
    large = placed.select("k", "h1", F.explode("at").alias("p")).select("k", "h1", "p.*").where("blocks > 1")
    if not large.isEmpty():
        labels = kept(labels, "labels")
        named = large.join(labels.withColumnRenamed("node", "k"), "k", "left").withColumn("comp", F.coalesce("component", "k"))
        mixed = named.groupBy("bucket").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo != hi").select("bucket")
        again = named.join(mixed, "bucket").select("k", "h1", "comp", "bucket", "blocks", "block")
        again = again.groupBy("k", "h1", "comp").agg(F.collect_list(F.struct("bucket", "blocks", "block")).alias("at"))
        rows_again = texts.drop("at").join(again.hint("merge"), ["k", "h1"]).select("k", "h1", "comp", "text", F.explode("at").alias("p")).select("k", "h1", "comp", "text", "p.*")
        other = F.explode(F.expr("filter(sequence(0L, blocks - 1), j -> j != block)")).alias("other")
        pairs = rows_again.select("k", "h1", "comp", "text", "bucket", "blocks", "block", other)
        pairs = pairs.select("k", "h1", "comp", "text", "bucket", (F.least("block", "other") * F.col("blocks") + F.greatest("block", "other")).alias("block"), F.when(F.col("block") < F.col("other"), 0).otherwise(1).cast("int").alias("side"))
        more = kept(_links(pairs, percent, True), "links")
        labels = components(links.unionByName(more).unionByName(labels.select(F.col("component").alias("a"), F.col("node").alias("b"))))
    reps = sets.select("h1", "h2", "n", F.col("k").alias("rep")).join(labels.withColumnRenamed("node", "rep"), "rep", "left").select("h1", "h2", "n", F.coalesce("component", "rep").alias("component"))
    out = marks.drop("bands").join(reps.hint("merge"), ["h1", "h2", "n"], "left").select("k", "n", "h1", "h2", F.when(F.col("k").isNotNull(), F.coalesce("component", "k")).alias("component"))
    clean("members", "placed", "texts", "links")  # the answer needs the sets and the components only
    return out, clean
