"""Connected components of an edge table, for any orderable key type.

Union-find inside each task's edges contracts chains; alternating star rounds then finish across tasks. Nothing is collected to the driver but a count and a
fingerprint per round, and each round is a table written to the shared folder.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import remove, spread_join, written

_EDGES_HELD = 200_000


class Forest:
    """Union-find with path halving; the least member is the root."""

    def __init__(self) -> None:
        self.parent: dict = {}

    def find(self, x):
        parent = self.parent
        if x not in parent:
            parent[x] = x
            return x
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    def union(self, a, b) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        self.parent[max(a, b)] = min(a, b)
        return True

    def edges(self) -> tuple[list, list]:
        """(root, member) of every member that is not a root."""
        pairs = [(self.find(x), x) for x in list(self.parent)]
        return [r for r, x in pairs if r != x], [x for r, x in pairs if r != x]


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    forest, kind, seen = Forest(), None, 0

    def out() -> pa.RecordBatch:
        a, b = forest.edges()
        back = (lambda v: [dict(x) for x in v]) if pa.types.is_struct(kind) else list
        return pa.RecordBatch.from_arrays([pa.array(back(a), kind), pa.array(back(b), kind)], ["a", "b"])

    for batch in batches:
        kind = batch.column(0).type
        sides = [batch.column(i).to_pylist() for i in (0, 1)]
        if pa.types.is_struct(kind):
            sides = [[tuple(x.items()) for x in s] for s in sides]
        for a, b in zip(*sides):
            forest.union(a, b)
        seen += batch.num_rows
        if seen >= _EDGES_HELD:  # a bounded forest at a time; the star rounds join what is cut here
            yield out()
            forest, seen = Forest(), 0
    if kind is not None and seen:
        yield out()


def _large_star(e: DataFrame, total: int) -> DataFrame:
    both = e.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(e.select(F.col("b").alias("u"), F.col("a").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n")).select("u", F.least("u", "m").alias("m"), "n")
    return spread_join(both, least, ["u"], "n", 2 * total).where("v > u and v != m").select(F.col("m").alias("a"), F.col("v").alias("b")).distinct()


def _small_star(e: DataFrame, total: int) -> DataFrame:
    least = e.groupBy("b").agg(F.min("a").alias("m"), F.count(F.lit(1)).alias("n"))
    moved = spread_join(e, least, ["b"], "n", total).where("a != m").select(F.col("m").alias("x"), F.col("a").alias("y"))
    own = least.select(F.col("m").alias("x"), F.col("b").alias("y"))
    return moved.unionByName(own).select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def components(edges: DataFrame, rounds: int = 40) -> DataFrame:
    """``edges(a, b)`` -> ``(node, component)``; component is the least node reachable. Nodes without an edge don't appear.

    Null ends and loops are ignored; repeated edges count once; no edges: empty. ``rounds`` only guards against an endless loop (rounds grow with the logarithm
    of the longest path) and raises when it is passed.
    """
    spark = edges.sparkSession
    e = edges.where("a is not null and b is not null and a != b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    e, path = written(e.mapInArrow(_contract, e.schema), "edges")
    mark = None
    for _ in range(rounds):
        state = e.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b")), F.bit_xor(F.xxhash64("b", F.lit(7), "a"))).first()
        if tuple(state) == mark or not state[0]:
            return e.select(F.col("b").alias("node"), F.col("a").alias("component")).unionByName(e.select(F.col("a").alias("node"), F.col("a").alias("component")).distinct())
        mark = tuple(state)
        large, between = written(_large_star(e, state[0]), "edges")
        remove(spark, path)
        e, path = written(_small_star(large, large.count()), "edges")
        remove(spark, between)
    raise RuntimeError("components: no fixed point within the given rounds")
