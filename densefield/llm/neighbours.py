"""Approximate nearest neighbours (operator 2): low-dimensional stable projections indexed by kd-tree, with a chi-square stopping test.

Largest inner product becomes least distance by one more component per vector (the norm it lacks to its shell's largest norm; a shell holds norms within a factor of
two). A Gaussian projection to ``dims`` dimensions keeps distances so that projected / true squared distance follows chi-square with ``dims`` degrees. Turned around, a
projected distance says how large the inner product can be at the test's level: the search goes on to what promises most and stops where the promise is below the k-th best
score verified so far. That holds for leaves of the tree, for buckets inside a leaf and for single vectors.

The upper levels of the kd-tree are fitted on a bounded sample and part all rows in leaves; leaves are dealt in blocks, each with a small kd-tree of its own. A query
visits leaves in the order of their promise, the first one, then 3, 12, 48 ... more, carrying its k-th score along, until none is left that the test admits.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import remove, sorted_runs, spread_join, written

LEAF_ROWS = 1024
_BLOCK_ROWS = 8192  # of a leaf that is searched at a time
_BUCKET = 256
_SAMPLE_ROWS = 20_000
_MOST_LEAVES = 4096
_QUERIES_TOGETHER = 4096
_FIRST = 1024  # rows of its first leaf's blocks that a query verifies before the stopping test is asked
_SHELLS = 16  # of norms; the last one takes all that is smaller
_SLACK = 1e-12  # of the norms: rounding of promises never closes what is open


def chi_square_quantile(level: float, dims: int) -> float:
    """Quantile of the chi-square distribution for an even number of degrees of freedom, by bisection of its closed form."""
    if dims % 2:
        raise ValueError("an even number of dimensions is needed")

    def below(x: float) -> float:
        return 1 - math.exp(-x / 2) * sum((x / 2) ** i / math.factorial(i) for i in range(dims // 2))

    lo, hi = 0.0, 1.0
    while below(hi) < level:
        hi *= 2
    for _ in range(100):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if below(mid) < level else (lo, mid)
    return hi


class Projection:
    """Gaussian (2-stable) projection of vectors with the component that turns inner products into distances."""

    def __init__(self, width: int, dims: int, norm: float, quantile: float, seed: int = 11) -> None:
        self.matrix = np.random.default_rng(seed).standard_normal((width + 1, dims))
        self.norm, self.quantile = norm, quantile

    def shells(self, x: np.ndarray) -> np.ndarray:
        """Shell of each vector: norms above half the largest are in shell 0, above a quarter in shell 1, and so on."""
        return np.clip(np.floor(-np.log2(np.linalg.norm(x / self.norm, axis=1))), 0, _SHELLS - 1).astype(np.int64)

    def reach(self, shells: np.ndarray) -> np.ndarray:
        """Largest norm of a shell."""
        return self.norm * 0.5 ** shells.astype(np.float64)

    def points(self, x: np.ndarray, shells: np.ndarray) -> np.ndarray:
        top = self.reach(shells)
        lacks = top * np.sqrt(np.maximum(0, 1 - np.einsum("ij,ij->i", x / top[:, None], x / top[:, None])))
        return x @ self.matrix[:-1] + lacks[:, None] * self.matrix[-1]

    def queries(self, q: np.ndarray) -> np.ndarray:
        return q @ self.matrix[:-1]

    def promise(self, distance2: np.ndarray, q_norm: np.ndarray, top: np.ndarray) -> np.ndarray:
        """Largest inner product that the test admits at a squared projected distance, for queries (rows) and shells' norms (columns)."""
        whole = q_norm[:, None] ** 2 + top[None] ** 2
        return np.minimum((whole * (1 + _SLACK) - distance2 / self.quantile) / 2, q_norm[:, None] * top[None] * (1 + _SLACK))


class Tree:
    """kd-tree over projected points: halves the widest dimension at the median."""

    def __init__(self, points: np.ndarray, leaves: int) -> None:
        self.split: list[tuple[int, float, int, int]] = []  # dimension, value, left, right; a negative child -1-i is leaf i
        self.members: list[np.ndarray] = []
        self.root = self._grow(points, np.arange(len(points)), max(1, leaves))

    def _grow(self, points: np.ndarray, rows: np.ndarray, leaves: int) -> int:
        own = points[rows]
        spread = own.max(axis=0) - own.min(axis=0) if len(rows) else np.zeros(points.shape[1])
        if leaves <= 1 or len(rows) < 2 or not spread.any():
            self.members.append(rows)
            return -len(self.members)
        dim = int(spread.argmax())
        value = float(np.median(own[:, dim]))
        left = own[:, dim] < value
        if not left.any():
            left = own[:, dim] <= value
        at = len(self.split)
        self.split.append((dim, value, 0, 0))
        a = self._grow(points, rows[left], (leaves + 1) // 2)
        b = self._grow(points, rows[~left], leaves // 2)
        self.split[at] = (dim, value if (own[left, dim] < value).all() else float(np.nextafter(value, np.inf)), a, b)
        return at

    def leaf_of(self, points: np.ndarray) -> np.ndarray:
        out = np.zeros(len(points), np.int64)
        todo = [(self.root, np.arange(len(points)))]
        while todo:
            node, rows = todo.pop()
            if node < 0:
                out[rows] = -1 - node
            elif len(rows):
                dim, value, a, b = self.split[node]
                left = points[rows, dim] < value
                todo += [(a, rows[left]), (b, rows[~left])]
        return out


def _matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """Array column of equal lengths as a float64 matrix."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1)


def _box_bound(q: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Squared distances of projected queries to boxes: (queries, boxes)."""
    total = np.zeros((len(q), len(lo)))
    for i in range(q.shape[1]):
        total += np.maximum(0, np.maximum(lo[None, :, i] - q[:, None, i], q[:, None, i] - hi[None, :, i])) ** 2
    return total


def _exact(x: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Inner products of paired rows, summed in the order of the components."""
    total = np.zeros(len(x))
    for i in range(x.shape[1]):
        total += x[:, i] * q[:, i]
    return total


class _Best:
    """The ``keep`` best rows of each query by exact score, ties to the smaller least id."""

    def __init__(self, queries: int, keep: int, kth: np.ndarray) -> None:
        self.keep, self.kth = keep, kth.copy()
        self.query, self.row, self.score = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
        self.queries = queries

    def add(self, query: np.ndarray, row: np.ndarray, score: np.ndarray, least_id: np.ndarray) -> None:
        touched = np.zeros(self.queries, bool)
        touched[query] = True
        mine = touched[self.query]
        q, r, s = np.concatenate([self.query[mine], query]), np.concatenate([self.row[mine], row]), np.concatenate([self.score[mine], score])
        order = np.lexsort((least_id[r], -s, q))
        q, r, s = q[order], r[order], s[order]
        rank = np.arange(len(q)) - np.searchsorted(q, q)
        last = rank == self.keep - 1
        self.kth[q[last]] = np.maximum(self.kth[q[last]], s[last])
        good = rank < self.keep
        self.query, self.row, self.score = np.concatenate([self.query[~mine], q[good]]), np.concatenate([self.row[~mine], r[good]]), np.concatenate([self.score[~mine], s[good]])


def _search(x: np.ndarray, shells: np.ndarray, least_id: np.ndarray, q: np.ndarray, kth: np.ndarray, proj: Projection, keep: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """One block of a leaf (one shell) against the queries that reach it: query, row and exact score of each row that may be among the best, and rows verified by query.

    Each query takes the block's buckets in the order of their promise and verifies the vectors that the test admits, with its k-th score so far. A query without one yet
    verifies the first buckets whole.
    """
    px, pq = proj.points(x, shells), proj.queries(q)
    tree = Tree(px, math.ceil(len(x) / _BUCKET))
    lo = np.array([px[m].min(axis=0) for m in tree.members])
    hi = np.array([px[m].max(axis=0) for m in tree.members])
    q_norm, x_norm = np.linalg.norm(q, axis=1), np.linalg.norm(x, axis=1)
    top = proj.reach(shells[:1])
    buckets = proj.promise(_box_bound(pq, lo, hi), q_norm, np.repeat(top, len(lo)))
    order = np.argsort(-buckets, axis=1, kind="stable")
    best, verified = _Best(len(q), keep, kth), np.zeros(len(q), np.int64)
    new = np.isneginf(kth)
    wide = 4 * x.shape[1] * np.finfo(np.float64).eps
    for step in range(order.shape[1]):
        at = order[:, step]
        early = new & (verified < _FIRST)
        open_ = np.flatnonzero(~(buckets[np.arange(len(q)), at] < best.kth) | early)  # what overflows stays open
        if not len(open_):
            break
        found: list[list[np.ndarray]] = [[], [], []]
        for b in np.unique(at[open_]):
            active, rows = open_[at[open_] == b], tree.members[b]
            gap = ((pq[active] ** 2).sum(axis=1)[:, None] + (px[rows] ** 2).sum(axis=1)[None]) - 2 * pq[active] @ px[rows].T
            admitted = ~(proj.promise(np.maximum(gap, 0), q_norm[active], np.repeat(top, len(rows))) < best.kth[active, None]) | early[active, None]
            verified[active] += admitted.sum(axis=1)
            # matrix products find what may be among the best; only that is summed exactly
            rough = np.where(admitted, q[active] @ x[rows].T, -np.inf)
            margin = wide * q_norm[active] * x_norm[rows].max()
            floor = best.kth[active]
            if len(rows) > keep:
                floor = np.maximum(floor, -np.partition(-rough, keep - 1, axis=1)[:, keep - 1])
            i, j = np.nonzero(admitted & ~(rough < (floor - margin)[:, None]))
            found[0].append(active[i])
            found[1].append(rows[j])
            found[2].append(_exact(x[rows[j]], q[active[i]]))
        got = [np.concatenate(f) for f in found]
        best.add(*got, least_id)
    fine = best.score >= kth[best.query]
    return best.query[fine], best.row[fine], best.score[fine], verified


def nearest(vectors: DataFrame, k: int = 20, every: int = 20, dims: int = 8, level: float = 0.93, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """``query_id, rank, vec_id, score, verified``: for each row whose id is divisible by ``every``, its ``k`` nearest of all other rows by inner product in double precision.

    Nearest first, ties to the smaller id; all candidates if there are fewer. verified is the number of different vectors whose inner product was computed for the query.
    Vectors that are null, zero, or hold a null or non-finite component take no part, nor do rows with a null id; vectors of another length than the most frequent one (the
    shortest of these) take no part either. Rows that repeat id and vector are one row. ``level`` is the stopping test's: the k-th neighbour is missed with a probability of
    at most about 1 - level, nearer ones with less. Groups of equal vectors are carried by their k + 1 least ids, of which no answer needs more.
    """
    spark = vectors.sparkSession
    keep = k + 1  # a query may find itself
    v = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("vec"))
    fine = F.col("id").isNotNull() & F.col("vec").isNotNull() & ~F.coalesce(F.exists("vec", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf")))), F.lit(True)) & F.exists("vec", lambda x: x != 0)
    v = v.where(fine).select("id", "vec", F.xxhash64("vec").alias("h1"), F.xxhash64(F.lit(3), "vec").alias("h2"))
    largest = F.max(F.array_max(F.transform("vec", F.abs)))
    widths = v.groupBy(F.size("vec").alias("width")).agg(F.count(F.lit(1)).alias("n"), largest.alias("large")).orderBy(F.desc("n"), "width").limit(1).collect()
    result = "query_id long, rank int, vec_id long, score double, verified long"
    if not widths:
        return spark.createDataFrame([], result)
    width = widths[0].width
    v = v.where(F.size("vec") == width)
    scale = F.lit(widths[0].large)  # squares of scaled components don't overflow
    norm = widths[0].large * math.sqrt(v.agg(F.max(F.aggregate("vec", F.lit(0.0), lambda s, x: s + (x / scale) * (x / scale)))).first()[0])
    # the least ids of each different vector: each task cuts its rows before they are shuffled
    first = Window.partitionBy("h1", "h2").orderBy("id")
    some = v.dropDuplicates(["h1", "h2", "id"]).withColumn("r", F.row_number().over(first)).where(F.col("r") <= keep)
    groups = some.groupBy("h1", "h2").agg(F.array_sort(F.collect_list("id")).alias("ids"), F.min_by("vec", "id").alias("vec"))
    groups, groups_path = written(groups, "vectors")
    asked, _ = written(v.where(F.col("id") % every == 0).select("id", "h1", "h2").distinct(), "asked")
    total = groups.count()
    proj = Projection(width, dims, norm, chi_square_quantile(level, dims))
    share = min(1.0, 1.2 * _SAMPLE_ROWS / max(total, 1))
    sample = groups.where(F.pmod(F.xxhash64("h1", "h2"), F.lit(1 << 30)) < int(share * (1 << 30))).select("vec").limit(_SAMPLE_ROWS).toArrow()
    fitted = _matrix(sample.column("vec"))
    fitted = proj.points(fitted, proj.shells(fitted)) if len(fitted) else np.zeros((1, dims))
    tree = Tree(fitted, min(_MOST_LEAVES, math.ceil(total / LEAF_ROWS)))
    # leaves of the tree as fitted; every row is routed to one, by shell
    placed = groups.mapInArrow(_router(proj, tree), "h1 long, h2 long, ids array<long>, vec array<double>, leaf long, p array<double>")
    sides = [f(F.col("p")[i]).alias(f"{n}{i}") for i in range(dims) for n, f in (("lo", F.min), ("hi", F.max))]
    placed, _ = written(placed, "leaves")
    remove(spark, groups_path)
    boxes = placed.groupBy("leaf").agg(F.count(F.lit(1)).alias("n"), *sides).orderBy("leaf").collect()
    leaves = _Leaves(proj, np.array([r.leaf for r in boxes]), np.array([[r[f"lo{i}"] for i in range(dims)] for r in boxes]), np.array([[r[f"hi{i}"] for i in range(dims)] for r in boxes]))
    # at most a row for each shell and leaf of the tree
    blocks = spark.createDataFrame([(r.leaf, math.ceil(r.n / _BLOCK_ROWS)) for r in boxes], "leaf long, blocks long").hint("broadcast")

    def visit(q: DataFrame) -> DataFrame:
        """q(h1, h2, vec, kth, leaf): what each query finds in each block of the named leaves."""
        size = q.groupBy("leaf").agg(F.ceil(F.count(F.lit(1)) / F.lit(_QUERIES_TOGETHER)).alias("shares")).join(blocks, "leaf").hint("broadcast")
        q = q.join(size, "leaf").withColumn("share", F.pmod(F.xxhash64("h1", F.lit(9), "h2"), F.col("shares"))).withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
        none = F.array().cast("array<long>")
        q = q.select("leaf", "block", F.col("share").cast("long").alias("share"), F.lit(1).alias("kind"), "h1", "h2", none.alias("ids"), "vec", "kth")
        p = placed.join(size, "leaf").withColumn("block", F.pmod(F.xxhash64("h2", "h1"), F.col("blocks"))).withColumn("share", F.explode(F.sequence(F.lit(0).cast("long"), F.col("shares") - 1)))
        p = p.select("leaf", "block", "share", F.lit(0).alias("kind"), "h1", "h2", "ids", "vec", F.lit(0.0).alias("kth"))
        dealt = p.unionByName(q).repartition("leaf", "block", "share").sortWithinPartitions("leaf", "block", "share", "kind")
        return dealt.mapInArrow(_visitor(proj, keep), "h1 long, h2 long, ids array<long>, scores array<double>, verified long")

    wanted = asked.groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("askers"))
    state, state_path = written(placed.join(wanted.hint("merge"), ["h1", "h2"]).select("h1", "h2", "askers", "vec", F.lit(float("-inf")).alias("kth"), F.lit(0).cast("long").alias("verified"), F.array().cast("array<struct<s:double,id:long>>").alias("found")), "asking")
    seen, step = 0, 1
    while seen < len(boxes):
        ask = state.select("h1", "h2", "vec", "kth").mapInArrow(leaves.next(seen, step), "h1 long, h2 long, vec array<double>, kth double, leaf long")
        ask, ask_path = written(ask, "visits")
        if ask.isEmpty():
            remove(spark, ask_path)
            break
        got, got_path = written(visit(ask), "finds")
        flat = got.select("h1", "h2", F.explode(F.arrays_zip("ids", "scores")).alias("a")).select("h1", "h2", (-F.col("a.scores")).alias("s"), F.col("a.ids").alias("id"))
        flat = flat.withColumn("r", F.row_number().over(Window.partitionBy("h1", "h2").orderBy("s", "id"))).where(F.col("r") <= keep)
        new = flat.groupBy("h1", "h2").agg(F.collect_list(F.struct("s", "id")).alias("new"))
        more = got.groupBy("h1", "h2").agg(F.sum("verified").alias("more"))
        both = F.slice(F.array_sort(F.concat("found", F.coalesce("new", F.array().cast("array<struct<s:double,id:long>>")))), 1, keep)
        nxt = state.join(new.hint("merge"), ["h1", "h2"], "left").join(more.hint("merge"), ["h1", "h2"], "left")
        nxt = nxt.select("h1", "h2", "askers", "vec", (F.col("verified") + F.coalesce("more", F.lit(0))).alias("verified"), both.alias("found"))
        kth = F.when(F.size("found") >= keep, -F.try_element_at("found", F.lit(keep))["s"]).otherwise(F.lit(float("-inf")))
        nxt, nxt_path = written(nxt.select("h1", "h2", "askers", "vec", kth.alias("kth"), "verified", "found"), "asking")
        for path in (state_path, ask_path, got_path):
            remove(spark, path)
        state, state_path = nxt, nxt_path
        seen, step = seen + step, max(3, 3 * (seen + step))
    # a vector that many queries share is one row here, and those queries are many rows of its key
    own = spread_join(asked.withColumnRenamed("id", "query_id"), state.select("h1", "h2", "found", "verified", "askers"), ["h1", "h2"], "askers", asked.count())
    others = F.slice(F.filter("found", lambda x: x["id"] != F.col("query_id")), 1, k)
    return own.select("query_id", "verified", F.posexplode(others).alias("pos", "a")).select("query_id", (F.col("pos") + 1).cast("int").alias("rank"), F.col("a.id").alias("vec_id"), (-F.col("a.s")).alias("score"), "verified")


def _visitor(proj: Projection, keep: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in sorted_runs(batches, ["leaf", "block", "share"]):
            kind = group.column("kind").to_numpy()
            points, queries = group.filter(pa.array(kind == 0)), group.filter(pa.array(kind == 1))
            if not len(points) or not len(queries):
                continue
            x, ids = _matrix(points.column("vec")), points.column("ids").to_pylist()
            least = np.array([i[0] for i in ids])
            shells = proj.shells(x)
            for at in range(0, len(queries), 512):
                some = queries.slice(at, 512)
                query, row, score, verified = _search(x, shells, least, _matrix(some.column("vec")), some.column("kth").to_numpy(), proj, keep)
                order = np.lexsort((least[row], -score, query))
                cuts = np.searchsorted(query[order], np.arange(len(some) + 1)).tolist()
                row, score = row[order].tolist(), score[order].tolist()
                out: tuple[list, list] = ([], [])
                for a, b in zip(cuts, cuts[1:]):
                    best = sorted((-s, i) for s, r in zip(score[a:b], row[a:b]) for i in ids[r])[:keep]
                    out[0].append([i for _, i in best])
                    out[1].append([-s for s, _ in best])
                yield pa.RecordBatch.from_arrays([some.column("h1").combine_chunks(), some.column("h2").combine_chunks(), pa.array(out[0], pa.list_(pa.int64())), pa.array(out[1], pa.list_(pa.float64())), pa.array(verified)], ["h1", "h2", "ids", "scores", "verified"])

    return run


def _router(proj: Projection, tree: Tree):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                x = _matrix(b.column("vec"))
                shells = proj.shells(x)
                p = proj.points(x, shells)
                yield pa.RecordBatch.from_arrays([b.column("h1"), b.column("h2"), b.column("ids"), b.column("vec"), pa.array(tree.leaf_of(p) * _SHELLS + shells), pa.array(list(p), pa.list_(pa.float64()))], ["h1", "h2", "ids", "vec", "leaf", "p"])

    return run


class _Leaves:
    """Boxes of all leaves, and the order in which a query visits them."""

    def __init__(self, proj: Projection, names: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> None:
        self.proj, self.names, self.lo, self.hi = proj, names, lo, hi
        self.top = proj.reach(names % _SHELLS) if len(names) else np.zeros(0)

    def next(self, seen: int, step: int):
        """Names the ``step`` leaves after the first ``seen`` in each query's order, without those that the stopping test rules out. The order doesn't change with the k-th score."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for at in range(0, batch.num_rows, 256):
                    b = batch.slice(at, 256)
                    q, kth = _matrix(b.column("vec")), b.column("kth").to_numpy(zero_copy_only=False)
                    promise = self.proj.promise(_box_bound(self.proj.queries(q), self.lo, self.hi), np.linalg.norm(q, axis=1), self.top)
                    order = np.argsort(-promise, axis=1, kind="stable")[:, seen : seen + step]
                    row, col = np.nonzero(~(np.take_along_axis(promise, order, 1) < kth[:, None]))
                    cols = [b.column(c).take(pa.array(row)) for c in ("h1", "h2", "vec", "kth")]
                    yield pa.RecordBatch.from_arrays([*cols, pa.array(self.names[order[row, col]])], ["h1", "h2", "vec", "kth", "leaf"])

        return run
