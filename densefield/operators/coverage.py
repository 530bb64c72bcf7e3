"""Vectorised coverage of half-open rectangles on compressed coordinates: sweep refinement, unions, overlaps and mass, all by difference arrays."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

_CELLS_HELD = 1 << 18
_BOX = 64
_BOXES_HELD = 256
_MANY = 1000
#: stops on each side of a box's part, which is what a sweep by running sums is asked for; divides _BOX
_PART = 8


def slabs(xa, xb, ya, yb, w, xs: np.ndarray, ys: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """Counts of the pieces ``xs[i]..xs[i+1]`` x ``ys[j]..ys[j+1]``, a bounded number of columns at a time: (first column, counts)."""
    ny = len(ys)
    width = max(1, _CELLS_HELD // max(ny, 1))
    ia, ib, ja, jb = (np.searchsorted(s, v) for s, v in ((xs, xa), (xs, xb), (ys, ya), (ys, yb)))
    carry = np.zeros(ny, np.int64)
    kind = np.int32 if np.abs(w).sum() < 2**31 else np.int64
    # corners in the order of their columns, so that each slab takes a slice
    col = np.concatenate([ia, ia, ib, ib])
    row = np.concatenate([ja, jb, ja, jb])
    add = np.concatenate([w, -w, -w, w])
    order = np.argsort(col, kind="stable")
    col, row, add = col[order], row[order], add[order]
    for lo in range(0, len(xs) - 1, width):
        hi = min(lo + width, len(xs) - 1)
        own = slice(*np.searchsorted(col, [lo, hi]))
        diff = np.bincount((col[own] - lo) * ny + row[own], add[own], (hi - lo) * ny).reshape(hi - lo, ny).astype(kind)
        diff[0] += carry.astype(kind)
        np.cumsum(diff, axis=0, out=diff)
        carry = diff[-1].astype(np.int64)
        np.cumsum(diff, axis=1, out=diff)
        yield lo, diff[:, :-1]


def runs(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(column, first, end) of each run of true values along the second axis."""
    wide = np.zeros((mask.shape[0], mask.shape[1] + 2), bool)
    wide[:, 1:-1] = mask
    col, at = np.nonzero(wide[:, 1:] != wide[:, :-1])
    return col[0::2], at[0::2], at[1::2]  # every run has a first and an end, in this order


def join_columns(col: np.ndarray, first: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of neighbouring columns with equal ends become one rectangle: (first column, end column, first, end)."""
    order = np.lexsort((col, end, first))
    col, first, end = col[order], first[order], end[order]
    new = np.ones(len(col), bool)
    new[1:] = (first[1:] != first[:-1]) | (end[1:] != end[:-1]) | (col[1:] != col[:-1] + 1)
    at = np.flatnonzero(new)
    last = np.append(at[1:], len(col)) - 1 if len(col) else at
    return col[at], col[last] + 1 if len(col) else col, first[at], end[at]


def _spans(first: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The numbers from each ``first`` to its ``end``, one range after the other, and the ranges' lengths."""
    n = end - first
    return np.repeat(first - np.cumsum(n) + n, n) + np.arange(n.sum()), n


def _stops(lo: int, hi: int, first, last, cuts=()) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct stops of an axis, ends and ``cuts`` among them, and where each ``first`` and ``last`` stands in them."""
    if hi - lo > 8 * len(first) + 1024:
        s = np.unique(np.concatenate([[lo, hi], first, last, np.asarray(cuts, np.int64)]).astype(np.int64))
        return s, np.searchsorted(s, first), np.searchsorted(s, last)
    seen = np.zeros(hi - lo + 1, bool)
    for v in ([lo, hi], first, last, cuts):
        seen[np.asarray(v, np.int64) - lo] = True
    at = np.cumsum(seen) - 1
    return np.flatnonzero(seen) + lo, at[first - lo], at[last - lo]


class Boxes:
    """Counts of half-open rectangles inside ``bounds``, decided box by box.

    Stops are parted in boxes of at most ``_BOX`` a side, which end at ``xcuts`` and ``ycuts`` too. Inside a box the count is what its lower row and its left column say, less the
    count at their corner, and what the corners of rectangles inside it add. The extremes of these bound the box from both sides; the pieces of a box are counted only where the
    bounds leave a threshold open.
    """

    def __init__(self, xa, xb, ya, yb, w, bounds: tuple[int, int, int, int], xcuts=(), ycuts=()) -> None:
        x0, x1, y0, y1 = bounds
        self.xs, ia, ib = _stops(x0, x1, xa, xb, xcuts)
        self.ys, ja, jb = _stops(y0, y1, ya, yb, ycuts)
        nx, ny = len(self.xs) - 1, len(self.ys) - 1
        kind = np.int32 if np.abs(w).sum() < 2**29 else np.int64
        ix, iy, d = np.concatenate([ia, ia, ib, ib]), np.concatenate([ja, jb, ja, jb]), np.concatenate([w, -w, -w, w])
        own = (ix < nx) & (iy < ny)
        ix, iy, d = ix[own], iy[own], d[own]
        self.bx, self.by = (np.unique(np.concatenate([np.arange(0, n, _BOX), [n], np.searchsorted(s, np.asarray(c, np.int64))])) for n, s, c in ((nx, self.xs, xcuts), (ny, self.ys, ycuts)))
        mx, my = len(self.bx) - 1, len(self.by) - 1
        # the box each stop lies in, and the first box that begins at it or after it
        box = [np.repeat(np.arange(len(b) - 1), np.diff(b)) for b in (self.bx, self.by)]
        gx, gy = box[0][ix], box[1][iy]
        inner_x, inner_y = ix > self.bx[gx], iy > self.by[gy]
        line = lambda row, col, rows, cols: np.cumsum(np.cumsum(np.bincount((row * cols + col)[row < rows], d[row < rows], rows * cols).reshape(rows, cols).astype(kind), axis=0, dtype=kind), axis=1, dtype=kind)
        self.low = line(gy + inner_y, ix, my, nx)  # counts along each box row's first stop
        self.left = line(gx + inner_x, iy, mx, ny)
        self.base = self.low[:, self.bx[:-1]].T
        inner = inner_x & inner_y
        gx, gy, ix, iy, self._d = gx[inner], gy[inner], ix[inner], iy[inner], d[inner]
        at = gx * my + gy
        order = np.argsort(at, kind="stable")
        self._d, self._at = self._d[order], ((ix - self.bx[gx]) * _BOX + iy - self.by[gy])[order]
        self._first = np.concatenate([[0], np.cumsum(np.bincount(at, minlength=mx * my))])
        more, less = (np.bincount(at, np.maximum(s * d[inner], 0), mx * my).reshape(mx, my).astype(np.int64) for s in (1, -1))
        bound = lambda f: f.reduceat(self.low, self.bx[:-1], axis=1).T.astype(np.int64) + f.reduceat(self.left, self.by[:-1], axis=1) - self.base
        self.most, self.fewest = bound(np.maximum) + more, bound(np.minimum) - less
        self._wide = [self._padded(np.diff(s), b) for s, b in ((self.xs, self.bx), (self.ys, self.by))]

    @staticmethod
    def _padded(size: np.ndarray, b: np.ndarray) -> np.ndarray:
        at = b[:-1, None] + np.arange(_BOX)
        return np.where(at < b[1:, None], size[np.minimum(at, len(size) - 1)], 0).astype(np.float64)

    def counts(self, boxes: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Some of ``boxes`` (row of boxes first, numbers ascending) and the counts of their pieces, ``_BOX`` x ``_BOX`` each; what lies past a box's end has no meaning."""
        my, step = len(self.by) - 1, np.arange(_BOX)
        for a in range(0, len(boxes), _BOXES_HELD):
            own = boxes[a : a + _BOXES_HELD]
            gx, gy = own // my, own % my
            lens = self._first[own + 1] - self._first[own]
            take = np.repeat(self._first[own] - np.cumsum(lens) + lens, lens) + np.arange(lens.sum())
            n = np.bincount(np.repeat(np.arange(len(own)) * _BOX * _BOX, lens) + self._at[take], self._d[take], len(own) * _BOX * _BOX).reshape(-1, _BOX, _BOX).astype(self.low.dtype)
            np.cumsum(n, axis=1, out=n)
            np.cumsum(n, axis=2, out=n)
            n += self.low[gy[:, None], np.minimum(self.bx[gx][:, None] + step, self.low.shape[1] - 1)][:, :, None]
            n += (self.left[gx[:, None], np.minimum(self.by[gy][:, None] + step, self.left.shape[1] - 1)] - self.base[gx, gy][:, None])[:, None, :]
            yield own, n

    def areas(self, leasts: list[int]) -> list[np.ndarray]:
        """For each threshold the dense area of every box."""
        whole = np.outer(self.xs[self.bx[1:]] - self.xs[self.bx[:-1]], self.ys[self.by[1:]] - self.ys[self.by[:-1]]).astype(np.int64)
        out = [np.where(self.fewest >= v, whole, 0) for v in leasts]
        undecided = [((self.fewest < v) & (self.most >= v)).ravel() for v in leasts]
        my = len(self.by) - 1
        for own, n in self.counts(np.flatnonzero(np.any(undecided, axis=0))):
            for v, o, u in zip(leasts, out, undecided):
                some = u[own]
                if some.any():
                    gx, gy = own[some] // my, own[some] % my
                    high = np.matmul((n[some] >= v).astype(np.float64), self._wide[1][gy][:, :, None])[:, :, 0]
                    o[gx, gy] = (high * self._wide[0][gx]).sum(axis=1)
        return out

    def _parts(self, least: int) -> tuple[np.ndarray, np.ndarray]:
        """For each part of ``_PART`` x ``_PART`` stops whether it is dense throughout, and whether its bounds leave that open. Without cuts only."""
        my, k, step = len(self.by) - 1, _BOX // _PART, np.arange(_BOX)
        sure = self.fewest >= least
        todo = np.flatnonzero(~sure & (self.most >= least))
        sure, open_ = np.repeat(np.repeat(sure, k, axis=0), k, axis=1), np.zeros((sure.shape[0] * k, my * k), bool)
        for a in range(0, len(todo), _BOXES_HELD):
            own = todo[a : a + _BOXES_HELD]
            gx, gy = own // my, own % my
            x = self.low[gy[:, None], np.minimum(self.bx[gx][:, None] + step, self.low.shape[1] - 1)].reshape(-1, k, _PART).astype(np.int64)
            y = self.left[gx[:, None], np.minimum(self.by[gy][:, None] + step, self.left.shape[1] - 1)].reshape(-1, k, _PART).astype(np.int64)
            take, lens = _spans(self._first[own], self._first[own + 1])
            r, i, j, d = np.repeat(np.arange(len(own)), lens), self._at[take] // _BOX // _PART, self._at[take] % _BOX // _PART, self._d[take]
            put = lambda i, j, d: np.bincount((r * (k + 1) + i) * (k + 1) + j, d, len(own) * (k + 1) ** 2).reshape(-1, k + 1, k + 1).astype(np.int64)  # noqa: E731, B023
            whole = put(i + 1, j + 1, d).cumsum(1).cumsum(2)[:, :k, :k] - self.base[gx, gy][:, None, None]
            for f, sign in ((np.max, 1), (np.min, -1)):
                some = put(i, j, np.maximum(sign * d, 0))
                some = (some.cumsum(1) + some.cumsum(2) - some)[:, :k, :k]  # corners that reach some of a part's stops
                bound = f(x, axis=2)[:, :, None] + f(y, axis=2)[:, None, :] + whole + sign * some
                for n, b in enumerate(bound >= least):
                    (open_ if sign == 1 else sure)[gx[n] * k : gx[n] * k + k, gy[n] * k : gy[n] * k + k] = b
        size = tuple(-(-(len(s) - 1) // _PART) for s in (self.xs, self.ys))
        sure = sure[: size[0], : size[1]]
        return sure, open_[: size[0], : size[1]] & ~sure

    def events(self, least: int) -> tuple[np.ndarray, tuple[np.ndarray, ...], tuple[np.ndarray, ...]]:
        """What a sweep along y needs where bounds leave ``least`` open: (strip, X lists, Y lists), a row for each run along y of undecided parts inside a box, or of sure ones.

        A strip is ``_PART`` X pieces. X lists: lengths, then for each piece its sides and its count at the row's first Y stop. Y lists: lengths, then stops with the end of the
        run among them, and what the count of each of the row's pieces changes by at the stops between. Where corners lie, pieces have rows of their own. Sure runs count as ``least``.
        """
        nx, ny, my = len(self.xs) - 1, len(self.ys) - 1, len(self.by) - 1
        sure, open_ = self._parts(least)
        k = _BOX // _PART
        sx, a, b = runs(sure)
        wide = np.zeros((len(open_), my * k), bool)
        wide[:, : open_.shape[1]] = open_
        at, c, d = runs(wide.reshape(-1, k))
        ox, gy = at // my, at % my
        gx = ox // k
        # rows: first and end of X pieces, first and end of Y stops
        x0, x1 = ox * _PART, np.minimum((ox + 1) * _PART, nx)
        y0, y1 = gy * _BOX + c * _PART, np.minimum(gy * _BOX + d * _PART, ny)
        box = gx * my + gy
        take, lens = _spans(self._first[box], self._first[box + 1])
        row = np.repeat(np.arange(len(box)), lens)
        cx, cy, cd = gx[row] * _BOX + self._at[take] // _BOX, gy[row] * _BOX + self._at[take] % _BOX, self._d[take].astype(np.int64)
        near = (cx < x1[row]) & (cy < y1[row])
        row, cx, cy, cd = row[near], cx[near], cy[near], cd[near]
        split = np.bincount(row, minlength=len(box)) > 0
        many = np.where(split, x1 - x0, 1)
        first = np.cumsum(many) - many
        of = np.repeat(np.arange(len(box)), many)  # the run each row is of
        nth = np.arange(len(of)) - first[of]
        r0, r1 = np.where(split[of], x0[of] + nth, x0[of]), np.where(split[of], x0[of] + nth + 1, x1[of])
        px, wx = _spans(r0, r1)
        py, wy = _spans(y0[of] + 1, y1[of])
        own = np.repeat(of, wx)
        low = self.low[gy[own], px].astype(np.int64) + self.left[gx[own], y0[own]] - self.base[gx[own], gy[own]]
        own = np.repeat(of, wy)
        change = self.left[gx[own], py].astype(np.int64) - self.left[gx[own], py - 1]
        # each corner with the pieces at it and after it
        f, n = _spans(first[row] + np.maximum(cx - x0[row], 0), first[row] + many[row])
        cy, cd, y = np.repeat(cy, n), np.repeat(cd, n), y0[np.repeat(row, n)]
        start = np.cumsum(wy) - wy
        np.add.at(low, (np.cumsum(wx) - wx)[f[cy <= y]], cd[cy <= y])
        np.add.at(change, (start[f] + cy - y - 1)[cy > y], cd[cy > y])
        # sure runs after the others
        s0, s1 = sx * _PART, np.minimum((sx + 1) * _PART, nx)
        qx, ws = _spans(s0, s1)
        px, wx, low = np.concatenate([px, qx]), np.concatenate([wx, ws]), np.concatenate([low, np.full(len(qx), least, np.int64)])
        stops, n = _spans(y0[of], y1[of] + 1)
        ends = np.stack([a * _PART, np.minimum(b * _PART, ny)], axis=1).ravel()
        stops, n = np.concatenate([stops, ends]), np.concatenate([n, np.full(len(sx), 2)])
        return np.concatenate([ox[of], sx]), (wx, self.xs[px], self.xs[px + 1], low), (n, self.ys[stops], np.concatenate([wy, np.zeros(len(sx), np.int64)]), change)

    def runs(self, least: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(column, first, end) of dense runs, a column of boxes at a time."""
        my, high = len(self.by) - 1, np.diff(self.by)
        sure = self.fewest >= least
        undecided = ~sure & (self.most >= least)
        for i in np.flatnonzero(sure.any(axis=1) | undecided.any(axis=1)):
            if not undecided[i].any():
                own, (_, first, end) = np.arange(self.bx[i], self.bx[i + 1]), runs(sure[i][None])
                yield np.repeat(own, len(first)), np.tile(self.by[first], len(own)), np.tile(self.by[end], len(own))
                continue
            mask = np.repeat(np.repeat(sure[i], high)[None], self.bx[i + 1] - self.bx[i], axis=0)
            for own, n in self.counts(np.flatnonzero(undecided[i]) + i * my):
                for j, dense in zip(own % my, n >= least):
                    mask[:, self.by[j] : self.by[j + 1]] = dense[: len(mask), : high[j]]
            col, first, end = runs(mask)
            yield col + self.bx[i], first, end


def dense_pieces(xa, xb, ya, yb, w, bounds: tuple[int, int, int, int], least: int, boxed: bool = False) -> tuple[np.ndarray, ...]:
    """Rectangles inside ``bounds`` (x_lo, x_hi, y_lo, y_hi) covered at least ``least`` times, runs joined along y, then along x: x_lo, x_hi, y_lo, y_hi.

    Many rectangles are decided in boxes (``boxed``: so are few), which gives the same pieces.
    """
    x0, x1, y0, y1 = bounds
    if boxed or len(xa) > _MANY:
        some = Boxes(xa, xb, ya, yb, w, bounds)
        parts = list(some.runs(least)) or [(np.zeros(0, np.int64),) * 3]
        c0, c1, f, e = join_columns(*(np.concatenate(v) for v in zip(*parts)))
        return some.xs[c0], some.xs[c1], some.ys[f], some.ys[e]
    xs = np.unique(np.concatenate([[x0, x1], xa, xb]))
    ys = np.unique(np.concatenate([[y0, y1], ya, yb]))
    found = [[], [], []]
    for lo, counts in slabs(xa, xb, ya, yb, w, xs, ys):
        col, first, end = runs(counts >= least)
        for f, v in zip(found, (col + lo, first, end)):
            f.append(v)
    c0, c1, f, e = join_columns(*(np.concatenate(v) for v in found))
    return xs[c0], xs[c1], ys[f], ys[e]


def mass_and_area(xa, xb, ya, yb, w, bounds: tuple[int, int, int, int], least: int) -> tuple[int, int, int]:
    """Sum of count times area of all pieces, area of the dense ones, and the number of raw pieces that are dense."""
    x0, x1, y0, y1 = bounds
    xs = np.unique(np.concatenate([[x0, x1], xa, xb]))
    ys = np.unique(np.concatenate([[y0, y1], ya, yb]))
    mass = area = pieces = 0
    for lo, counts in slabs(xa, xb, ya, yb, w, xs, ys):
        dx, dy = np.diff(xs)[lo : lo + len(counts)], np.diff(ys)
        mass += int(dx @ (counts @ dy))
        dense = counts >= least
        area += int(dx @ (dense @ dy))
        pieces += int(dense.sum())
    return mass, area, pieces


def both_area(sides: list[tuple[np.ndarray, ...]]) -> tuple[int, int, int]:
    """Areas of the first set of rectangles, of the second, and of what both cover."""
    xs = np.unique(np.concatenate([s[i] for s in sides for i in (0, 1)] + [np.zeros(0, np.int64)]))
    ys = np.unique(np.concatenate([s[i] for s in sides for i in (2, 3)] + [np.zeros(0, np.int64)]))
    if len(xs) < 2:
        return 0, 0, 0
    out = [0, 0, 0]
    for (lo, a), (_, b) in zip(*(slabs(*s, np.ones(len(s[0]), np.int64), xs, ys) for s in sides)):
        dx, dy = np.diff(xs)[lo : lo + len(a)], np.diff(ys)
        for i, m in enumerate((a > 0, b > 0, (a > 0) & (b > 0))):
            out[i] += int(dx @ (m @ dy))
    return out[0], out[1], out[2]
