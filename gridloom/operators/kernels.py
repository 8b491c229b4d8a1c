"""Vectorised join kernels for one partition pair, shared by all methods."""

from __future__ import annotations

import numpy as np

_BLOCK = 1 << 20
Boxes = tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]


def _windows(left: Boxes, right: Boxes, strict: bool):
    """Index pairs where a right box begins within a left box's x-extent, tested on y, in blocks."""
    order = np.argsort(right[0], kind="stable")
    starts = right[0][order]
    lo = np.searchsorted(starts, left[0], side="right" if strict else "left")
    hi = np.searchsorted(starts, left[2], side="right")
    width = np.maximum(hi - lo, 0)
    ends = np.cumsum(width)
    at = 0
    while at < len(width):
        base = ends[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, base + _BLOCK, side="right")))
        w = width[at:stop]
        i = np.repeat(np.arange(at, stop), w)
        if len(i):
            k = np.repeat(lo[at:stop] - (np.cumsum(w) - w), w) + np.arange(len(i))
            j = order[k]
            ok = (left[1][i] <= right[3][j]) & (right[1][j] <= left[3][i])
            yield i[ok], j[ok], len(i)
        at = stop


def sweep_pairs(a: Boxes, b: Boxes):
    """Plane sweep along x: blocks of (a index, b index, tests). Every overlapping pair once."""
    yield from _windows(a, b, strict=False)
    for j, i, tests in _windows(b, a, strict=True):
        yield i, j, tests


def contained_pairs(inner: Boxes, outer: Boxes):
    """Blocks of (inner index, outer index, tests) where the inner box lies within the outer one."""
    for j, i, tests in _windows(outer, inner, strict=False):
        ok = (inner[2][i] <= outer[2][j]) & (outer[1][j] <= inner[1][i]) & (inner[3][i] <= outer[3][j])
        yield i[ok], j[ok], tests


def strip_pairs(a: Boxes, b: Boxes):
    """``sweep_pairs`` in strips of y some boxes high: blocks of (a index, b index, tests), every pair once.

    A box stands in each strip it touches; a pair counts in the strip where the common box begins.
    """
    if not len(a[0]) or not len(b[0]):
        return
    high = max(float(np.mean(x[3] - x[1])) for x in (a, b))
    low, top = min(int(x[1].min()) for x in (a, b)), max(int(x[1].max()) for x in (a, b))
    least = min(len(a[0]), len(b[0]))
    strips = int(min((top - low) / (2 * high + 1), least / 32, 1 << 12))
    if strips < 2:
        yield from sweep_pairs(a, b)
        return
    x0 = min(int(a[0].min()), int(b[0].min()))
    wide = max(int(a[2].max()), int(b[2].max())) - x0 + 1

    def strip(y: np.ndarray) -> np.ndarray:
        return np.clip((y.astype(np.int64) - low) * strips // (top - low + 1), 0, strips - 1)

    def dealt(x: Boxes) -> tuple[np.ndarray, ...]:
        """Index, begin and end along strips laid in a row, y range, first strip, strip; by begin."""
        first, last = strip(x[1]), strip(x[3])
        n = last - first + 1
        at = np.repeat(np.arange(len(n)), n)
        own = first[at] + np.arange(len(at)) - np.repeat(np.cumsum(n) - n, n)
        begin = own * wide + (x[0][at] - x0)
        order = np.argsort(begin, kind="stable")
        at, own, begin = at[order], own[order], begin[order]
        return at, begin, own * wide + (x[2][at] - x0), x[1][at], x[3][at], first[at], own

    left, right = dealt(a), dealt(b)
    yield from _strip_windows(left, right, False)
    for j, i, tests in _strip_windows(right, left, True):
        yield i, j, tests


def _strip_windows(left: tuple[np.ndarray, ...], right: tuple[np.ndarray, ...], strict: bool):
    lo = np.searchsorted(right[1], left[1], side="right" if strict else "left")
    hi = np.searchsorted(right[1], left[2], side="right")
    width = np.maximum(hi - lo, 0)
    ends, at = np.cumsum(width), 0
    while at < len(width):
        base = ends[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, base + _BLOCK, side="right")))
        w = width[at:stop]
        i = np.repeat(np.arange(at, stop), w)
        if len(i):
            k = np.repeat(lo[at:stop] - (np.cumsum(w) - w), w) + np.arange(len(i))
            ok = (left[3][i] <= right[4][k]) & (right[3][k] <= left[4][i]) & (np.maximum(left[5][i], right[5][k]) == left[6][i])
            tests, i, k = len(i), i[ok], k[ok]
            yield left[0][i], right[0][k], tests
        at = stop


class PackedTree:
    """Sort-tile-packed R-tree, probed in blocks, level by level."""

    def __init__(self, a: Boxes, fan: int = 32):
        n, self.fan = len(a[0]), fan
        slabs = max(1, int(np.ceil(np.sqrt(np.ceil(n / fan)))))
        by_x = np.argsort(a[0] + a[2], kind="stable")
        slab = np.empty(n, np.int64)
        slab[by_x] = np.arange(n) * slabs // max(n, 1)
        self.order = np.lexsort((a[1] + a[3], slab))
        self.levels = levels = [tuple(c[self.order] for c in a)]
        while len(levels[-1][0]) > fan:
            low = levels[-1]
            cut = np.arange(0, len(low[0]), fan)
            levels.append((np.minimum.reduceat(low[0], cut), np.minimum.reduceat(low[1], cut), np.maximum.reduceat(low[2], cut), np.maximum.reduceat(low[3], cut)))

    def probe(self, b: Boxes):
        """Blocks of (index in the tree's boxes, index in ``b``, tests); no block expands more than some _BLOCK entries at once."""
        levels, top = self.levels, len(self.levels[-1][0])
        if not top:
            return
        step = max(1, _BLOCK // max(self.fan, top))
        for at in range(0, len(b[0]), step):
            probe = np.arange(at, min(len(b[0]), at + step))
            yield from self._below(len(levels) - 1, np.tile(np.arange(top), len(probe)), np.repeat(probe, top), b)

    def _below(self, depth: int, i: np.ndarray, j: np.ndarray, b: Boxes):
        box, tests = self.levels[depth], len(i)
        ok = (box[0][i] <= b[2][j]) & (b[0][j] <= box[2][i]) & (box[1][i] <= b[3][j]) & (b[1][j] <= box[3][i])
        i, j = i[ok], j[ok]
        if not depth:
            yield self.order[i], j, tests
            return
        below, step = len(self.levels[depth - 1][0]), max(1, _BLOCK // self.fan)
        for at in range(0, len(i), step):
            x, y = i[at : at + step], j[at : at + step]
            children = np.minimum(self.fan, below - x * self.fan)
            y = np.repeat(y, children)
            x = np.repeat(x * self.fan - (np.cumsum(children) - children), children) + np.arange(children.sum())
            yield from self._below(depth - 1, x, y, b)


def rtree_probe(a: Boxes, b: Boxes, fan: int = 32):
    """Packed R-tree on the first input, probed by the second: blocks of (a index, b index, tests)."""
    if len(a[0]) and len(b[0]):
        yield from PackedTree(a, fan).probe(b)
