"""The synchronised merge: both inputs sorted along the curve, level under level, and read once.

A row's cell is a range of curve keys. Sorted by the start of that range and then by level, a row comes
before everything inside its cell, so one pass meets all pairs: rows whose range is still open wait,
new rows are held against them and against each other, and a row is forgotten when its range ends.

Distributed, the curve is cut into parts of about equal numbers of rows (a histogram of key prefixes,
refined where cells are crowded: the leaves of a quadtree). Both inputs go through one exchange to their
parts and are sorted there; the pass itself is an Arrow kernel over the sorted stream that holds the open
rows and one block. A row whose box reaches several parts is carried along in each of them; a pair of two
such rows is reported where the lower-left corner of their common box lies, so no pair comes twice.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from gridloom.functions.grid import CORNERS, curve_key, curve_numpy
from gridloom.operators.describe import with_level
from gridloom.operators.kernels import contained_pairs, sweep_pairs

#: Bound of the parts of one join, and with them of all that the driver holds.
MOST_PARTS = 4_000
PART_ROWS = 25_000
BLOCK = 4_096
#: Depth of the first histogram (4^7 prefixes at most) and of each refinement of a crowded cell.
FIRST, STEP = 7, 4
#: Cells of carried rows that are enumerated at once.
_CELLS = 1 << 18
_PAIRS = pa.schema([("a_id", pa.int64()), ("b_id", pa.int64())])


@dataclass(frozen=True)
class Parts:
    """Cuts of the curve: the first key of each part, and how many rows of each input have their keys there."""

    bits: int
    curve: str
    starts: tuple[int, ...]
    rows_a: tuple[int, ...]
    rows_b: tuple[int, ...]

    def of(self, keys: np.ndarray) -> np.ndarray:
        return np.searchsorted(np.array(self.starts, np.int64), keys, side="right") - 1

    def touched(self, corners: tuple[np.ndarray, ...], level: np.ndarray, low: np.ndarray, high: np.ndarray):
        """(row, part) for every part that a row takes part in, in blocks of rows.

        A row takes part where the range of its cell does; of a row coarser than the first histogram,
        only the cells there that its box touches count.
        """
        depth = min(FIRST, self.bits)
        down = self.bits - depth
        coarse = level < depth
        xl, yl, xh, yh = (np.where(coarse, c.astype(np.int64) >> down, 0) for c in corners)
        cells = (xh - xl + 1) * (yh - yl + 1)
        ends, at = np.cumsum(cells), 0
        while at < len(level):
            stop = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + _CELLS, side="right")))
            n = cells[at:stop]
            row = np.repeat(np.arange(at, stop), n)
            k = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
            wide = (yh - yl + 1)[row]
            key = curve_numpy(xl[row] + k // wide, yl[row] + k % wide, depth, self.curve) << 2 * down
            first = self.of(np.where(coarse[row], key, low[row]))
            last = self.of(np.where(coarse[row], key + ((1 << 2 * down) - 1), high[row]))
            n = last - first + 1
            part = np.repeat(first, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            code = np.unique(np.repeat(row, n) * np.int64(len(self.starts)) + part)
            yield code // len(self.starts), code % len(self.starts)
            at = stop


def _prefix_counts(keyed: DataFrame, prefix: Column) -> DataFrame:
    return keyed.groupBy(prefix.alias("p")).agg(F.sum("one_a").alias("a"), F.sum("one_b").alias("b"))


def plan_parts(a: DataFrame, b: DataFrame, bits: int, curve: str, part_rows: int = PART_ROWS) -> Parts:
    """Cuts for about ``part_rows`` rows of both inputs to a part, MOST_PARTS parts at most.

    Cells of the first histogram that hold more are counted again, deeper; what reaches the driver is
    bounded by the prefixes of one depth and by the number of crowded cells.
    """
    side = lambda df, x, y: df.select("key", F.lit(x).alias("one_a"), F.lit(y).alias("one_b"))
    keyed = side(a, 1, 0).unionByName(side(b, 0, 1))
    depth = first = min(FIRST, bits)
    counts = {r["p"]: (r["a"], r["b"]) for r in _prefix_counts(keyed, F.shiftright("key", 2 * (bits - depth))).collect()}
    limit = max(part_rows, -(-sum(x + y for x, y in counts.values()) // MOST_PARTS))
    layers = [counts]
    while depth < bits and (crowded := [p for p, (x, y) in layers[-1].items() if x + y > 2 * limit]):
        step = min(STEP, bits - depth)
        held = keyed.sparkSession.createDataFrame([(p,) for p in crowded], "own long")
        inside = keyed.join(F.broadcast(held), F.shiftright("key", 2 * (bits - depth)) == F.col("own"))
        depth += step
        found = {p: (0, 0) for c in crowded for p in range(c << 2 * step, (c + 1) << 2 * step)}
        found.update({r["p"]: (r["a"], r["b"]) for r in _prefix_counts(inside, F.shiftright("key", 2 * (bits - depth))).collect()})
        layers.append(found)
    starts, rows_a, rows_b = [0], [0], [0]

    def leaf(key: int, n: tuple[int, int]) -> None:
        if rows_a[-1] + rows_b[-1] and rows_a[-1] + rows_b[-1] + sum(n) > limit:
            starts.append(key), rows_a.append(0), rows_b.append(0)
        rows_a[-1] += n[0]
        rows_b[-1] += n[1]

    def visit(layer: int, prefix: int, n: tuple[int, int], at: int) -> None:
        step = min(STEP, bits - at)
        if layer + 1 < len(layers) and prefix << 2 * step in layers[layer + 1]:
            for p in range(prefix << 2 * step, (prefix + 1) << 2 * step):
                visit(layer + 1, p, layers[layer + 1][p], at + step)
        else:
            leaf(prefix << 2 * (bits - at), n)

    for p, n in sorted(counts.items()):
        visit(0, p, n, first)
    return Parts(bits, curve, tuple(starts), tuple(rows_a), tuple(rows_b))


def with_key(boxes: DataFrame, bits: int, curve: str) -> DataFrame:
    """Level and curve key; a key that came with the descriptor is used as it is."""
    boxes = with_level(boxes, bits)
    return boxes if "key" in boxes.columns else boxes.withColumn("key", curve_key(bits, curve, fast=True))


def routed(keyed: DataFrame, parts: Parts, right: bool) -> DataFrame:
    """Slim rows with the parts they take part in: part, first key of the cell, kind, id, corners.

    Kind is the level, with a bit for the second input and one for rows carried along in several parts.
    An Arrow step: a search in a sorted table of cuts, and cells enumerated for the few coarse rows.
    """
    bits = parts.bits
    schema = pa.schema([("part", pa.int32()), ("s", pa.int64()), ("kind", pa.int32()), ("id", pa.int64()), *[(c, pa.int32()) for c in CORNERS]])

    def run(batches):
        for b in batches:
            ids, level, key = (b.column(k).to_numpy() for k in range(3))
            corners = tuple(b.column(k).to_numpy() for k in range(3, 7))
            span = np.int64(1) << 2 * (bits - level.astype(np.int64))
            low = key & -span
            first, last = parts.of(low), parts.of(low + span - 1)
            one = first == last
            kind = level.astype(np.int32) + np.int32(64 if right else 0)

            def rows(at, part, more):  # noqa: B023
                return pa.record_batch([pa.array(x) for x in (part.astype(np.int32), low[at], kind[at] + np.int32(more), ids[at], *(c[at] for c in corners))], schema=schema)  # noqa: B023

            if one.any():
                yield rows(one, first[one], 0)
            many = np.flatnonzero(~one)
            for row, part in parts.touched(tuple(c[many] for c in corners), level[many], low[many], (low + span - 1)[many]):
                yield rows(many[row], part, 128)

    slim = keyed.select(F.col("id").cast("long"), "level", "key", *[F.col(c).cast("int") for c in CORNERS])
    return slim.mapInArrow(run, "part int, s long, kind int, id long, xl int, yl int, xh int, yh int")


class OpenRows:
    """Rows of one input whose key ranges have not ended: the stack of the merge, as arrays."""

    def __init__(self):
        self.rows: tuple[np.ndarray, ...] | None = None

    def expire(self, key: int) -> None:
        if self.rows is not None:
            stay = self.rows[1] > key
            if not stay.all():
                self.rows = tuple(c[stay] for c in self.rows)

    def push(self, rows: tuple[np.ndarray, ...], key: int) -> None:
        stay = rows[1] > key
        new = tuple(c[stay] for c in rows)
        self.rows = new if self.rows is None else tuple(map(np.concatenate, zip(self.rows, new, strict=True)))

    def __len__(self) -> int:
        return 0 if self.rows is None else len(self.rows[0])


def merge_stream(batches, bits: int, curve: str, starts: np.ndarray, block: int = BLOCK, contained: str | None = None):
    """(part, rows, open rows, [(a ids, b ids)], tests) for each block of the sorted stream."""
    open_a, open_b, here = OpenRows(), OpenRows(), None
    if contained == "b":
        join = lambda x, y: ((i, j, n) for j, i, n in contained_pairs(y, x))
    else:
        join = contained_pairs if contained else sweep_pairs

    def pairs(x, y, part):
        """x, y: (id, end, carried, corners...) of the two inputs."""
        if x is None or y is None or not len(x[0]) or not len(y[0]):
            return
        for i, j, tests in join(x[3:], y[3:]):
            twice = x[2][i] & y[2][j]
            if twice.any():
                k = np.flatnonzero(twice)
                rx, ry = np.maximum(x[3][i[k]], y[3][j[k]]), np.maximum(x[4][i[k]], y[4][j[k]])
                owner = np.searchsorted(starts, curve_numpy(rx.astype(np.int64), ry.astype(np.int64), bits, curve), side="right") - 1
                keep = np.ones(len(i), bool)
                keep[k[owner != part]] = False
                i, j = i[keep], j[keep]
            yield x[0][i], y[0][j], tests

    for b in batches:
        part, s, kind = (b.column(k).to_numpy() for k in range(3))
        rest = [b.column(k).to_numpy() for k in range(3, 8)]
        cuts = np.append(np.flatnonzero(np.append(True, part[1:] != part[:-1])), len(part)) if len(part) else []
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            if part[lo] != here:
                open_a, open_b, here = OpenRows(), OpenRows(), int(part[lo])
            for at in range(int(lo), int(hi), block):
                cut = slice(at, min(int(hi), at + block))
                level = (kind[cut] & 63).astype(np.int64)
                end, right, carried = s[cut] + (np.int64(1) << 2 * (bits - level)), (kind[cut] & 64) > 0, kind[cut] >= 128
                columns = (rest[0][cut], end, carried, *(c[cut] for c in rest[1:]))
                new_a, new_b = tuple(c[~right] for c in columns), tuple(c[right] for c in columns)
                open_a.expire(int(s[at])), open_b.expire(int(s[at]))
                met, tests = [], 0
                for x, y in ((open_a.rows, new_b), (new_a, open_b.rows), (new_a, new_b)):
                    for ia, ib, n in pairs(x, y, here):
                        met.append((ia, ib))
                        tests += n
                yield here, len(end), len(open_a) + len(open_b) + len(end), met, tests
                last = int(s[cut][-1])
                open_a.push(new_a, last), open_b.push(new_b, last)


def _sorted_parts(a: DataFrame, b: DataFrame, parts: Parts) -> DataFrame:
    both = routed(a, parts, False).unionByName(routed(b, parts, True))
    dealt = both.repartitionById(len(parts.starts), F.col("part"))
    return dealt.sortWithinPartitions("part", "s", F.col("kind").bitwiseAND(F.lit(63)))


def sorted_rows(a: DataFrame, b: DataFrame, bits: int = 20, curve: str = "zorder", part_rows: int = PART_ROWS) -> DataFrame:
    """Both inputs as the merge reads them: by part, then along the curve, coarser levels first."""
    a, b = with_key(a, bits, curve), with_key(b, bits, curve)
    return _sorted_parts(a, b, plan_parts(a, b, bits, curve, part_rows))


def merge_join(a: DataFrame, b: DataFrame, bits: int = 20, curve: str = "zorder", part_rows: int = PART_ROWS, block: int = BLOCK, contained: str | None = None) -> DataFrame:
    """(a_id, b_id) of overlapping boxes by one synchronised pass over the sorted levels.

    ``contained``: only pairs in which this side's box (a or b) lies within the other's.
    """
    a, b = with_key(a, bits, curve), with_key(b, bits, curve)
    parts = plan_parts(a, b, bits, curve, part_rows)
    starts = np.array(parts.starts, np.int64)

    def run(batches):
        for _, _, _, met, _ in merge_stream(batches, bits, curve, starts, block, contained):
            for ia, ib in met:
                if len(ia):
                    yield pa.record_batch([pa.array(ia), pa.array(ib)], schema=_PAIRS)

    return _sorted_parts(a, b, parts).mapInArrow(run, "a_id long, b_id long")


def merge_profile(a: DataFrame, b: DataFrame, bits: int = 20, curve: str = "zorder", part_rows: int = PART_ROWS, block: int = BLOCK) -> DataFrame:
    """(part, rows, active_rows_peak, candidates, pairs) of each part: what the pass holds open at most."""
    a, b = with_key(a, bits, curve), with_key(b, bits, curve)
    parts = plan_parts(a, b, bits, curve, part_rows)
    starts = np.array(parts.starts, np.int64)
    schema = pa.schema([("part", pa.int32()), *[(n, pa.int64()) for n in ("rows", "active_rows_peak", "candidates", "pairs")]])

    def run(batches):
        for part, rows, held, met, tests in merge_stream(batches, bits, curve, starts, block):
            yield pa.record_batch([pa.array([x], f.type) for x, f in zip((part, rows, held, tests, sum(len(i) for i, _ in met)), schema, strict=True)], schema=schema)

    found = _sorted_parts(a, b, parts).mapInArrow(run, "part int, rows long, active_rows_peak long, candidates long, pairs long")
    return found.groupBy("part").agg(F.sum("rows").alias("rows"), F.max("active_rows_peak").alias("active_rows_peak"), F.sum("candidates").alias("candidates"), F.sum("pairs").alias("pairs"))
