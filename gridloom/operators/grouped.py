"""Joins within groups of equal keys as a pass over one sorted stream.

Both inputs go through one exchange by the keys and are sorted in their partitions; an Arrow kernel reads
the stream and hands pairs on in blocks, so neither a group's rows nor its pairs are held together. The plane
sweep holds the rows that may still meet others and one block; the R-tree holds the first input of one group.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from gridloom.functions.grid import CORNERS
from gridloom.operators.kernels import PackedTree, strip_pairs
from gridloom.operators.predicates import Overlap

PAIRS = "a_id long, b_id long"
PAIR_SCHEMA = pa.schema([("a_id", pa.int64()), ("b_id", pa.int64())])
#: Rows of the stream that are joined at once.
BLOCK = 1 << 15

Rows = tuple[np.ndarray, ...]  # id, carried, corners


#: Cells a row may touch on average in ``cell_pairs``.
CELLS_A_ROW = 8


def cell_pairs(a: DataFrame, b: DataFrame, keys: list[str], bits: int = 20) -> DataFrame:
    """Overlapping rows of each group, as columns of ``a`` and ``b``: an equi-join on the keys and a grid's cells.

    The grid is the finest in which the boxes touch CELLS_A_ROW cells on average; a pair counts in the cell
    where the common box begins, so a group's rows are not all tested against each other.
    """
    cells = lambda down: F.avg((F.shiftright("xh", down) - F.shiftright("xl", down) + 1) * (F.shiftright("yh", down) - F.shiftright("yl", down) + 1))
    downs = range(max(0, bits - 15), bits + 1)
    counts = [df.agg(*[cells(k).alias(f"c{k}") for k in downs]).first() for df in (a, b)]
    down = next((k for k in downs if all((c[f"c{k}"] or 0) <= CELLS_A_ROW for c in counts)), bits)
    side = lambda c: F.shiftright(F.col(c), down)
    gridded = lambda df: df.withColumn("cx", F.explode(F.sequence(side("xl"), side("xh")))).withColumn("cy", F.explode(F.sequence(side("yl"), side("yh"))))
    x, y = gridded(a).alias("a"), gridded(b).alias("b")
    same = Overlap().boxes("a", "b")
    for k in (*keys, "cx", "cy"):
        same &= F.col(f"a.{k}") == F.col(f"b.{k}")
    begins = lambda c: F.shiftright(F.greatest(f"a.{c}l", f"b.{c}l"), down)
    return x.join(y, same & (begins("x") == F.col("a.cx")) & (begins("y") == F.col("a.cy")))


def _stream(a: DataFrame, b: DataFrame, keys: list[str], order: list[str]) -> DataFrame:
    """Keys, side, carried, id, corners of both inputs, dealt by the keys and sorted in that order."""

    def slim(df: DataFrame, side: int) -> DataFrame:
        carried = F.col("carried") if "carried" in df.columns else F.lit(False)
        return df.select(*[F.col(k).cast("long").alias(k) for k in keys], F.lit(side == 1).alias("side"), carried.alias("carried"), F.col("id").cast("long").alias("id"), *[F.col(c).cast("int").alias(c) for c in CORNERS])

    return slim(a, 0).unionByName(slim(b, 1)).repartition(*keys).sortWithinPartitions(*keys, *order)


def _runs(batches, keys: int, by_side: bool):
    """(keys, side, rows) of the stream's runs with equal keys (and side), in pieces of a batch."""
    for batch in batches:
        if not batch.num_rows:
            continue
        columns = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
        side, rows = columns[keys], tuple(columns[keys + 1 :])
        rows = (rows[1], rows[0], *rows[2:])
        new = np.zeros(batch.num_rows, bool)
        new[0] = True
        for c in columns[: keys + by_side]:
            new[1:] |= c[1:] != c[:-1]
        cut = np.append(np.flatnonzero(new), batch.num_rows)
        for lo, hi in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
            yield tuple(int(c[lo]) for c in columns[:keys]), side[lo:hi], tuple(c[lo:hi] for c in rows)


def _joined(parts: list[Rows]) -> Rows:
    return parts[0] if len(parts) == 1 else tuple(np.concatenate(c) for c in zip(*parts, strict=True))


def _pairs(i: np.ndarray, j: np.ndarray) -> pa.RecordBatch:
    return pa.record_batch([pa.array(i), pa.array(j)], schema=PAIR_SCHEMA)


def sweep_join(a: DataFrame, b: DataFrame, keys: list[str], owner: Callable | None = None) -> DataFrame:
    """(a_id, b_id) of the boxes that overlap in each group, by a plane sweep along x.

    ``owner``: of rows that are ``carried`` in several groups, a pair counts where this function puts the
    lower-left corner of the common box (x and y to the first key); no pair then comes twice.
    """
    n_keys = len(keys)

    def met(x: Rows, y: Rows, key: tuple[int, ...]):
        if not len(x[0]) or not len(y[0]):
            return
        for i, j, _ in strip_pairs(x[2:], y[2:]):
            if owner is not None:
                twice = np.flatnonzero(x[1][i] & y[1][j])
                if len(twice):
                    rx, ry = (np.maximum(x[c][i[twice]], y[c][j[twice]]).astype(np.int64) for c in (2, 3))
                    keep = np.ones(len(i), bool)
                    keep[twice] = owner(rx, ry) == key[0]
                    i, j = i[keep], j[keep]
            if len(i):
                yield _pairs(x[0][i], y[0][j])

    def run(batches):
        here, held, waiting, size = None, None, [], 0

        def block():
            """Pairs of the waiting rows with each other and with the rows held; then these are held as well."""
            nonlocal held, waiting, size
            side, rows = np.concatenate([s for s, _ in waiting]), _joined([r for _, r in waiting])
            waiting, size = [], 0
            new = tuple(c[~side] for c in rows), tuple(c[side] for c in rows)
            if held is None:
                held = tuple(tuple(c[:0] for c in rows) for _ in range(2))
            begin = rows[2][0]  # nothing to come begins before
            held = tuple(tuple(c[r[4] >= begin] for c in r) for r in held)
            yield from met(held[0], new[1], here)
            yield from met(new[0], held[1], here)
            yield from met(*new, here)
            last = rows[2][-1]
            held = tuple(_joined([r, tuple(c[n[4] >= last] for c in n)]) for r, n in zip(held, new, strict=True))

        for key, side, rows in _runs(batches, n_keys, False):
            if key != here:
                if waiting:
                    yield from block()
                here, held = key, None
            waiting.append((side, rows))
            size += len(side)
            if size >= BLOCK:
                yield from block()
        if waiting:
            yield from block()

    return _stream(a, b, keys, ["xl"]).mapInArrow(run, PAIRS)


def rtree_join(a: DataFrame, b: DataFrame, keys: list[str]) -> DataFrame:
    """(a_id, b_id): in each group a packed R-tree on the first input, probed with the second block by block."""
    n_keys = len(keys)

    def run(batches):
        here, left, tree, right, size = None, [], None, [], 0

        def probe():
            nonlocal tree, left, right, size
            if left and tree is None:
                rows = _joined(left)
                left = [rows]
                tree = PackedTree(rows[2:])
            y = _joined(right)
            right, size = [], 0
            if tree is not None:
                for i, j, _ in tree.probe(y[2:]):
                    if len(i):
                        yield _pairs(left[0][0][i], y[0][j])

        for key, side, rows in _runs(batches, n_keys, True):
            if key != here:
                if right:
                    yield from probe()
                here, left, tree = key, [], None
            if side[0]:
                right.append(rows)
                size += len(side)
                if size >= BLOCK:
                    yield from probe()
            else:
                left.append(rows)
        if right:
            yield from probe()

    return _stream(a, b, keys, ["side"]).mapInArrow(run, PAIRS)
