"""Grid arithmetic as Column expressions: quantisation, levels, curve keys, cells.

Coordinates are integers of K bits. The level of a box is the number of leading bits on which its
corners agree in both axes; its cell is the common prefix. Levels, z-order keys, prefixes and box
tests are plain bit operations inside generated code. The Hilbert key folds a four-state automaton
over the bits; an Arrow function with a lookup table does the same for eight levels at a time.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

CORNERS = ("xl", "yl", "xh", "yh")


@dataclass(frozen=True)
class Universe:
    """A data space with ``bits`` bits per axis (31 at most, so that a key fits a BIGINT)."""

    xmin: float = 0.0
    ymin: float = 0.0
    xmax: float = float(1 << 20)
    ymax: float = float(1 << 20)
    bits: int = 20

    def __post_init__(self):
        if not 1 <= self.bits <= 31 or not (self.xmax > self.xmin and self.ymax > self.ymin):
            raise ValueError("a universe needs 1 to 31 bits and a positive extent")

    @property
    def last(self) -> int:
        return (1 << self.bits) - 1

    @staticmethod
    def of(df: DataFrame, bits: int = 20) -> Universe:
        """The smallest universe around a data set: one aggregate."""
        r = df.agg(F.min("xl"), F.min("yl"), F.max("xh"), F.max("yh")).first()
        if r[0] is None:
            return Universe(bits=bits)
        return Universe(float(r[0]), float(r[1]), float(max(r[2], r[0] + 1e-9)), float(max(r[3], r[1] + 1e-9)), bits)


def quantize(df: DataFrame, u: Universe) -> DataFrame:
    """Boxes of doubles to grid boxes. Monotone (floor, then clamp), so overlap is never lost.

    Inverted corners are swapped, coordinates outside are clamped, rows with null or NaN corners go.
    """
    def axis(c: str, lo: float, hi: float) -> Column:
        q = F.floor((F.col(c).cast("double") - F.lit(lo)) / F.lit(hi - lo) * F.lit(float(1 << u.bits)))
        return F.least(F.greatest(q.cast("long"), F.lit(0)), F.lit(u.last)).cast("long")

    whole = None
    for c in CORNERS:
        ok = F.col(c).isNotNull() & ~F.isnan(F.col(c).cast("double"))
        whole = ok if whole is None else whole & ok
    q = {"xl": axis("xl", u.xmin, u.xmax), "xh": axis("xh", u.xmin, u.xmax), "yl": axis("yl", u.ymin, u.ymax), "yh": axis("yh", u.ymin, u.ymax)}
    return df.where(whole).withColumns({
        "xl": F.least(q["xl"], q["xh"]), "xh": F.greatest(q["xl"], q["xh"]), "yl": F.least(q["yl"], q["yh"]), "yh": F.greatest(q["yl"], q["yh"]),
    })


def level_expr(bits: int, xl="xl", yl="yl", xh="xh", yh="yh") -> Column:
    """Leading bits on which both corner pairs agree (0..bits)."""
    differ = F.col(xl).bitwiseXOR(F.col(xh)).bitwiseOR(F.col(yl).bitwiseXOR(F.col(yh)))
    return (F.lit(bits) - F.when(differ == 0, 0).otherwise(F.length(F.bin(differ)))).cast("int")


def level_by_lines(bits: int) -> Column:
    """The other numbering: the coarsest filter with a line through the box (one more than by bits)."""
    return level_expr(bits) + 1


def centre() -> tuple[Column, Column]:
    return F.shiftright(F.col("xl") + F.col("xh"), 1), F.shiftright(F.col("yl") + F.col("yh"), 1)


# fixed values: masks that spread 32 bits to the even places of 64
_SPREAD = ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555))


def spread_bits(v: Column) -> Column:
    for shift, mask in _SPREAD:
        v = v.bitwiseOR(F.shiftleft(v, shift)).bitwiseAND(F.lit(mask))
    return v


def zorder_key(x: Column, y: Column) -> Column:
    """Interleaved bits, x above y."""
    return F.shiftleft(spread_bits(x.cast("long")), 1).bitwiseOR(spread_bits(y.cast("long")))


def gray_key(x: Column, y: Column) -> Column:
    """Rank of the interleaved code in the reflected Gray sequence (prefix exclusive-or)."""
    shifts = F.array(*[F.lit(n) for n in (1, 2, 4, 8, 16, 32)])
    return F.aggregate(shifts, zorder_key(x, y), lambda v, n: v.bitwiseXOR(F.call_function("shiftright", v, n)))


def hilbert_key(x: Column, y: Column, bits: int) -> Column:
    """Hilbert rank: the automaton's state (flip, swap) is folded from the top bit down."""
    start = F.struct(F.lit(0).cast("long").alias("f"), F.lit(0).cast("long").alias("s"), F.lit(0).cast("long").alias("d"))
    bit = lambda v, i: F.expr("1L").bitwiseAND(F.call_function("shiftright", v, i))

    def step(state: Column, i: Column) -> Column:
        a, b = bit(x.cast("long"), i).bitwiseXOR(state["f"]), bit(y.cast("long"), i).bitwiseXOR(state["f"])
        pair = F.array(F.struct(F.when(state["s"] == 1, b).otherwise(a).alias("p"), F.when(state["s"] == 1, a).otherwise(b).alias("q")))
        grown = F.transform(pair, lambda t: F.struct(
            state["f"].bitwiseXOR(t["p"].bitwiseAND(F.lit(1).cast("long") - t["q"])).alias("f"),
            state["s"].bitwiseXOR(F.lit(1).cast("long") - t["q"]).alias("s"),
            (state["d"] * 4 + (t["p"] * 3).bitwiseXOR(t["q"])).alias("d"),
        ))
        return grown[0]

    return F.aggregate(F.sequence(F.lit(bits - 1), F.lit(0), F.lit(-1)), start, step, lambda state: state["d"])


def _hilbert_numpy(x: np.ndarray, y: np.ndarray, bits: int) -> np.ndarray:
    """The same by a table over (state, two bits): the table-driven routine."""
    digit, following = np.zeros((4, 4), np.int64), np.zeros((4, 4), np.int64)
    for state in range(4):
        f, s = state >> 1, state & 1
        for a in (0, 1):
            for b in (0, 1):
                p, q = a ^ f, b ^ f
                if s:
                    p, q = q, p
                digit[state, 2 * a + b] = (3 * p) ^ q
                following[state, 2 * a + b] = (f ^ (p & (1 - q))) << 1 | s ^ (1 - q)
    state, out = np.zeros(len(x), np.int64), np.zeros(len(x), np.int64)
    for i in range(bits - 1, -1, -1):
        code = ((x >> i) & 1) << 1 | (y >> i) & 1
        out = out << 2 | digit[state, code]
        state = following[state, code]
    return out


def hilbert_key_arrow(bits: int):
    """A pandas function for the Hilbert key of two BIGINT columns."""

    @F.pandas_udf("long")
    def key(x: pd.Series, y: pd.Series) -> pd.Series:
        return pd.Series(_hilbert_numpy(x.to_numpy(np.int64), y.to_numpy(np.int64), bits))

    return key


def curve_key(bits: int, curve: str = "hilbert", fast: bool = False) -> Column:
    """Key of a box's centre on a recursive curve: hilbert, zorder or gray."""
    x, y = centre()
    if curve == "hilbert":
        return hilbert_key_arrow(bits)(x, y) if fast else hilbert_key(x, y, bits)
    if curve in ("zorder", "gray"):
        return zorder_key(x, y) if curve == "zorder" else gray_key(x, y)
    raise ValueError(f"unknown curve {curve!r}")


def curve_numpy(x: np.ndarray, y: np.ndarray, bits: int, curve: str) -> np.ndarray:
    """Keys of points of 2^bits columns and rows, on arrays for kernels."""
    if curve == "hilbert":
        return _hilbert_numpy(x, y, bits)
    v = np.zeros(len(x), np.int64)
    for i in range(bits):
        v |= ((x >> i) & 1) << (2 * i + 1) | ((y >> i) & 1) << (2 * i)
    if curve == "gray":
        for shift in (1, 2, 4, 8, 16, 32):
            v ^= v >> shift
    return v


def cell_at(key: Column, level: int, bits: int) -> Column:
    """Prefix of a key at a level: the number of its cell on the curve."""
    return F.shiftright(key, 2 * (bits - level))


def boxes_overlap(a: str = "a", b: str = "b") -> Column:
    """Closed boxes: touching counts."""
    return F.expr(f"{a}.xl <= {b}.xh AND {b}.xl <= {a}.xh AND {a}.yl <= {b}.yh AND {b}.yl <= {a}.yh")


def touched(level: Column | int, bits: int) -> tuple[Column, Column, Column, Column]:
    """First and last cell column and row at a level that the box touches."""
    down = F.lit(bits) - (level if isinstance(level, Column) else F.lit(level))
    return tuple(F.call_function("shiftright", F.col(c), down.cast("int")) for c in ("xl", "xh", "yl", "yh"))


def register_sql(spark: SparkSession, bits: int = 20) -> None:
    """SQL functions: level_of, hilbert_key, zorder_key and the table function covering_cells."""
    from pyspark.sql.functions import udtf

    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION level_of(a BIGINT, b BIGINT, c BIGINT, d BIGINT) RETURNS INT RETURN {bits} - CASE WHEN ((a ^ c) | (b ^ d)) = 0 THEN 0 ELSE length(bin((a ^ c) | (b ^ d))) END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION boxes_overlap(a BIGINT, b BIGINT, c BIGINT, d BIGINT, e BIGINT, f BIGINT, g BIGINT, h BIGINT) RETURNS BOOLEAN RETURN a <= g AND e <= c AND b <= h AND f <= d")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION cell_at(k BIGINT, l INT) RETURNS BIGINT RETURN shiftright(k, 2 * ({bits} - l))")
    spark.udf.register("hilbert_key", hilbert_key_arrow(bits))

    @udtf(returnType="cx: bigint, cy: bigint")
    class CoveringCells:
        def eval(self, xl: int, yl: int, xh: int, yh: int, level: int):
            down = bits - level
            for cx in range(xl >> down, (xh >> down) + 1):
                for cy in range(yl >> down, (yh >> down) + 1):
                    yield cx, cy

    spark.udtf.register("covering_cells", CoveringCells)
