"""Occupancy bitmaps: cells of one level that the first input touches, to filter the second."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from gridloom.functions.grid import CORNERS, zorder_key
from gridloom.operators.describe import with_level

#: Level up to which a bitmap's cells may be broadcast as rows (4^9 of them, some 20 MB of hash table).
BROADCAST_LEVEL = 9


def bitmap_bits(level: int) -> int:
    return 4**level


def bitmap_pages(level: int, page_bits_log2: int = 12) -> int:
    """Pages of 2^p bits for a bitmap of a level: 2^(2 level - p), one at least."""
    return max(1, 2 ** max(0, 2 * level - page_bits_log2))


def covering(df: DataFrame, level: int, mode: str, bits: int) -> DataFrame:
    """Adds a row for each cell (cx, cy) at ``level`` that stands for the box.

    Boxes at this level or finer stand in their one ancestor cell. Coarser boxes stand in the cells
    they touch (exact), or in all cells below their own (expand: cheaper bits, less precise).
    """
    df, down = with_level(df, bits), bits - level
    if mode == "exact":
        lo = lambda c: F.shiftright(F.col(c), down)
        first, last = lo, lo
    elif mode == "expand":
        span = F.greatest(F.lit(level) - F.col("level"), F.lit(0)).cast("int")
        base = lambda c: F.call_function("shiftright", F.shiftright(F.col(c), down), span)
        first = lambda c: F.call_function("shiftleft", base(c), span)
        last = lambda c: first(c) + F.call_function("shiftleft", F.lit(1).cast("long"), span) - 1
    else:
        raise ValueError(f"unknown mode {mode!r}")
    return df.withColumn("cx", F.explode(F.sequence(first("xl"), last("xh" if mode == "exact" else "xl")))).withColumn("cy", F.explode(F.sequence(first("yl"), last("yh" if mode == "exact" else "yl"))))


def occupancy(df: DataFrame, level: int, mode: str = "exact", bits: int = 20) -> DataFrame:
    """(cx, cy) of the occupied cells; at most 4^level rows whatever the input's size."""
    return covering(df, level, mode, bits).select("cx", "cy").distinct()


def bitmap_filter(b: DataFrame, cells: DataFrame, level: int, mode: str = "exact", bits: int = 20) -> DataFrame:
    """Rows of ``b`` that stand in an occupied cell: a semi join, broadcast where 4^level is small."""
    marked = F.broadcast(cells) if level <= BROADCAST_LEVEL else cells
    own = with_level(b, bits)
    one = (F.shiftright("xl", bits - level) == F.shiftright("xh", bits - level)) & (F.shiftright("yl", bits - level) == F.shiftright("yh", bits - level))
    single = own.where(one).withColumns({"cx": F.shiftright("xl", bits - level), "cy": F.shiftright("yl", bits - level)}) if mode == "exact" else covering(own.where(F.col("level") >= level), level, mode, bits)
    rest = own.where(~one) if mode == "exact" else own.where(F.col("level") < level)
    kept = single.join(marked, ["cx", "cy"], "left_semi").select(own.columns)
    # a box over several cells may be met in each: its row comes back once
    many = covering(rest, level, mode, bits).join(marked, ["cx", "cy"], "left_semi").select(own.columns).dropDuplicates(["id"])
    return kept.unionByName(many).select(b.columns)


def occupancy_packed(cells: DataFrame) -> DataFrame:
    """(bucket, bits): the bitmap in binary chunks, by z-order cell number."""
    number = zorder_key(F.col("cx"), F.col("cy"))
    # bucket functions count from one
    shifted = number + 1
    return cells.select(F.bitmap_bucket_number(shifted).alias("bucket"), F.bitmap_bit_position(shifted).alias("bit")).groupBy("bucket").agg(F.bitmap_construct_agg("bit").alias("bits"))


def merge_packed(packed: DataFrame) -> DataFrame:
    """The union of bitmaps that were built apart (batches of a stream, parts of a store)."""
    return packed.groupBy("bucket").agg(F.bitmap_or_agg("bits").alias("bits"))


def packed_count(packed: DataFrame) -> DataFrame:
    return packed.select(F.sum(F.bitmap_count("bits")).alias("cells"))


def bitmap_tradeoff(a: DataFrame, b: DataFrame, levels: list[int], mode: str = "exact", bits: int = 20) -> DataFrame:
    """(level, bits, kept): how precision grows with the size of the bitmap."""
    out = None
    for level in levels:
        kept = bitmap_filter(b, occupancy(a, level, mode, bits), level, mode, bits).agg(F.count(F.lit(1)).alias("kept"))
        row = kept.select(F.lit(level).alias("level"), F.lit(bitmap_bits(level)).cast("long").alias("bits"), "kept")
        out = row if out is None else out.unionByName(row)
    return out


def unpacked(packed: DataFrame, level: int) -> DataFrame:
    """(cx, cy) of the set bits of a packed bitmap; the inverse of ``occupancy_packed``."""
    byte = packed.select("bucket", "bits", F.explode(F.sequence(F.lit(0), F.length("bits") - 1)).alias("byte"))
    byte = byte.select("bucket", "byte", F.conv(F.hex(F.expr("substring(bits, byte + 1, 1)")), 16, 10).cast("int").alias("v")).where("v > 0")
    bit = byte.select("bucket", "byte", "v", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("k")).where("shiftright(v, k) & 1 = 1")
    z = F.expr("(bucket - 1) * 32768L + byte * 8 + k")
    axis = lambda at: sum((F.shiftleft(F.shiftright("z", 2 * i + at).bitwiseAND(F.lit(1)), i) for i in range(1, max(level, 1))), F.shiftright("z", at).bitwiseAND(F.lit(1)))
    return bit.select(z.alias("z")).select(axis(1).cast("long").alias("cx"), axis(0).cast("long").alias("cy"))


def bitmap_quality(a: DataFrame, b: DataFrame, levels: list[int], bits: int = 20) -> DataFrame:
    """(level, bits, kept, kept_frac, false_keep): rows kept, their share, and those kept without a partner."""
    from gridloom.operators.level_join import semi_join

    total = b.agg(F.count(F.lit(1)).alias("total"))
    needed = semi_join(b.select("id", *CORNERS), a.select("id", *CORNERS)).agg(F.count(F.lit(1)).alias("needed"))
    rows = bitmap_tradeoff(a, b, levels, bits=bits).crossJoin(F.broadcast(total)).crossJoin(F.broadcast(needed))  # one-row sides
    return rows.select("level", "bits", "kept", F.round(F.col("kept") / F.col("total"), 9).alias("kept_frac"), (F.col("kept") - F.col("needed")).alias("false_keep"))
