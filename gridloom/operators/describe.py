"""Descriptors: grid boxes with level and curve key; level relations on storage."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Observation, SparkSession, functions as F

from gridloom.functions.grid import CORNERS, curve_key, level_expr


def describe(boxes: DataFrame, bits: int = 20, curve: str = "hilbert", reuse_key: bool = False, fast: bool = False) -> DataFrame:
    """Adds level and key to grid boxes: one narrow projection, every row read once and none copied.

    With ``reuse_key`` descriptors that already carry both pass through unchanged.
    """
    if reuse_key and {"level", "key"} <= set(boxes.columns):
        return boxes
    return boxes.withColumns({"level": level_expr(bits), "key": curve_key(bits, curve, fast)})


def with_level(boxes: DataFrame, bits: int = 20) -> DataFrame:
    """Only the level: all that equi-joins on cells need."""
    return boxes if "level" in boxes.columns else boxes.withColumn("level", level_expr(bits))


def transform_boxes(boxes: DataFrame, change: Callable[[DataFrame], DataFrame], bits: int = 20, curve: str = "hilbert") -> DataFrame:
    """A derived set (shifted, scaled, intersected): new boxes get new levels and keys."""
    return describe(change(boxes.select("id", *CORNERS)), bits, curve)


def shift_boxes(boxes: DataFrame, last: int) -> DataFrame:
    """The centre of each box becomes the lower-left corner of a box of the same size."""
    cx, cy = F.shiftright(F.col("xl") + F.col("xh"), 1), F.shiftright(F.col("yl") + F.col("yh"), 1)
    return boxes.select("id", cx.alias("xl"), cy.alias("yl"), F.least(cx + F.col("xh") - F.col("xl"), F.lit(last)).alias("xh"), F.least(cy + F.col("yh") - F.col("yl"), F.lit(last)).alias("yh"))


def scale_boxes(boxes: DataFrame, factor: float, last: int) -> DataFrame:
    """Boxes whose sides are ``factor`` times as long around the same lower-left corner, within the grid."""
    side = lambda lo, hi: F.least(F.col(lo) + F.floor((F.col(hi) - F.col(lo)) * F.lit(float(factor))), F.lit(last)).cast("long")
    return boxes.select("id", "xl", "yl", side("xl", "xh").alias("xh"), side("yl", "yh").alias("yh"))


def ancestor_cells(boxes: DataFrame, bits: int = 20, top: int = 0) -> DataFrame:
    """(id, level, cx, cy): the cell of each box at its level and at every coarser one down to ``top``."""
    rows = with_level(boxes, bits).where(F.col("level") >= top).withColumn("at", F.explode(F.sequence(F.lit(top), F.col("level"))))
    up = (F.lit(bits) - F.col("at")).cast("int")
    return rows.select("id", F.col("at").alias("level"), F.call_function("shiftright", F.col("xl"), up).alias("cx"), F.call_function("shiftright", F.col("yl"), up).alias("cy"))


def mbr_agg(boxes: DataFrame, *by: str) -> DataFrame:
    """The bounding box of each group (of all rows without groups); partial aggregates only."""
    return boxes.groupBy(*by).agg(F.min("xl").alias("xl"), F.min("yl").alias("yl"), F.max("xh").alias("xh"), F.max("yh").alias("yh"))


def expand_boxes(boxes: DataFrame, by: int, last: int) -> DataFrame:
    """Boxes grown by a distance on all sides, within the grid."""
    return boxes.withColumns({
        "xl": F.greatest(F.col("xl") - by, F.lit(0)), "yl": F.greatest(F.col("yl") - by, F.lit(0)),
        "xh": F.least(F.col("xh") + by, F.lit(last)), "yh": F.least(F.col("yh") + by, F.lit(last)),
    })


def level_histogram(described: DataFrame) -> DataFrame:
    """(level, n, share): sizes of the level relations."""
    n = described.groupBy("level").agg(F.count(F.lit(1)).alias("n"))
    total = described.agg(F.count(F.lit(1)).alias("total"))
    return n.crossJoin(F.broadcast(total)).select("level", "n", (F.col("n") / F.col("total")).alias("share"))


def coverage(boxes: DataFrame) -> DataFrame:
    """Total area of the entities over the area of the data set's bounding box."""
    d = lambda c: F.col(c).cast("double")
    return boxes.agg(
        F.sum((d("xh") - d("xl")) * (d("yh") - d("yl"))).alias("area"),
        ((F.max("xh") - F.min("xl")).cast("double") * (F.max("yh") - F.min("yl")).cast("double")).alias("space"),
    ).select((F.col("area") / F.col("space")).alias("coverage"))


def sort_levels(described: DataFrame, partitions: int | None = None) -> DataFrame:
    """Every level sorted by key: range partitions of (level, key), sorted within; spills natively."""
    dealt = described.repartitionByRange(partitions, "level", "key") if partitions else described.repartitionByRange("level", "key")
    return dealt.sortWithinPartitions("level", "key", "id")


def write_level_store(described: DataFrame, path: str, mode: str = "overwrite", bitmap_level: int | None = None, bits: int = 20) -> None:
    """Level relations as Parquet folders, each sorted by key: readers prune levels and key ranges.

    With ``bitmap_level`` a packed occupancy bitmap is kept beside the store (static: built once, merged on append).
    """
    sort_levels(described).write.mode(mode).partitionBy("level").parquet(path)
    if bitmap_level is not None:
        from gridloom.operators.bitmap import occupancy, occupancy_packed

        occupancy_packed(occupancy(described, bitmap_level, bits=bits)).write.mode(mode).parquet(f"{path.rstrip('/')}.bitmap{bitmap_level}")


def append_level_store(described: DataFrame, path: str, bitmap_level: int | None = None, bits: int = 20) -> None:
    """Entities added later, with keys made when they are inserted."""
    write_level_store(described, path, "append", bitmap_level, bits)


def read_store_bitmap(spark: SparkSession, path: str, level: int) -> DataFrame:
    """(cx, cy) of the store's occupied cells, from its packed bitmap alone."""
    from gridloom.operators.bitmap import merge_packed, unpacked

    return unpacked(merge_packed(spark.read.parquet(f"{path.rstrip('/')}.bitmap{level}")), level)


def read_level_store(spark: SparkSession, path: str, levels: list[int] | None = None, key_range: tuple[int, int] | None = None) -> DataFrame:
    df = spark.read.parquet(path)
    if levels is not None:
        df = df.where(F.col("level").isin(levels))
    if key_range is not None:
        df = df.where(F.col("key").between(*key_range))
    return df


def window_query(boxes: DataFrame, xl: int, yl: int, xh: int, yh: int) -> DataFrame:
    """Range selection: comparisons that reach the Parquet scan."""
    return boxes.where((F.col("xl") <= xh) & (F.col("xh") >= xl) & (F.col("yl") <= yh) & (F.col("yh") >= yl))


def observed(df: DataFrame, name: str) -> tuple[DataFrame, Observation]:
    """The frame with a row count observed while it runs: replication without a second pass."""
    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows")), seen
