"""Sources and sinks of boxes: points, segments, polylines and tables of other formats."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from gridloom.functions.grid import CORNERS


def box_from_points(df: DataFrame, x: str, y: str) -> DataFrame:
    """Points as boxes without extent."""
    return df.withColumns({"xl": F.col(x), "yl": F.col(y), "xh": F.col(x), "yh": F.col(y)})


def box_from_segment(df: DataFrame, x1: str = "x1", y1: str = "y1", x2: str = "x2", y2: str = "y2") -> DataFrame:
    return df.withColumns({"xl": F.least(x1, x2), "yl": F.least(y1, y2), "xh": F.greatest(x1, x2), "yh": F.greatest(y1, y2)})


def box_from_polyline(df: DataFrame, points: str = "geom") -> DataFrame:
    """Boxes of arrays of (x, y)."""
    x, y = (F.transform(F.col(points), lambda p, k=k: p[k]) for k in ("x", "y"))
    return df.withColumns({"xl": F.array_min(x), "yl": F.array_min(y), "xh": F.array_max(x), "yh": F.array_max(y)})


def box_from_interval(df: DataFrame, start: str, end: str) -> DataFrame:
    """Intervals on one axis: boxes of no height, for interval joins."""
    return df.withColumns({"xl": F.col(start), "xh": F.col(end), "yl": F.lit(0).cast("long"), "yh": F.lit(0).cast("long")})


def flatten_box(df: DataFrame, box: str = "box") -> DataFrame:
    """A struct of corners as four columns, which keep Parquet statistics and generated code."""
    return df.withColumns({c: F.col(f"{box}.{c}") for c in CORNERS}).drop(box)


def axis_of(column: str, kind: str) -> Column:
    """Timestamps (microseconds), dates (days) and decimals as numbers of an axis."""
    if kind == "timestamp":
        return F.unix_micros(F.col(column).cast("timestamp"))
    if kind == "date":
        return F.unix_date(F.col(column).cast("date")).cast("long")
    return F.col(column).cast("double")


def read_boxes(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = "id long, xl double, yl double, xh double, yh double") -> DataFrame:
    """Boxes from Parquet, ORC, CSV or JSON; only the five columns are read."""
    reader = spark.read.format(fmt)
    if fmt in ("csv", "json"):
        reader = reader.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", True)
    return reader.load(path).select("id", *CORNERS)


def write_pairs(pairs: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite") -> None:
    pairs.write.format(fmt).mode(mode).save(path)


def write_bucketed(boxes: DataFrame, table: str, buckets: int, by: str = "id") -> None:
    """A bucketed table: later joins on the bucket column need no exchange."""
    boxes.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(table)
