"""Streams of boxes: descriptors appended to a level store, joins with a static set, counts by cell."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.streaming import StreamingQuery

from gridloom.functions.grid import CORNERS
from gridloom.operators.bitmap import merge_packed, occupancy, occupancy_packed
from gridloom.operators.describe import describe
from gridloom.operators.level_join import level_join

BOX_SCHEMA = "id long, xl long, yl long, xh long, yh long, ts timestamp"


def read_boxes(spark: SparkSession, folder: str, schema: str = BOX_SCHEMA, files_per_trigger: int | None = None) -> DataFrame:
    reader = spark.readStream.schema(schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(folder)


def append_descriptors(stream: DataFrame, store: str, checkpoint: str, bits: int = 20, curve: str = "zorder") -> StreamingQuery:
    """Levels and keys are made as entities arrive; stateless, exactly once through the file sink."""
    return describe(stream, bits, curve).writeStream.format("parquet").partitionBy("level").option("path", store).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def join_static(stream: DataFrame, static: DataFrame, sink: str, checkpoint: str, bits: int = 20, **options) -> StreamingQuery:
    """Pairs of arriving boxes with a static set; every micro-batch is an ordinary level join."""

    def each(batch: DataFrame, number: int) -> None:
        pairs = level_join(batch.select("id", *CORNERS), static, bits=bits, **options)
        pairs.write.mode("overwrite").parquet(f"{sink}/batch={number}")  # a replayed batch replaces itself

    return stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def counts_by_cell(stream: DataFrame, level: int, window: str = "1 hour", slide: str | None = None, late: str = "10 minutes", bits: int = 20) -> DataFrame:
    """Arrivals by cell and time window, with a watermark for late rows."""
    down = bits - level
    spans = F.window("ts", window, slide) if slide else F.window("ts", window)
    return stream.withWatermark("ts", late).groupBy(spans, F.shiftright("xl", down).alias("cx"), F.shiftright("yl", down).alias("cy")).agg(F.count(F.lit(1)).alias("n"))


def maintain_bitmap(stream: DataFrame, level: int, folder: str, checkpoint: str, bits: int = 20) -> StreamingQuery:
    """An occupancy bitmap kept as packed parts, one for each micro-batch; ``read_bitmap`` merges them."""

    def each(batch: DataFrame, number: int) -> None:
        occupancy_packed(occupancy(batch, level, bits=bits)).write.mode("overwrite").parquet(f"{folder}/batch={number}")

    return stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def read_bitmap(spark: SparkSession, folder: str) -> DataFrame:
    return merge_packed(spark.read.parquet(folder))
