"""Exact nested-loop answers: all rows against all, the measure of all methods for small inputs, and all
rows against all that are near enough."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from gridloom.operators.predicates import Overlap, growth


def brute_join(a: DataFrame, b: DataFrame, predicate: Overlap | None = None, exact: bool = False) -> DataFrame:
    predicate = predicate or Overlap()
    test = predicate.exact("a", "b") if exact else predicate.boxes("a", "b")
    return a.alias("a").join(b.alias("b"), test).select(F.col("a.id").alias("a_id"), F.col("b.id").alias("b_id"))


def near_join(a: DataFrame, b: DataFrame, predicate: Overlap | None = None) -> DataFrame:
    """The same pairs as ``brute_join``: every row is tested against all that begin in its cell or next to it.

    A cell is wider than the widest box of both inputs, so no two boxes that begin further apart can meet.
    Every row of ``a`` has one cell, so no pair comes twice.
    """
    predicate = predicate or Overlap()
    widest = F.max(F.greatest(F.col("xh") - F.col("xl"), F.col("yh") - F.col("yl")))
    side = max(df.agg(widest.alias("w")).first()["w"] or 0 for df in (a, b)) + growth(predicate) + 1
    cell = lambda c: F.floor(F.col(c) / side)
    around = F.array(*[F.lit(d) for d in (-1, 0, 1)])
    x = a.withColumn("cx", cell("xl")).withColumn("cy", cell("yl"))
    y = b.withColumn("dx", F.explode(around)).withColumn("dy", F.explode(around)).withColumn("cx", cell("xl") + F.col("dx")).withColumn("cy", cell("yl") + F.col("dy")).drop("dx", "dy")
    met = (F.col("a.cx") == F.col("b.cx")) & (F.col("a.cy") == F.col("b.cy")) & predicate.boxes("a", "b")
    return x.hint("merge").alias("a").join(y.hint("merge").alias("b"), met).select(F.col("a.id").alias("a_id"), F.col("b.id").alias("b_id"))
