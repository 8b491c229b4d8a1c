"""Second baseline: irregular partitions around sampled centres; only the second input is copied."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from gridloom.functions.grid import CORNERS
from gridloom.operators.grouped import cell_pairs, rtree_join
from gridloom.operators.predicates import Overlap, growth
from gridloom.operators.tile_join import partitions_for, tile_partitions

_HASH = (668265263, 374761393)
#: Partitions: their boxes go to every task.
MOST_PARTITIONS = 20_000


def seed_partitions(size_a: float, size_b: float, memory: float) -> int:
    """Four times the first baseline's number: this method uses many more partitions."""
    return 4 * tile_partitions(size_a, size_b, memory)


def seed_centres(a: DataFrame, partitions: int, seed: int = 0) -> DataFrame:
    """(pid, cx2, cy2): doubled centres of a repeatable sample, the rows with the smallest hashes."""
    h = F.pmod(F.col("id").cast("long") * _HASH[0] + (seed + 1) * _HASH[1], F.lit(1 << 32))
    h = F.pmod(h.bitwiseXOR(F.shiftright(h, 15)) * _HASH[0], F.lit(1 << 32))
    drawn = a.select("id", (F.col("xl") + F.col("xh")).alias("cx2"), (F.col("yl") + F.col("yh")).alias("cy2"), h.alias("h"))
    if partitions > MOST_PARTITIONS:
        raise ValueError(f"{partitions} partitions; their boxes go to every task, so {MOST_PARTITIONS} at most")
    rows = drawn.orderBy("h", "id").limit(partitions).collect()
    data = [(i, r["cx2"], r["cy2"]) for i, r in enumerate(rows)]
    return a.sparkSession.createDataFrame(data, "pid int, cx2 long, cy2 long")


def seed_assign(a: DataFrame, centres: DataFrame, mode: str = "batch") -> DataFrame:
    """Each row of the first input in the partition with the nearest centre; ties to the smaller pid.

    batch: fixed centres, a narrow map. sequential: one task in id order, a partition's centre moves
    as its box grows (the reading of the original; order-dependent, for comparison at small sizes).
    """
    held = [(r["pid"], r["cx2"], r["cy2"]) for r in centres.orderBy("pid").collect()]
    px, py = np.array([h[1] for h in held], dtype=np.int64), np.array([h[2] for h in held], dtype=np.int64)
    fields = [pa.field(c, pa.int64()) for c in ("id", *CORNERS)] + [pa.field("pid", pa.int32())]
    schema, ddl = pa.schema(fields), "id long, xl long, yl long, xh long, yh long, pid int"
    rows = a.select(*[F.col(c).cast("long") for c in ("id", *CORNERS)])

    def nearest(batches):
        for b in batches:
            xl, yl, xh, yh = (b.column(i).to_numpy() for i in range(1, 5))
            pid = np.zeros(b.num_rows, np.int32)
            step = max(1, (1 << 21) // max(1, len(px)))
            for at in range(0, b.num_rows, step):
                s = slice(at, at + step)
                d = ((xl + xh)[s, None] - px) ** 2 + ((yl + yh)[s, None] - py) ** 2
                pid[s] = d.argmin(axis=1)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(pid)], schema=schema)

    if mode == "batch":
        return rows.mapInArrow(nearest, ddl)

    def moving(table: pa.Table) -> pa.Table:
        table = table.sort_by("id").drop_columns(["one"])
        box = [tuple(table.column(c).to_numpy()) for c in CORNERS]
        cx, cy = px.astype(float) / 2, py.astype(float) / 2
        grown: list = [None] * len(px)
        pid = np.zeros(table.num_rows, np.int32)
        for i, (xl, yl, xh, yh) in enumerate(zip(*box, strict=True)):
            k = int(((cx - (xl + xh) / 2) ** 2 + (cy - (yl + yh) / 2) ** 2).argmin())
            g = grown[k] or (xl, yl, xh, yh)
            g = grown[k] = (min(g[0], xl), min(g[1], yl), max(g[2], xh), max(g[3], yh))
            cx[k], cy[k], pid[i] = (g[0] + g[2]) / 2, (g[1] + g[3]) / 2, k
        return table.append_column("pid", pa.array(pid)).cast(schema)

    return rows.withColumn("one", F.lit(0)).groupBy("one").applyInArrow(moving, ddl)


def recentre(assigned: DataFrame) -> DataFrame:
    """Centres of the partitions' boxes, for another round of batch assignment."""
    return seed_mbrs(assigned).select("pid", (F.col("pxl") + F.col("pxh")).alias("cx2"), (F.col("pyl") + F.col("pyh")).alias("cy2"))


def seed_mbrs(assigned: DataFrame) -> DataFrame:
    """(pid, pxl, pyl, pxh, pyh): box of each partition of the first input."""
    return assigned.groupBy("pid").agg(F.min("xl").alias("pxl"), F.min("yl").alias("pyl"), F.max("xh").alias("pxh"), F.max("yh").alias("pyh"))


def seed_cut(assigned: DataFrame, most: int) -> DataFrame:
    """Partitions of more than ``most`` rows cut along a grid over their box, so that each piece has a box of its own.

    Nothing is copied; rows of the second input then go to the pieces that they meet and not to all.
    """
    boxes = assigned.groupBy("pid").agg(F.ceil(F.sqrt(F.ceil(F.count(F.lit(1)) / most))).cast("long").alias("g"), *[f(c).alias(f"p{c}") for f, c in ((F.min, "xl"), (F.min, "yl"), (F.max, "xh"), (F.max, "yh"))])
    at = lambda c: F.expr(f"((({c}l + {c}h) div 2 - p{c}l) * g) div (p{c}h - p{c}l + 1)")
    cut = assigned.join(F.broadcast(boxes), "pid").withColumn("pid", F.col("pid").cast("long") * F.lit(1 << 32) + at("y") * F.col("g") + at("x"))
    return cut.select(*assigned.columns)


def seed_replicate(b: DataFrame, mbrs: DataFrame, bits: int = 20, depth: int = 4) -> DataFrame:
    """A copy of each second-input row for every partition it meets; rows that meet none go.

    Rows and partition boxes meet in the cells of a grid (4^depth) that both touch, once for each pair:
    in the cell of the lower-left corner of what they share.
    """
    down, last = bits - depth, (1 << bits) - 1
    at = lambda c: F.shiftright(F.least(F.greatest(F.col(c), F.lit(0)), F.lit(last)), down)
    gridded = lambda df, xl, yl, xh, yh: df.withColumn("cx", F.explode(F.sequence(at(xl), at(xh)))).withColumn("cy", F.explode(F.sequence(at(yl), at(yh))))
    boxes = gridded(mbrs, "pxl", "pyl", "pxh", "pyh")
    met = gridded(b.select("id", *CORNERS), *CORNERS).join(boxes, ["cx", "cy"]).where("xl <= pxh AND pxl <= xh AND yl <= pyh AND pyl <= yh")
    met = met.withColumns({"rx": F.greatest("xl", "pxl"), "ry": F.greatest("yl", "pyl")}).where((F.col("cx") == at("rx")) & (F.col("cy") == at("ry")))
    return met.select("id", *CORNERS, "pid")


def seed_join(a: DataFrame, b: DataFrame, predicate: Overlap | None = None, partitions: int | None = None, seed: int = 0, mode: str = "batch", rounds: int = 1, local: str = "rtree", max_rows_per_partition: int | None = None, memory_rows: int | None = None) -> DataFrame:
    """(a_id, b_id) by sampled centres. ``local``: rtree, or nested for an equi-join on partition and cell.

    Without ``partitions`` their number follows from the buffer (``memory_rows``, or a tenth of both inputs).
    """
    eps = growth(predicate or Overlap())
    a, b = a.select("id", *CORNERS), b.select("id", *CORNERS)
    if eps:
        a = a.select("id", (F.col("xl") - eps).alias("xl"), (F.col("yl") - eps).alias("yl"), (F.col("xh") + eps).alias("xh"), (F.col("yh") + eps).alias("yh"))
    partitions = partitions or 4 * partitions_for(a, b, memory_rows)
    centres = seed_centres(a, partitions, seed)
    assigned = seed_assign(a, centres, mode)
    for _ in range(rounds - 1):
        assigned = seed_assign(a, recentre(assigned), mode)
    keys = ["pid"]
    if max_rows_per_partition:
        assigned = seed_cut(assigned, max_rows_per_partition)
    copies = seed_replicate(b, seed_mbrs(assigned), depth=6 if max_rows_per_partition else 4)
    if max_rows_per_partition:
        # what is crowded in one place still is cut by hash, the second input sent to every cut
        cuts = assigned.groupBy("pid").agg(F.ceil(F.count(F.lit(1)) / max_rows_per_partition).cast("int").alias("cuts"))
        assigned = assigned.join(cuts, "pid").withColumn("sub", F.pmod(F.xxhash64("id"), F.col("cuts")).cast("int"))
        copies = copies.join(cuts, "pid").withColumn("sub", F.explode(F.sequence(F.lit(0), F.col("cuts") - 1)))
        keys.append("sub")
    # new attributes: the copies descend from the same partition numbers
    copies = copies.toDF(*copies.columns)
    if local == "rtree":
        return rtree_join(assigned, copies, keys)
    return cell_pairs(assigned, copies, keys).select(F.col("a.id").alias("a_id"), F.col("b.id").alias("b_id"))
