"""The hierarchical level join: boxes meet where one's cell contains the other's.

Strategies
- ``ancestor``: equi-joins in generated code. Both rows of a pair emit the cells they touch below the coarser
  level's cell, at depths in x and y that are chosen for each level by the size of its boxes (or ``descent``
  levels down; 0: only the coarser row's own cell). Coarser level, depths and cell form the key; a pair counts
  in the cell that holds the lower-left corner of its common box, so every pair is met exactly once.
  Where many boxes have equal corners they are joined as one and their pairs written out after the join.
- ``level_pairs``: the pairs of levels one by one, for reference: a row meets each level of the other input
  under a key of its own, on the cells that the coarser of the two touches at ``ancestor``'s depth.
- ``merge`` (default): both inputs sorted along the curve, level under level, and read once side by side
  (``merge_join``).
- ``sweep``: one shuffle by the same cuts of the curve, then a plane-sweep kernel in each part, crowded
  parts cut further on both sides.
- ``broadcast``: ``ancestor`` with the smaller side broadcast, behind a check of its rows.
No strategy copies a stored entity and none needs duplicate elimination.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, Window, functions as F

from gridloom.functions.grid import CORNERS, curve_numpy
from gridloom.operators.describe import expand_boxes, with_level
from gridloom.operators.grouped import sweep_join
from gridloom.operators.predicates import Overlap, growth

BROADCAST_ROWS = 200_000

#: Equal boxes are joined as one where that leaves at most this share of the pairs to test.
FEWER_PAIRS = 1 / 8
#: Ids of equal boxes in one row at most.
TOGETHER = 1_024

#: Deepest descent below a level, and with it a row's cells: its box is seldom wider than a few of them.
MOST_DESCENT = 10


def level_plan(described: DataFrame, bits: int, descent: int | None) -> dict[int, int]:
    """Level: depth of the cells that its rows emit, from one aggregate of at most bits + 1 rows.

    Unless ``descent`` fixes it, the depth is the one whose cells are about as wide as the widest
    twentieth of the level's boxes, so that a row touches a few cells and a cell few rows.
    """
    side = F.greatest(F.col("xh") - F.col("xl"), F.col("yh") - F.col("yl")) + 1
    found = described.groupBy("level").agg(F.percentile_approx(side, 0.95, 100).alias("side")).collect()
    if descent is not None:
        return {r["level"]: r["level"] + descent for r in found}
    return {r["level"]: min(bits, r["level"] + MOST_DESCENT, max(r["level"], bits - (r["side"] - 1).bit_length())) for r in sorted(found)}


def non_empty_levels(described: DataFrame) -> list[int]:
    """At most bits + 1 numbers for the driver."""
    return sorted(r["level"] for r in described.groupBy("level").agg(F.count(F.lit(1))).collect())


def cell_plan(described: DataFrame, bits: int, descent: int | None) -> dict[int, tuple[int, int]]:
    """Level: depths of cells in x and in y, chosen as in ``level_plan`` but for each axis by itself.

    Flat or narrow boxes get flat or narrow cells. A heavy tail of wide boxes makes cells at least as wide as the mean.
    """
    if descent is not None:
        return {level: (depth, depth) for level, depth in level_plan(described, bits, descent).items()}
    side = lambda axis: F.col(f"{axis}h") - F.col(f"{axis}l") + 1
    wide = lambda axis: F.greatest(F.percentile_approx(side(axis), 0.95, 100), F.ceil(F.avg(side(axis)))).alias(axis)
    found = described.groupBy("level").agg(wide("x"), wide("y")).collect()
    depth = lambda level, w: min(bits, level + MOST_DESCENT, max(level, bits - (w - 1).bit_length()))
    return {r["level"]: (depth(r["level"], r["x"]), depth(r["level"], r["y"])) for r in sorted(found)}


def _table(depth: dict[tuple[int, int], int], bits: int) -> Column:
    """Depths by coarser level * (bits + 1) + finer level; -1 where no rows have these levels."""
    wide = bits + 1
    return F.expr("cast(split('" + ",".join(str(depth.get((i, j), -1)) for i in range(wide) for j in range(wide)) + "', ',') AS array<int>)")


def _cell_keys(df: DataFrame, coarse: dict[int, tuple[int, int]], fine: dict[int, tuple[int, int]], bits: int, is_coarse: bool, strict: bool) -> DataFrame:
    """A row's keys (coarser level and both depths, cell): for each level that it meets all cells that its box touches.

    Cells are as wide as both levels' own ones at least. A coarser row has one key for finer levels of equal cells.
    """
    pairs = {(i, j): tuple(map(min, coarse[i], fine[j])) for i in coarse for j in fine if (i < j if strict else i <= j)}
    if not pairs:
        return df.where("false").select("id", *CORNERS, F.lit(0).cast("long").alias("cell"), F.lit(0).alias("lt"))
    code = _table({k: x * 32 + y for k, (x, y) in pairs.items()}, bits)
    others = F.array(*[F.lit(x) for x in (fine if is_coarse else coarse)])
    at = (lambda o: F.col("level") * (bits + 1) + o) if is_coarse else (lambda o: o * (bits + 1) + F.col("level"))
    if is_coarse:
        found = F.array_distinct(F.filter(F.transform(others, lambda o: F.get(code, at(o))), lambda c: c >= 0))
        rows = df.withColumn("code", F.explode(found)).withColumn("lt", F.col("level") * 1024 + F.col("code"))
    else:
        found = F.filter(F.transform(others, lambda o: F.when(F.get(code, at(o)) >= 0, o * 1024 + F.get(code, at(o)))), lambda c: c.isNotNull())
        rows = df.withColumn("lt", F.explode(found)).withColumn("code", F.col("lt") % 1024)
    down = {"x": (F.lit(bits) - F.expr("code div 32")).cast("int"), "y": (F.lit(bits) - F.col("code") % 32).cast("int")}
    side = lambda c: F.call_function("shiftright", F.col(c), down[c[0]])
    rows = rows.withColumn("cx", F.explode(F.sequence(side("xl"), side("xh")))).withColumn("cy", F.explode(F.sequence(side("yl"), side("yh"))))
    return rows.select("id", *CORNERS, F.shiftleft(F.col("cx"), 31).bitwiseOR(F.col("cy")).alias("cell"), "lt")


def _meets_here(bits: int) -> Column:
    """Whether a pair's cell is the one that holds the lower-left corner of the common box, so that it counts once."""
    down_x, down_y = (F.lit(bits) - F.expr("(a.lt % 1024) div 32")).cast("int"), (F.lit(bits) - F.col("a.lt") % 32).cast("int")
    at = lambda axis, down: F.call_function("shiftright", F.greatest(f"a.{axis}l", f"b.{axis}l"), down)
    return F.shiftleft(at("x", down_x), 31).bitwiseOR(at("y", down_y)) == F.col("a.cell")


def _halves(a: DataFrame, b: DataFrame, bits: int, descent: int | None) -> list[tuple[DataFrame, DataFrame]]:
    """Keyed sides of the two equi-joins: the first input's row is the coarser (or as coarse), or the finer."""
    pa_, pb = cell_plan(a, bits, descent), cell_plan(b, bits, descent)
    return [
        (_cell_keys(a, pa_, pb, bits, True, False), _cell_keys(b, pa_, pb, bits, False, False)),
        (_cell_keys(a, pb, pa_, bits, False, True), _cell_keys(b, pb, pa_, bits, True, True)),
    ]


def key_fanout(a: DataFrame, b: DataFrame, bits: int = 20, descent: int | None = None) -> DataFrame:
    """(part, keys): slim key copies that ``ancestor`` makes inside the join; nothing is stored."""
    names = iter(("a_coarse", "b_fine", "a_fine", "b_coarse"))
    out = None
    for df in (side for half in _halves(with_level(a, bits), with_level(b, bits), bits, descent) for side in half):
        row = df.agg(F.count(F.lit(1)).alias("keys")).select(F.lit(next(names)).alias("part"), "keys")
        out = row if out is None else out.unionByName(row)
    return out


def _slim(df: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    return df.select("id", *CORNERS, "level", *keep)


def many_equal(a: DataFrame, b: DataFrame) -> bool:
    """Whether boxes with equal corners are so many that it pays to join each of them once; one aggregate of two rows."""
    side = lambda df, right: df.select(*CORNERS, F.lit(right).alias("right"))
    both = side(a, False).unionByName(side(b, True)).groupBy("right")
    found = both.agg(F.count(F.lit(1)).alias("n"), F.approx_count_distinct(F.xxhash64(*CORNERS)).alias("k")).collect()
    return len(found) == 2 and math.prod(r["k"] for r in found) <= FEWER_PAIRS * math.prod(r["n"] for r in found)


def together(df: DataFrame) -> DataFrame:
    """Boxes with equal corners as rows of up to TOGETHER ids, in an array instead of the id. All of them stay."""
    numbered = df.withColumn("chunk", F.floor((F.row_number().over(Window.partitionBy(*CORNERS).orderBy("id")) - 1) / TOGETHER))
    return numbered.groupBy(*CORNERS, "level", "chunk").agg(F.collect_list("id").alias("id")).select("id", *CORNERS, "level")


def _ancestor(a: DataFrame, b: DataFrame, test: Column, bits: int, descent: int | None, small: str | None = None) -> DataFrame:
    # without a hint Spark would broadcast keys by the size that rows had before they were copied to their keys
    hint = lambda df, side: F.broadcast(df) if small == side else df if small else df.hint("merge")
    halves, equal = [], small is None and many_equal(a, b)
    if equal:
        a, b = together(a), together(b)
    for ka, kb in _halves(a, b, bits, descent):
        met = hint(ka, "a").alias("a").join(hint(kb, "b").alias("b"), (F.col("a.lt") == F.col("b.lt")) & (F.col("a.cell") == F.col("b.cell")) & test & _meets_here(bits))
        pairs = met.select(F.col("a.id").alias("a_id"), F.col("b.id").alias("b_id"))
        halves.append(pairs.withColumn("a_id", F.explode("a_id")).withColumn("b_id", F.explode("b_id")) if equal else pairs)
    return halves[0].unionByName(halves[1])


def _level_pairs(a: DataFrame, b: DataFrame, test: Column, bits: int, literal: bool = False) -> DataFrame:
    """Both levels of a pair and a cell form the key. ``literal``: only pairs whose levels add up to at most the last."""
    pa_, pb = level_plan(a, bits, None), level_plan(b, bits, None)
    last, wide = max([*pa_, *pb], default=0), bits + 1
    depth = {(i, j): min(pa_[i], j) if i <= j else min(pb[j], i) for i in pa_ for j in pb if not literal or i + j <= last}
    if not depth:
        return a.select(F.col("id").alias("a_id"), F.col("id").alias("b_id")).limit(0)
    table = F.expr("cast(split('" + ",".join(str(depth.get((i, j), -1)) for i in range(wide) for j in range(wide)) + "', ',') AS array<int>)")

    def keyed(df: DataFrame, others: list[int], right: bool) -> DataFrame:
        rows = df.withColumn("other", F.explode(F.array(*[F.lit(x) for x in others])))
        la, lb = (F.col("other"), F.col("level")) if right else (F.col("level"), F.col("other"))
        rows = rows.withColumn("pair", la * wide + lb).withColumn("t", F.get(table, F.col("pair"))).where("t >= 0")
        side = lambda c: F.call_function("shiftright", F.col(c), (F.lit(bits) - F.col("t")).cast("int"))
        rows = rows.withColumn("cx", F.explode(F.sequence(side("xl"), side("xh")))).withColumn("cy", F.explode(F.sequence(side("yl"), side("yh"))))
        return rows.select("pair", F.shiftleft(F.col("cx"), 31).bitwiseOR(F.col("cy")).alias("cell"), "id", *CORNERS).hint("merge")

    # the finer row lies in one cell, so a pair meets once
    x, y = keyed(a, list(pb), False).alias("a"), keyed(b, list(pa_), True).alias("b")
    return x.join(y, (F.col("a.pair") == F.col("b.pair")) & (F.col("a.cell") == F.col("b.cell")) & test).select(F.col("a.id").alias("a_id"), F.col("b.id").alias("b_id"))


def _sweep(a: DataFrame, b: DataFrame, bits: int, curve: str, part_rows: int, max_group: int) -> DataFrame:
    """One group for each part of the curve, cut on both sides where a part holds more than ``max_group`` rows."""
    from gridloom.operators.merge_join import plan_parts, routed, with_key

    a, b = with_key(a, bits, curve), with_key(b, bits, curve)
    parts = plan_parts(a, b, bits, curve, part_rows)
    starts = np.array(parts.starts, np.int64)
    cut = lambda rows: F.expr("cast(split('" + ",".join(str(-(-n // max_group) or 1) for n in rows) + "', ',') AS array<int>)")

    def dealt(keyed: DataFrame, right: bool) -> DataFrame:
        rows = routed(keyed, parts, right)
        mine, other = (parts.rows_b, parts.rows_a) if right else (parts.rows_a, parts.rows_b)
        spot = F.pmod(F.xxhash64("id"), F.get(cut(mine), F.col("part"))).cast("int")
        every = F.explode(F.sequence(F.lit(0), F.get(cut(other), F.col("part")) - 1))
        i, j = (every, spot) if right else (spot, every)
        rows = rows.withColumn("i", i).withColumn("j", j)
        return rows.select("part", "i", "j", (F.col("kind") >= 128).alias("carried"), "id", *CORNERS)

    def owner(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        return np.searchsorted(starts, curve_numpy(x, y, bits, curve), side="right") - 1

    return sweep_join(dealt(a, False), dealt(b, True), ["part", "i", "j"], owner)


def level_join(a: DataFrame, b: DataFrame, predicate: Overlap | None = None, strategy: str = "auto", bits: int = 20, descent: int | None = None, bitmap_level: int | None = None, bitmap_level_both: int | None = None, part_rows: int | None = None, max_group: int = 200_000, curve: str = "zorder", contained: str | None = None) -> DataFrame:
    """(a_id, b_id) of all pairs whose boxes satisfy the predicate's filter step.

    Descriptors that carry a ``key`` (made with the same ``curve``) keep it, unless the predicate grows boxes.
    ``contained`` (merge only): pairs in which this side's box (a or b) lies within the other's.
    """
    from gridloom.operators.bitmap import bitmap_filter, occupancy
    from gridloom.operators.merge_join import PART_ROWS, merge_join

    predicate = predicate or Overlap()
    eps, last = growth(predicate), (1 << bits) - 1
    if eps:  # the first input is grown before levels are taken, so that cells meet
        a = expand_boxes(a.drop("level", "key"), eps, last)
    keep = lambda df: ("key",) if strategy in ("auto", "merge", "sweep") and "key" in df.columns else ()
    a, b = _slim(with_level(a, bits), keep(a)), _slim(with_level(b, bits), keep(b))
    if bitmap_level is not None or bitmap_level_both is not None:
        level = bitmap_level if bitmap_level is not None else bitmap_level_both
        b = bitmap_filter(b, occupancy(a, level, bits=bits), level, bits=bits)
    if bitmap_level_both is not None:
        a = bitmap_filter(a, occupancy(b, bitmap_level_both, bits=bits), bitmap_level_both, bits=bits)
    # the first input is grown already: plain overlap is the predicate's box test
    test = Overlap().boxes("a", "b")
    if strategy in ("auto", "merge"):
        return merge_join(a, b, bits, curve, part_rows or PART_ROWS, contained=contained)
    if strategy == "ancestor":
        return _ancestor(a, b, test, bits, descent)
    if strategy in ("level_pairs", "literal"):
        return _level_pairs(a, b, test, bits, literal=strategy == "literal")
    if strategy == "sweep":
        return _sweep(a, b, bits, curve, part_rows or PART_ROWS, max_group)
    if strategy == "broadcast":
        na, nb = a.count(), b.count()
        small = "a" if na <= nb else "b"
        return _ancestor(a, b, test, bits, descent, small if min(na, nb) <= BROADCAST_ROWS else None)
    raise ValueError(f"unknown strategy {strategy!r}")


def self_join(df: DataFrame, mode: str = "full", **options) -> DataFrame:
    """full: all ordered pairs with identities; distinct: without identities; unordered: a_id < b_id."""
    pairs = level_join(df, df, **options)
    return {"full": pairs, "distinct": pairs.where("a_id <> b_id"), "unordered": pairs.where("a_id < b_id")}[mode]


def refine(pairs: DataFrame, a: DataFrame, b: DataFrame, exact: Column) -> DataFrame:
    """Second step: the sources' columns come back by id and the exact test is applied.

    ``exact`` refers to the sources as ``a`` and ``b``; payload columns are only read here.
    """
    met = pairs.alias("p").join(a.alias("a"), F.col("p.a_id") == F.col("a.id")).join(b.alias("b"), F.col("p.b_id") == F.col("b.id"))
    return met.where(exact).select("p.a_id", "p.b_id")


def within_distance(a: DataFrame, b: DataFrame, predicate, bits: int = 20, **options) -> DataFrame:
    """Filter by grown boxes, then the exact predicate on the original boxes.

    Containment is decided by the merge itself: pairs that only overlap, which may be many more, are not made.
    """
    if predicate.contained and options.get("strategy", "auto") in ("auto", "merge"):
        return level_join(a, b, predicate, bits=bits, contained=predicate.contained, **options)
    return refine(level_join(a, b, predicate, bits=bits, **options), a, b, predicate.exact("a", "b"))


def multiway_join(sets: list[DataFrame], semantics: str = "common", bits: int = 20, **options) -> DataFrame:
    """k-tuples (id_1 .. id_k). common: all boxes share a point; chain: neighbours in the list overlap.

    An intermediate result is a data set like any other: its boxes (the intersections, or the last
    set's) get levels again and join the next set, without statistics.
    """
    current = sets[0].select(F.col("id").alias("id_1"), *CORNERS)
    for k, nxt in enumerate(sets[1:], 2):
        known = [f"id_{i}" for i in range(1, k)]
        tuples = current.withColumn("id", F.xxhash64(*known)) if k > 2 else current.withColumn("id", F.col("id_1"))
        pairs = level_join(tuples.select("id", *CORNERS), nxt, bits=bits, **options)
        if k > 2:
            pairs = pairs.distinct()  # tuple hashes stand for tuples; the box test below is exact
        met = pairs.join(tuples.alias("t"), F.col("a_id") == F.col("t.id")).join(nxt.alias("n"), F.col("b_id") == F.col("n.id")).where(Overlap().boxes("t", "n"))
        if semantics == "common":
            box = [F.greatest("t.xl", "n.xl").alias("xl"), F.greatest("t.yl", "n.yl").alias("yl"), F.least("t.xh", "n.xh").alias("xh"), F.least("t.yh", "n.yh").alias("yh")]
        else:
            box = [F.col(f"n.{c}").alias(c) for c in CORNERS]
        current = met.select(*[F.col(f"t.{c}").alias(c) for c in known], F.col("n.id").alias(f"id_{k}"), *box)
    return current.select(*[f"id_{i}" for i in range(1, len(sets) + 1)])


def semi_join(a: DataFrame, b: DataFrame, **options) -> DataFrame:
    """Rows of ``a`` with at least one partner."""
    ids = level_join(a, b, **options).select("a_id").distinct()
    return a.join(ids, F.col("id") == F.col("a_id"), "left_semi")


def anti_join(a: DataFrame, b: DataFrame, **options) -> DataFrame:
    """Rows of ``a`` without a partner."""
    ids = level_join(a, b, **options).select("a_id").distinct()
    return a.join(ids, F.col("id") == F.col("a_id"), "left_anti")


def left_outer_join(a: DataFrame, b: DataFrame, **options) -> DataFrame:
    """All of ``a``: (a_id, b_id) with a null partner where there is none."""
    pairs = level_join(a, b, **options)
    return a.select(F.col("id").alias("k")).join(pairs, F.col("k") == F.col("a_id"), "left").select(F.col("k").alias("a_id"), "b_id")
