"""First baseline: regular tiles mapped to partitions; both inputs are copied, duplicates removed."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, Window, functions as F

from gridloom.functions.grid import CORNERS
from gridloom.operators.grouped import cell_pairs, sweep_join
from gridloom.operators.predicates import Overlap, growth

# fixed values: constants of the portable tile hash
_HASH = (668265263, 374761393)
#: Tiles that may be broadcast as rows: some 20 MB of hash table.
BROADCAST_TILES = 1 << 18
#: Rounds in which crowded partitions are dealt anew, and the pieces of one round.
ROUNDS, PIECES = 4, 1 << 12


def tile_partitions(size_a: float, size_b: float, memory: float) -> int:
    """Partitions so that a pair fits into memory if rows spread evenly."""
    return max(1, math.ceil((size_a + size_b) / memory))


def partitions_for(a: DataFrame, b: DataFrame, memory_rows: int | None = None, share: float = 0.1) -> int:
    """Partitions by the formula for a buffer of ``memory_rows`` rows, or of a share of both inputs."""
    if memory_rows is None:
        return tile_partitions(1.0, 1.0, 2.0 * share)
    return tile_partitions(a.count(), b.count(), memory_rows)


def tile_to_partition(tile_x: Column, tile_y: Column, tiles: int, partitions: int, mapping: str, seed: int = 0) -> Column:
    """Partition of a tile: round_robin over row-major numbers, hash, or square blocks of tiles."""
    number = tile_y * tiles + tile_x
    if mapping == "round_robin":
        return F.pmod(number, F.lit(partitions)).cast("int")
    if mapping == "hash":
        h = F.pmod(number * _HASH[0] + (seed + 1) * _HASH[1], F.lit(1 << 32))
        h = F.pmod(h.bitwiseXOR(F.shiftright(h, 15)) * _HASH[0], F.lit(1 << 32))
        return F.pmod(h.bitwiseXOR(F.shiftright(h, 13)), F.lit(partitions)).cast("int")
    if mapping == "block":
        side = math.isqrt(partitions)
        return (F.floor(tile_y * side / tiles) * side + F.floor(tile_x * side / tiles)).cast("int")
    raise ValueError(f"unknown mapping {mapping!r}")


def _tile_numpy(tile_x: np.ndarray, tile_y: np.ndarray, tiles: int, partitions: int | np.ndarray, mapping: str, seed: int = 0) -> np.ndarray:
    """``tile_to_partition`` on arrays."""
    number = tile_y * tiles + tile_x
    if mapping == "round_robin":
        return number % partitions
    if mapping == "hash":
        h = (number * _HASH[0] + (seed + 1) * _HASH[1]) % (1 << 32)
        h = ((h ^ (h >> 15)) * _HASH[0]) % (1 << 32)
        return (h ^ (h >> 13)) % partitions
    side = math.isqrt(partitions)
    return (tile_y * side // tiles) * side + tile_x * side // tiles


def _tile_range(df_cols: tuple[str, str], tiles: int, bits: int) -> Column:
    lo, hi = (F.shiftright(F.greatest(F.lit(0), F.least(F.col(c), F.lit((1 << bits) - 1))) * tiles, bits) for c in df_cols)
    return F.sequence(lo, hi)


def touched_tiles(df: DataFrame, tiles: int, bits: int) -> DataFrame:
    return df.withColumn("tx", F.explode(_tile_range(("xl", "xh"), tiles, bits))).withColumn("ty", F.explode(_tile_range(("yl", "yh"), tiles, bits)))


def tile_assign(df: DataFrame, tiles: int, partitions: int, mapping: str = "hash", bits: int = 20, seed: int = 0) -> DataFrame:
    """A copy of each row for every different partition its tiles map to (column pid)."""
    rows = _tile_range(("yl", "yh"), tiles, bits)
    cols = _tile_range(("xl", "xh"), tiles, bits)
    pids = F.flatten(F.transform(rows, lambda y: F.transform(cols, lambda x: tile_to_partition(x, y, tiles, partitions, mapping, seed))))
    return df.withColumn("pid", F.explode(F.array_distinct(pids)))


def tile_loads(df: DataFrame, tiles: int, partitions: int, mapping: str, bits: int = 20) -> DataFrame:
    """(pid, rows) after replication: the balance that a tile count and a mapping give."""
    return tile_assign(df, tiles, partitions, mapping, bits).groupBy("pid").agg(F.count(F.lit(1)).alias("rows"))


def choose_tiles(a: DataFrame, partitions: int, mapping: str = "hash", bits: int = 20, limit: float = 1.5, most: int = 256) -> int:
    """Smallest power-of-two tile count whose largest partition is at most ``limit`` times the mean."""
    tiles = max(1, 2 ** math.ceil(math.log2(math.sqrt(partitions)))) if partitions > 1 else 1
    while tiles < most:
        r = tile_loads(a, tiles, partitions, mapping, bits).agg((F.max("rows") * F.lit(float(partitions)) / F.sum("rows")).alias("skew")).first()
        if r["skew"] is None or r["skew"] <= limit:
            break
        tiles *= 2
    return tiles


def tile_filter(a: DataFrame, b: DataFrame, tiles: int, bits: int = 20) -> DataFrame:
    """Second-input rows that touch a tile occupied by the first input; up to BROADCAST_TILES tiles are broadcast."""
    held = touched_tiles(a, tiles, bits).select("tx", "ty").distinct()
    held = F.broadcast(held) if tiles * tiles <= BROADCAST_TILES else held
    ids = touched_tiles(b, tiles, bits).join(held, ["tx", "ty"], "left_semi").select(F.col("id").alias("k")).distinct()
    return b.join(ids, F.col("id") == F.col("k"), "left_semi")


class _Path:
    """Where a tile's rows go: its partition, and for crowded ones the pieces of each further round."""

    def __init__(self, tiles: int, partitions: int, mapping: str, bits: int):
        self.tiles, self.partitions, self.mapping, self.bits = tiles, partitions, mapping, bits
        self.rounds: list[dict[int, int]] = []

    def of(self, x: Column, y: Column) -> Column:
        code = tile_to_partition(x, y, self.tiles, self.partitions, self.mapping).cast("long")
        for k, crowded in enumerate(self.rounds, 1):
            cuts = F.element_at(F.create_map(*[F.lit(v).cast("long") for kv in crowded.items() for v in kv]), code)
            piece = F.pmod(tile_to_partition(x, y, self.tiles, 1 << 20, "hash", seed=k), F.coalesce(cuts, F.lit(1)))
            code = code * PIECES + piece
        return code

    def of_points(self, rx: np.ndarray, ry: np.ndarray) -> np.ndarray:
        """The place of the tile that a point lies in."""
        x, y = (np.clip(c, 0, (1 << self.bits) - 1) * self.tiles >> self.bits for c in (rx, ry))
        code = _tile_numpy(x, y, self.tiles, self.partitions, self.mapping)
        for k, crowded in enumerate(self.rounds, 1):
            known = np.array(sorted(crowded), np.int64)
            at = np.minimum(np.searchsorted(known, code), len(known) - 1)
            cuts = np.where(known[at] == code, np.array([crowded[c] for c in known.tolist()], np.int64)[at], 1)
            code = code * PIECES + _tile_numpy(x, y, self.tiles, 1 << 20, "hash", seed=k) % cuts
        return code

    def deal(self, df: DataFrame) -> DataFrame:
        """A copy of each row for every different place its tiles go to (place; carried where these are several)."""
        rows, cols = _tile_range(("yl", "yh"), self.tiles, self.bits), _tile_range(("xl", "xh"), self.tiles, self.bits)
        dealt = df.withColumn("places", F.array_distinct(F.flatten(F.transform(rows, lambda y: F.transform(cols, lambda x: self.of(x, y))))))
        return dealt.select(*df.columns, (F.size("places") > 1).alias("carried"), F.explode("places").alias("place"))

    def refine(self, a: DataFrame, b: DataFrame, most: int) -> None:
        """Rounds until no place holds more than ``most`` rows, or a round gains nothing (one crowded tile)."""
        before = None
        for _ in range(ROUNDS):
            load = self.deal(a).select("place").unionByName(self.deal(b).select("place")).groupBy("place").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > most)
            crowded = {r["place"]: min(PIECES, math.ceil(r["n"] / most)) for r in load.collect()}  # one row for a crowded place
            if not crowded or before is not None and sum(crowded.values()) >= before:
                return
            before = sum(crowded.values())
            self.rounds.append(crowded)


def tile_join(
    a: DataFrame, b: DataFrame, predicate: Overlap | None = None, tiles: int = 32, partitions: int | None = None, mapping: str = "hash", filter: bool = False,
    local: str = "sweep", dedup: str = "refpoint", max_rows_per_partition: int | None = None, memory_rows: int | None = None, bits: int = 20,
) -> DataFrame:
    """(a_id, b_id) by tiles, a plane sweep in each pair of partitions (``local="sql"``: an equi-join on place and cell).

    Without ``partitions`` their number follows from the buffer (``memory_rows``, or a tenth of both
    inputs). Places with more than ``max_rows_per_partition`` rows are dealt anew, round after round.
    ``dedup``: refpoint (no exchange: a pair of two copied rows counts in the place of the tile where the
    common box begins), hash, sort, or none for the raw candidates.
    """
    eps = growth(predicate or Overlap())
    a, b = a.select("id", *CORNERS), b.select("id", *CORNERS)
    if eps:
        a = a.select("id", (F.col("xl") - eps).alias("xl"), (F.col("yl") - eps).alias("yl"), (F.col("xh") + eps).alias("xh"), (F.col("yh") + eps).alias("yh"))
    partitions = partitions or partitions_for(a, b, memory_rows)
    if filter:
        b = tile_filter(a, b, tiles, bits)
    path = _Path(tiles, partitions, mapping, bits)
    if max_rows_per_partition:
        path.refine(a, b, max_rows_per_partition)
    ra, rb = path.deal(a), path.deal(b)
    by_point = dedup == "refpoint"
    if local == "sweep":
        found = sweep_join(ra, rb, ["place"], path.of_points if by_point else None)
    else:
        met = cell_pairs(ra, rb.toDF(*rb.columns), ["place"], bits)
        corner = lambda c: F.greatest(f"a.{c}", f"b.{c}")
        found = met.select(F.col("a.id").alias("a_id"), F.col("b.id").alias("b_id"), F.col("a.place").alias("place"), corner("xl").alias("rx"), corner("yl").alias("ry"))
    if by_point and local != "sweep":
        # a pair is kept where the tile of its common lower-left corner belongs
        tile = lambda c: F.shiftright(F.least(F.greatest(F.col(c), F.lit(0)), F.lit((1 << bits) - 1)) * tiles, bits)
        found = found.where(path.of(tile("rx"), tile("ry")) == F.col("place"))
    found = found.select("a_id", "b_id")
    if dedup in ("none", "refpoint"):
        return found
    if dedup == "hash":
        return found.dropDuplicates(["a_id", "b_id"])
    if dedup == "sort":
        w = Window.partitionBy("a_id").orderBy("b_id")
        return found.withColumn("last", F.lag("b_id").over(w)).where("last IS NULL OR last <> b_id").drop("last")
    raise ValueError(f"unknown dedup {dedup!r}")
