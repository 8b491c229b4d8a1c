"""Experiment runs: phase times, replication, candidates and pairs of every method on the workloads."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, functions as F

from gridloom.functions.grid import CORNERS
from gridloom.operators import seed_join as seeds, tile_join as tiles
from gridloom.operators.describe import expand_boxes, level_histogram, with_level
from gridloom.operators.level_join import key_fanout, level_join
from gridloom.operators.merge_join import plan_parts, routed, sorted_rows, with_key
from gridloom.operators.predicates import Overlap, Within
from gridloom.sources.fixtures import BITS, LAST, load_boxes


@dataclass
class Run:
    workload: str
    method: str
    pairs: int
    seconds: float
    replication_a: float = 1.0
    replication_b: float = 1.0
    candidates: int | None = None
    phases: dict[str, float] = field(default_factory=dict)


def _noop(df: DataFrame) -> float:
    start = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def phases_of(spark: SparkSession, a: DataFrame, b: DataFrame, method: str, eps: int = 0, tile_count: int = 8, partitions: int | None = None) -> dict[str, float]:
    """Seconds of the phases partition / sort / join (level), partition / join / sort (tile), partition / join (seed).

    The phases of a method are prefixes of its one plan: a phase's time is that of the plan up to its
    end less that up to the phase before. Nothing is cached.
    """
    p = Within(eps=eps) if eps else Overlap()
    if method == "level":
        left = expand_boxes(a, eps, LAST) if eps else a
        ka, kb = (with_key(x.select("id", *CORNERS), BITS, "zorder") for x in (left, b))
        start = time.perf_counter()
        parts = plan_parts(ka, kb, BITS, "zorder")
        cut = time.perf_counter() - start
        split = _noop(routed(ka, parts, False)) + _noop(routed(kb, parts, True))
        ordered = _noop(sorted_rows(left, b, BITS)) - cut
        return {"partition": cut + split, "sort": max(0.0, ordered - split), "join": max(0.0, _noop(level_join(a, b, p, "merge")) - cut - ordered)}
    if method == "tile":
        n = partitions or tiles.partitions_for(a, b)
        split = sum(_noop(tiles.tile_assign(x, tile_count, n).repartition("pid")) for x in (a, b))
        raw = _noop(tiles.tile_join(a, b, p, tiles=tile_count, partitions=n, dedup="none"))
        whole = _noop(tiles.tile_join(a, b, p, tiles=tile_count, partitions=n))
        return {"partition": split, "join": max(0.0, raw - split), "sort": max(0.0, whole - raw)}
    n = 4 * (partitions or tiles.partitions_for(a, b))
    assigned = seeds.seed_assign(a.select("id", *CORNERS), seeds.seed_centres(a, n))
    split = _noop(assigned.repartition("pid")) + _noop(seeds.seed_replicate(b, seeds.seed_mbrs(assigned)).repartition("pid"))
    return {"partition": split, "join": max(0.0, _noop(seeds.seed_join(a, b, p, partitions=n)) - split)}


def key_share(a: DataFrame, b: DataFrame, curve: str = "hilbert") -> float:
    """Share of the level join's time that making curve keys takes."""
    without = sum(_noop(with_level(x)) for x in (a, b))
    keyed = sum(_noop(with_key(x.select("id", *CORNERS), BITS, curve)) for x in (a, b))
    return max(0.0, keyed - without) / _noop(level_join(a, b, strategy="merge", curve=curve))


def replication(spark: SparkSession, sf_dir: str, workload: str, few: int = 8, many: int = 32) -> dict[str, float]:
    """Copies per row: of both inputs (their sum) for few and many tiles, of the second for seeds."""
    from gridloom.plans.workloads import JOINS

    left, right, eps = JOINS[workload]
    a, b = load_boxes(spark, sf_dir, left), load_boxes(spark, sf_dir, right)
    a = expand_boxes(a, eps, LAST) if eps else a
    na, nb, n = a.count(), b.count(), tiles.partitions_for(a, b)
    out = {}
    for name, t in (("tile", few), ("tile_many", many)):
        out[name] = round(tiles.tile_assign(a, t, n, "round_robin").count() / max(1, na) + tiles.tile_assign(b, t, n, "round_robin").count() / max(1, nb), 3)
    assigned = seeds.seed_assign(a.select("id", *CORNERS), seeds.seed_centres(a, 4 * n))
    out["seed_batch"] = round(seeds.seed_replicate(b, seeds.seed_mbrs(assigned)).count() / max(1, nb), 3)
    return out


def filtering(spark: SparkSession, sf_dir: str, left: str = "left_sq1", right: str = "sq2", bitmap_level: int = 8) -> list[dict]:
    """Each method with its filter off and on: seconds, and the rows of the second input that go on."""
    from gridloom.operators.bitmap import bitmap_filter, occupancy

    a, b = load_boxes(spark, sf_dir, left), load_boxes(spark, sf_dir, right)
    whole, kept = b.count(), bitmap_filter(b, occupancy(a, bitmap_level), bitmap_level).count()
    by_tiles = tiles.tile_filter(a, b, 32).count()
    assigned = seeds.seed_assign(a, seeds.seed_centres(a, 40))
    by_seeds = seeds.seed_replicate(b, seeds.seed_mbrs(assigned)).select("id").distinct().count()
    return [
        {"method": "level", "off": _noop(level_join(a, b)), "on": _noop(level_join(a, b, bitmap_level=bitmap_level)), "rows": whole, "kept": kept},
        {"method": "tile", "off": _noop(tiles.tile_join(a, b)), "on": _noop(tiles.tile_join(a, b, filter=True)), "rows": whole, "kept": by_tiles},
        {"method": "seed", "on": _noop(seeds.seed_join(a, b)), "rows": whole, "kept": by_seeds},  # its filter is part of the method
    ]


def run(spark: SparkSession, sf_dir: str, workload: str, method: str, few: int = 8, many: int = 32, partitions: int | None = None, phases: bool = False) -> Run:
    """One timed join with its replication factors and, for tiles, candidates before duplicates go."""
    from gridloom.plans.workloads import JOINS

    left, right, eps = JOINS[workload]
    a, b = load_boxes(spark, sf_dir, left), load_boxes(spark, sf_dir, right)
    p = Within(eps=eps) if eps else Overlap()
    na, nb, partitions = a.count(), b.count(), partitions or tiles.partitions_for(a, b)
    out = Run(workload, method, 0, 0.0)
    if method.startswith("tile"):
        t = many if method == "tile_many" else few
        plan = tiles.tile_join(a, b, p, tiles=t, partitions=partitions)
        out.replication_a = tiles.tile_assign(a, t, partitions).count() / max(1, na)
        out.replication_b = tiles.tile_assign(b, t, partitions).count() / max(1, nb)
        out.candidates = tiles.tile_join(a, b, p, tiles=t, partitions=partitions, dedup="none").count()
    elif method == "seed":
        plan = seeds.seed_join(a, b, p, partitions=4 * partitions)
        assigned = seeds.seed_assign(a, seeds.seed_centres(a, 4 * partitions))
        out.replication_b = seeds.seed_replicate(b, seeds.seed_mbrs(assigned)).count() / max(1, nb)
    else:
        plan = level_join(a, b, p, strategy=method.removeprefix("level_") if method.startswith("level_") else "merge")
    start = time.perf_counter()
    out.pairs = plan.count()
    out.seconds = time.perf_counter() - start
    if phases:
        out.phases = phases_of(spark, a, b, method.split("_")[0], eps, few, partitions)
    return out


def comparison(spark: SparkSession, sf_dir: str, workloads: tuple[str, ...] = ("w1", "w2", "w3", "w4", "w5", "w6"), methods: tuple[str, ...] = ("level", "tile", "tile_many", "seed")) -> list[dict]:
    """One row per workload: times as ratios to the level join, and replication, as the experiments report them."""
    rows = []
    for w in workloads:
        found = {m: run(spark, sf_dir, w, m) for m in methods}
        base = found["level"].seconds if "level" in found else None
        row: dict = {"workload": w, "pairs": {r.pairs for r in found.values()}.pop()}
        for m, r in found.items():
            row[m] = {"seconds": round(r.seconds, 2), "ratio": round(r.seconds / base, 2) if base else None, "replication": round(r.replication_b if m == "seed" else r.replication_a + r.replication_b, 3)}
        row["agree"] = len({r.pairs for r in found.values()}) == 1
        rows.append(row)
    return rows


def set_profile(boxes: DataFrame) -> DataFrame:
    """(rows, levels, largest share): what the level relations of a set look like."""
    h = level_histogram(with_level(boxes))
    return h.agg(F.sum("n").alias("rows"), F.count("level").alias("levels"), F.max("share").alias("largest"))


def fanout_profile(a: DataFrame, b: DataFrame, descents: tuple[int | None, ...] = (None, 0, 1, 2, 3, 4)) -> dict[int | None, int]:
    """Slim key copies for each descent of the ancestor strategy."""
    return {c: sum(r["keys"] for r in key_fanout(a, b, descent=c).collect()) for c in descents}
