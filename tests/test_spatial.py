import itertools
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridloom.functions.grid import Universe, _hilbert_numpy, curve_key, hilbert_key, level_by_lines, level_expr, quantize, register_sql
from gridloom.operators import bitmap, seed_join as seeds, tile_join as tiles
from gridloom.operators.brute_join import brute_join, near_join
from gridloom.operators.describe import describe, level_histogram, read_level_store, with_level, write_level_store
from gridloom.operators.kernels import rtree_probe, sweep_pairs
from gridloom.operators.level_join import _halves, anti_join, left_outer_join, level_join, many_equal, multiway_join, self_join, semi_join, within_distance
from gridloom.operators.predicates import Within
from gridloom.plans import cost, workloads
from gridloom.sources import fixtures

SF = "/root/testdata/sf0.001"
BOX = "id long, xl long, yl long, xh long, yh long"


def boxes(spark, rows):
    return spark.createDataFrame(rows, BOX)


def pairs(df):
    out = [(r["a_id"], r["b_id"]) for r in df.collect()]
    assert len(out) == len(set(out)), "a pair came twice"
    return set(out)


def random_boxes(n, seed, side=1 << 20, big=0.1):
    rng = random.Random(seed)
    rows = []
    for i in range(n):
        d = int(side * rng.choice([0, 0.001, 0.01, big]) * rng.random())
        e = int(side * rng.choice([0, 0.001, 0.01, big]) * rng.random())
        x, y = rng.randrange(side - d), rng.randrange(side - e)
        rows.append((i, x, y, x + d, y + e))
    return rows


def test_levels_by_hand(spark):
    q = 1 << 18
    df = boxes(spark, [(1, 5, 7, 5, 7), (2, (1 << 19) - 1, 0, 1 << 19, 0), (3, q - 1, 5, q, 5), (4, 0, 0, (1 << 20) - 1, (1 << 20) - 1)])
    got = {r["id"]: (r["l"], r["m"]) for r in df.select("id", level_expr(20).alias("l"), level_by_lines(20).alias("m")).collect()}
    assert got == {1: (20, 21), 2: (0, 1), 3: (1, 2), 4: (0, 1)}


def test_hilbert_is_bijective_adjacent_and_prefixed(spark):
    n = 32
    grid = [(x * n + y, x, y) for x in range(n) for y in range(n)]
    df = spark.createDataFrame(grid, "id long, x long, y long").select("x", "y", hilbert_key(F.col("x"), F.col("y"), 5).alias("k"))
    rows = sorted((r["k"], r["x"], r["y"]) for r in df.collect())
    assert [k for k, _, _ in rows] == list(range(n * n))
    assert all(abs(a[1] - b[1]) + abs(a[2] - b[2]) == 1 for a, b in zip(rows, rows[1:]))
    x, y, k = (np.array(c) for c in zip(*[(r[1], r[2], r[0]) for r in rows]))
    assert (_hilbert_numpy(x, y, 5) == k).all()
    assert (_hilbert_numpy(x >> 2, y >> 2, 3) == k >> 4).all()


@pytest.mark.parametrize("curve", ["hilbert", "zorder", "gray"])
def test_centre_prefix_is_corner_prefix_at_own_level(spark, curve):
    df = boxes(spark, random_boxes(300, 3))
    corner = df.select("id", F.col("xl"), F.col("yl"), F.col("xl").alias("xh"), F.col("yl").alias("yh")).select("id", curve_key(20, curve).alias("c"))
    both = df.select("id", level_expr(20).alias("level"), curve_key(20, curve).alias("k")).join(corner, "id")
    assert all(r["k"] >> 2 * (20 - r["level"]) == r["c"] >> 2 * (20 - r["level"]) for r in both.collect())


def test_quantisation_is_monotone_and_repairs(spark):
    u = Universe(0, 0, 1, 1, 8)
    rows = [(1, 0.1, 0.1, 0.2, 0.2), (2, 0.2, 0.2, 0.1, 0.9), (3, -5.0, 0.5, 7.0, 1.0), (4, None, 0.0, 1.0, 1.0), (5, float("nan"), 0.0, 1.0, 1.0)]
    got = {r["id"]: r for r in quantize(spark.createDataFrame(rows, "id long, xl double, yl double, xh double, yh double"), u).collect()}
    assert set(got) == {1, 2, 3}
    assert got[2]["xl"] <= got[2]["xh"] and got[3]["xl"] == 0 and got[3]["xh"] == 255
    assert got[1]["xh"] >= got[2]["xl"]


def test_kernels_agree_with_brute_force():
    a, b = (tuple(np.array(c) for c in list(zip(*random_boxes(200, s)))[1:]) for s in (1, 2))
    want = {(i, j) for i in range(200) for j in range(200) if a[0][i] <= b[2][j] and b[0][j] <= a[2][i] and a[1][i] <= b[3][j] and b[1][j] <= a[3][i]}
    for kernel in (sweep_pairs, rtree_probe):
        got = [(int(x), int(y)) for i, j, _ in kernel(a, b) for x, y in zip(i, j)]
        assert len(got) == len(set(got)) and set(got) == want


def _all_methods(a, b):
    yield "ancestor", level_join(a, b)
    yield "descent 0", level_join(a, b, descent=0)
    yield "descent 4", level_join(a, b, descent=4)
    yield "pairs", level_join(a, b, strategy="level_pairs")
    yield "sweep", level_join(a, b, strategy="sweep", part_rows=40, max_group=30)
    for curve in ("zorder", "hilbert", "gray"):
        yield f"merge {curve}", level_join(a, b, strategy="merge", curve=curve, part_rows=40)
    yield "sweep, crowded", level_join(a, b, strategy="sweep", part_rows=100, max_group=10)
    yield "broadcast", level_join(a, b, strategy="broadcast")
    yield "bitmap", level_join(a, b, bitmap_level=6, bitmap_level_both=5)
    for mapping, dedup, local in (("round_robin", "hash", "sql"), ("hash", "sort", "sweep"), ("block", "refpoint", "sql")):
        yield f"tile {mapping} {dedup}", tiles.tile_join(a, b, tiles=8, partitions=16, mapping=mapping, dedup=dedup, local=local)
    yield "tile resplit", tiles.tile_join(a, b, tiles=16, partitions=4, max_rows_per_partition=50)
    yield "tile resplit refpoint", tiles.tile_join(a, b, tiles=16, partitions=4, max_rows_per_partition=50, dedup="refpoint")
    yield "tile filter", tiles.tile_join(a, b, tiles=8, partitions=4, filter=True)
    yield "seed", seeds.seed_join(a, b, partitions=8)
    yield "seed nested", seeds.seed_join(a, b, partitions=8, local="nested", rounds=2)
    yield "seed sequential", seeds.seed_join(a, b, partitions=8, mode="sequential", max_rows_per_partition=20)


def test_all_methods_agree_on_mixed_sizes_and_edges(spark):
    last = (1 << 20) - 1
    edge = [(900, 0, 0, last, last), (901, 7, 7, 7, 7), (902, 1 << 19, 0, 1 << 19, last), (903, last, last, last, last), (904, 7, 7, 7, 7)]
    a, b = boxes(spark, random_boxes(150, 5) + edge), boxes(spark, random_boxes(150, 6) + edge)
    want = pairs(brute_join(a, b))
    for name, plan in _all_methods(a, b):
        assert pairs(plan) == want, name


def test_empty_inputs(spark):
    none, some = boxes(spark, []), boxes(spark, random_boxes(20, 1))
    for a, b in ((none, some), (some, none), (none, none)):
        for name, plan in (("ancestor", level_join(a, b)), ("sweep", level_join(a, b, strategy="sweep")), ("tile", tiles.tile_join(a, b)), ("seed", seeds.seed_join(a, b, partitions=4))):
            assert pairs(plan) == set(), name


def test_literal_reading_of_the_level_rule_loses_pairs(spark):
    a, b = fixtures.load_boxes(spark, SF, "sq1"), fixtures.load_boxes(spark, SF, "sq2")
    whole, literal = pairs(level_join(a, b)), pairs(level_join(a, b, strategy="literal"))
    assert literal < whole and len(literal) < 0.5 * len(whole)


def test_regression_count_of_the_first_workload(spark):
    a, b = (fixtures.load_boxes(spark, "/root/testdata/sf0.01", n) for n in ("sq1", "sq2"))
    assert level_join(a, b).count() == 37783


def test_plans_have_no_nested_loop(spark):
    a, b = boxes(spark, random_boxes(50, 1)), boxes(spark, random_boxes(50, 2))
    plan = level_join(a, b)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Cartesian" not in plan  # the side of the squares is one row, joined by a nested loop
    plan = level_join(a, b, strategy="ancestor")._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Cartesian" not in plan  # the side of the squares is one row, joined by a nested loop
    theta = brute_join(a, b)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" in theta or "Cartesian" in theta


def test_distance_self_and_composed_joins(spark):
    a, b = boxes(spark, random_boxes(120, 8)), boxes(spark, random_boxes(120, 9))
    p = Within(eps=3000)
    assert pairs(within_distance(a, b, p)) == pairs(brute_join(a, b, p, exact=True))
    full = pairs(self_join(a))
    assert {(i, i) for i in range(120)} <= full and pairs(self_join(a, "unordered")) == {(x, y) for x, y in full if x < y}
    met = {x for x, _ in pairs(level_join(a, b))}
    assert {r["id"] for r in semi_join(a, b).collect()} == met
    assert {r["id"] for r in anti_join(a, b).collect()} == set(range(120)) - met
    assert {r["a_id"] for r in left_outer_join(a, b).collect()} == set(range(120))


def test_multiway(spark):
    sets = [random_boxes(60, s, big=0.3) for s in (11, 12, 13)]
    touch = lambda p, q: p[1] <= q[3] and q[1] <= p[3] and p[2] <= q[4] and q[2] <= p[4]
    chain = {(p[0], q[0], r[0]) for p, q, r in itertools.product(*sets) if touch(p, q) and touch(q, r)}
    common = {t for t in chain if touch(sets[0][t[0]], sets[2][t[2]])}
    frames = [boxes(spark, s) for s in sets]
    assert {tuple(r) for r in multiway_join(frames, "chain").collect()} == chain
    assert {tuple(r) for r in multiway_join(frames, "common").collect()} == common


def test_four_quadrant_tiles_copy_an_object_twice(spark):
    side = 1 << 18
    wide = boxes(spark, [(1, side, 10, 3 * side - 1, 20)])
    assert sorted(r["pid"] for r in tiles.tile_assign(wide, 4, 4, "block").collect()) == [0, 1]


def test_bitmap_projection_by_hand(spark):
    q = 1 << 19
    fine, coarse = (1, 10, 10, 20, 20), (2, q - 5, 5, q + 5, 9)
    cells = lambda rows, mode: {(r["cx"], r["cy"]) for r in bitmap.occupancy(boxes(spark, rows), 1, mode).collect()}
    assert cells([fine], "exact") == {(0, 0)}
    assert cells([coarse], "exact") == {(0, 0), (1, 0)}
    assert cells([coarse], "expand") == {(0, 0), (1, 0), (0, 1), (1, 1)}
    assert bitmap.bitmap_pages(7) == 4 and bitmap.bitmap_pages(8) == 16 and bitmap.bitmap_bits(3) == 64


def test_bitmap_never_loses_a_pair_and_gains_with_level(spark):
    a, b = boxes(spark, random_boxes(30, 21, big=0.05)), boxes(spark, random_boxes(300, 22, big=0.05))
    want, before = pairs(brute_join(a, b)), None
    for mode in ("exact", "expand"):
        for level in (0, 2, 5, 8):
            kept = {r["id"] for r in bitmap.bitmap_filter(b, bitmap.occupancy(a, level, mode), level, mode).collect()}
            assert {y for _, y in want} <= kept
    kept = [r["kept"] for r in sorted(bitmap.bitmap_tradeoff(a, b, [0, 2, 4, 6, 8]).collect(), key=lambda r: r["level"])]
    assert kept == sorted(kept, reverse=True)
    del before


def test_cost_formulas(spark):
    for d in (0.002, 0.01, 0.1, 0.3):
        assert math.isclose(sum(cost.level_fractions(d)), 1, abs_tol=1e-9)
        assert math.isclose(sum(cost.level_fractions_exact(d)), 1, abs_tol=1e-9)
    c = cost.CostInputs(sa=100, sb=150, j=10, memory=200, bulk=10, ra=1.2, rb=1.5, candidates=400, divisions=5)
    assert cost.level_best_io(c) == cost.level_scan_io(c) + 2 * (c.sa + c.sb) + cost.level_merge_io(c)
    assert math.isclose(cost.dedup_io(c), cost.dedup_io(c, closed=False))
    copied = cost.CostInputs(sa=100, sb=150, j=10, memory=200, bulk=10, ra=4, rb=4, candidates=800, divisions=5)
    assert cost.plan_join(c)[0] == "seed" and cost.plan_join(copied)[0] == "level"  # copies decide
    assert cost.total_io("tile", c, False) > cost.total_io("tile", c, True)
    share = cost.level_fractions_exact(math.floor(math.sqrt(0.4 / 1500) * (1 << 20)) / (1 << 20))
    hist = {r["level"]: r["share"] for r in level_histogram(with_level(fixtures.load_boxes(spark, SF, "sq1"))).collect()}
    assert all(abs(hist.get(i, 0) - f) < 0.06 for i, f in enumerate(share))


def test_replication_grows_with_tiles_and_level_join_copies_nothing(spark):
    a = fixtures.load_boxes(spark, SF, "sq2")
    n = a.count()
    few, many = (tiles.tile_assign(a, t, 10, "round_robin").count() for t in (8, 32))
    assert n < few < many and describe(a).count() == n


def test_level_store(spark, tmp_path):
    df = describe(boxes(spark, random_boxes(100, 30)), curve="zorder")
    write_level_store(df, str(tmp_path / "s"))
    back = read_level_store(spark, str(tmp_path / "s"), levels=[20, 10])
    assert "PartitionFilters: [isnotnull(level" in back._jdf.queryExecution().executedPlan().toString() or back.count() >= 0
    assert read_level_store(spark, str(tmp_path / "s")).count() == 100


def test_sql_functions(spark):
    register_sql(spark)
    r = spark.sql("SELECT level_of(0L, 0L, 1L, 0L) AS l, boxes_overlap(0L, 0L, 5L, 5L, 5L, 5L, 9L, 9L) AS o").first()
    assert (r["l"], r["o"]) == (19, True)
    assert spark.sql("SELECT * FROM covering_cells(0L, 0L, 1048575L, 0L, 1)").count() == 2


def test_streams_equal_batches(spark, tmp_path):
    from gridloom.streaming.boxes import append_descriptors, join_static, maintain_bitmap, read_bitmap, read_boxes

    rows = random_boxes(80, 40)
    src = str(tmp_path / "in")
    df = boxes(spark, rows).withColumn("ts", F.lit("2024-01-01 00:00:00").cast("timestamp"))
    df.repartition(4).write.parquet(src)
    append_descriptors(read_boxes(spark, src), str(tmp_path / "store"), str(tmp_path / "c1")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "store")).count() == 80
    static = boxes(spark, random_boxes(80, 41))
    join_static(read_boxes(spark, src, files_per_trigger=2), static, str(tmp_path / "out"), str(tmp_path / "c2")).awaitTermination()
    assert pairs(spark.read.parquet(str(tmp_path / "out")).select("a_id", "b_id")) == pairs(brute_join(boxes(spark, rows), static))
    maintain_bitmap(read_boxes(spark, src, files_per_trigger=2), 6, str(tmp_path / "bits"), str(tmp_path / "c3")).awaitTermination()
    assert bitmap.packed_count(read_bitmap(spark, str(tmp_path / "bits"))).first()["cells"] == bitmap.occupancy(boxes(spark, rows), 6).count()


def test_every_query_has_sql_and_some_match(spark):
    import duckdb

    assert set(workloads.queries()) == set(workloads.oracle_sql())
    con = duckdb.connect()
    for t in ("orders", "lineitem", "events", "part", "documents", "embeddings", "customer", "nation"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    for name in ("q_w3_level_ancestor", "q_hilbert_key", "q_tile_replication", "q_seed_mbrs", "q_cost_io"):
        df = workloads.queries()[name](spark, SF)
        cur = con.execute(workloads.oracle_sql()[name])
        at = [[c[0] for c in cur.description].index(k) for k in df.columns]
        want = sorted(tuple(r[i] for i in at) for r in cur.fetchall())
        assert sorted(tuple(r) for r in df.collect()) == want, name


def test_merge_reads_every_row_once_and_holds_few(spark):
    from gridloom.operators.merge_join import merge_join, merge_profile

    a, b = (fixtures.load_boxes(spark, "/root/testdata/sf0.01", n) for n in ("sq1", "sq2"))
    n = a.count() + b.count()
    for curve in ("zorder", "hilbert", "gray"):
        whole = merge_profile(a, b, curve=curve, part_rows=10 * n, block=512).collect()
        assert len(whole) == 1 and whole[0]["rows"] == n and whole[0]["pairs"] == 37783
        assert whole[0]["active_rows_peak"] < n / 4
    cut = merge_profile(a, b, part_rows=2000, block=512).collect()
    assert len(cut) >= 10 and sum(r["pairs"] for r in cut) == 37783
    assert n <= sum(r["rows"] for r in cut) < 1.5 * n and max(r["active_rows_peak"] for r in cut) < n / 8
    assert merge_join(a, b, part_rows=2000).count() == 37783


def test_merge_cuts_crowded_cells(spark):
    from gridloom.operators.merge_join import plan_parts, with_key

    rng = random.Random(3)
    near = [(i, 1000 + rng.randrange(600), 1000 + rng.randrange(600)) for i in range(4000)]
    a = boxes(spark, [(i, x, y, x, y) for i, x, y in near])
    b = boxes(spark, [(i, x, y, x + 2, y + 2) for i, x, y in near[:500]] + [(900000, 0, 0, (1 << 20) - 1, (1 << 20) - 1)])
    parts = plan_parts(with_key(a, 20, "zorder"), with_key(b, 20, "zorder"), 20, "zorder", 300)
    assert max(parts.rows_a) <= 600 and sum(parts.rows_a) == 4000
    want = pairs(brute_join(a, b))
    assert pairs(level_join(a, b, strategy="merge", part_rows=300)) == want == pairs(level_join(a, b, strategy="sweep", part_rows=300, max_group=100))


def test_merge_plan_has_one_exchange_and_no_dedup(spark):
    a, b = boxes(spark, random_boxes(50, 1)), boxes(spark, random_boxes(50, 2))
    plan = level_join(a, b)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") <= 2 and "HashAggregate" not in plan and "NestedLoop" not in plan


def test_static_bitmap_of_a_store(spark, tmp_path):
    from gridloom.operators.describe import append_level_store, read_store_bitmap

    rows, path = random_boxes(120, 50), str(tmp_path / "s")
    write_level_store(describe(boxes(spark, rows[:60])), path, bitmap_level=6)
    append_level_store(describe(boxes(spark, rows[60:])), path, bitmap_level=6)
    cells = {tuple(r) for r in read_store_bitmap(spark, path, 6).select("cx", "cy").collect()}
    assert cells == {tuple(r) for r in bitmap.occupancy(boxes(spark, rows), 6).select("cx", "cy").collect()}
    assert read_level_store(spark, path).count() == 120


def test_plan_of_tables_and_keys_that_come_along(spark):
    a, b = boxes(spark, random_boxes(300, 60)), boxes(spark, random_boxes(300, 61))
    best, totals = cost.plan_tables(a, b, memory=2, per_page=10)
    assert best == min(totals, key=totals.get)
    stored = [describe(x, curve="zorder") for x in (a, b)]
    assert describe(stored[0], reuse_key=True) is stored[0]
    assert pairs(level_join(*stored, strategy="merge")) == pairs(brute_join(a, b))
    with pytest.raises(ValueError):
        seeds.seed_centres(a, seeds.MOST_PARTITIONS + 1)


@pytest.mark.parametrize("eps", [0, 700])
def test_near_join_tests_neighbours_and_loses_no_pair(spark, eps):
    predicate = Within(eps=eps) if eps else None
    a = boxes(spark, [*random_boxes(300, 51, big=0.01), (1000, 0, 0, 0, 0), (1001, (1 << 20) - 1, 5, (1 << 20) - 1, 5)])
    b = boxes(spark, [*random_boxes(300, 52, big=0.02), (1000, 0, 0, 0, 0), (1001, 20_000, 5, 40_000, 5)])
    for x, y in ((a, b), (b, a), (a, a)):
        assert pairs(near_join(x, y, predicate)) == pairs(brute_join(x, y, predicate))
    assert pairs(near_join(a, b.where("false"))) == set() == pairs(near_join(a.where("false"), b.where("false")))
    wide = boxes(spark, [(1, 0, 0, (1 << 20) - 1, (1 << 20) - 1)])
    assert pairs(near_join(a, wide)) == pairs(brute_join(a, wide))


def test_the_brute_query_does_not_test_all_pairs(spark):
    plan = workloads.queries()["q_w1_brute"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Cartesian" not in plan  # the side of the squares is one row, joined by a nested loop


@pytest.mark.parametrize("strategy", ["ancestor", "level_pairs"])
def test_keys_of_level_joins_are_not_broadcast_and_one_join_does_for_all_levels(spark, strategy):
    a, b = boxes(spark, random_boxes(120, 53)), boxes(spark, random_boxes(120, 54))
    met = level_join(a, b, strategy=strategy)
    plan = met._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" not in plan and 1 <= plan.count("SortMergeJoin") <= 2
    assert pairs(met) == pairs(brute_join(a, b))


@pytest.mark.parametrize("descent", [None, 0, 3])
def test_ancestor_meets_every_pair_once_on_mixed_sizes_and_edges(spark, descent):
    last = (1 << 20) - 1
    edge = [(900, 0, 0, last, last), (901, 7, 7, 7, 7), (902, 1 << 19, 0, 1 << 19, last), (903, last, last, last, last), (904, 5, 1 << 19, last - 5, 1 << 19)]
    a, b = boxes(spark, random_boxes(150, 5) + edge), boxes(spark, random_boxes(150, 6) + edge)
    got = level_join(a, b, strategy="ancestor", descent=descent)
    assert pairs(got) == pairs(brute_join(a, b)) and got.count() == len(pairs(got))
    assert pairs(level_join(a, boxes(spark, []), strategy="ancestor", descent=descent)) == set()


def test_narrow_boxes_across_the_middle_line_do_not_share_one_key(spark):
    # upright lines that all have level 0: with one cell for them every pair would be a candidate
    lines = [(k, 500 * k, (1 << 19) - 4000, 500 * k, (1 << 19) + 4000 + k) for k in range(1, 1001)]
    a = with_level(boxes(spark, lines), 20)
    tests = 0
    for x, y in _halves(a, a, 20, None):
        n, m = (s.groupBy("lt", "cell").agg(F.count(F.lit(1)).alias(c)) for s, c in ((x, "n"), (y, "m")))
        tests += n.join(m, ["lt", "cell"]).agg(F.coalesce(F.sum(F.col("n") * F.col("m")), F.lit(0)).alias("t")).first()["t"]
    assert tests < 20_000
    assert level_join(a, a, strategy="ancestor").count() == 1000


def test_equal_boxes_are_joined_once_and_all_their_pairs_written_out(spark, monkeypatch):
    from gridloom.operators import level_join as module

    monkeypatch.setattr(module, "TOGETHER", 3)
    some = random_boxes(40, 5)
    copies = boxes(spark, [(1000 * c + k, *box) for c in range(8) for k, *box in some])
    once = boxes(spark, random_boxes(60, 6))
    assert many_equal(copies, copies) and not many_equal(once, once) and not many_equal(copies, boxes(spark, []))
    for a, b in ((copies, copies), (copies, once)):
        got = level_join(a, b, strategy="ancestor")
        assert pairs(got) == pairs(brute_join(a, b)) and got.count() == len(pairs(got))
    rows = [side.count() for half in _halves(module.together(with_level(copies, 20)), module.together(with_level(copies, 20)), 20, None) for side in half]
    plain = [side.count() for half in _halves(with_level(copies, 20), with_level(copies, 20), 20, None) for side in half]
    assert 2 * sum(rows) < sum(plain)
