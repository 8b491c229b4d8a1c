import numpy as np
import pytest

from gridloom.operators import seed_join as seeds, tile_join as tiles
from gridloom.operators.kernels import PackedTree, strip_pairs
from gridloom.operators.level_join import level_join, within_distance
from gridloom.operators.predicates import Contains, Inside
from tests.test_spatial import boxes, pairs, random_boxes


def overlapping(a, b):
    return {(p[0], q[0]) for p in a for q in b if p[1] <= q[3] and q[1] <= p[3] and p[2] <= q[4] and q[2] <= p[4]}


@pytest.mark.parametrize("big", [0.0001, 0.01, 0.3])
def test_strips_and_tree_in_pieces_meet_every_pair_once(big, monkeypatch):
    monkeypatch.setattr("gridloom.operators.kernels._BLOCK", 256)
    rows = [random_boxes(1500, s, big=big) for s in (1, 2)]
    a, b = (tuple(np.array(c, np.int32) for c in list(zip(*r))[1:]) for r in rows)
    for found in (strip_pairs(a, b), PackedTree(a).probe(b)):
        found = [(i, j, n) for i, j, n in found]
        got = [p for i, j, _ in found for p in zip(i.tolist(), j.tolist())]
        assert len(got) == len(set(got)) and set(got) == overlapping(*rows)
        assert max(n for _, _, n in found) <= 256 + 2 * 1500


def test_groups_are_streams_and_pairs_need_no_exchange(spark):
    edge = [(9000, 0, 0, (1 << 20) - 1, (1 << 20) - 1), (9001, 7, 7, 7, 7), (9002, 7, 7, 7, 7)]
    rows = [random_boxes(400, s) + edge for s in (5, 6)]
    a, b = (boxes(spark, r) for r in rows)
    for join in (tiles.tile_join(a, b, tiles=8, partitions=10, mapping="round_robin"), seeds.seed_join(a, b, partitions=8), level_join(a, b, strategy="sweep", part_rows=100, max_group=30)):
        plan = join._jdf.queryExecution().executedPlan().toString()
        assert "MapInArrow" in plan and "CoGroups" not in plan  # a cogroup holds a group's rows and all its pairs
        assert pairs(join) == overlapping(*rows)
    plan = tiles.tile_join(a, b)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "HashAggregate" not in plan


def test_containment_needs_no_second_step(spark):
    edge = [(9000, 0, 0, (1 << 20) - 1, (1 << 20) - 1), (9001, 7, 7, 7, 7), (9002, 7, 7, 9, 9)]
    rows = [random_boxes(400, s) + edge for s in (7, 8)]
    a, b = (boxes(spark, r) for r in rows)
    inside = lambda p, q: q[1] <= p[1] and p[3] <= q[3] and q[2] <= p[2] and p[4] <= q[4]
    for predicate, test in ((Inside(), inside), (Contains(), lambda p, q: inside(q, p))):
        want = {(p[0], q[0]) for p in rows[0] for q in rows[1] if test(p, q)}
        got = within_distance(a, b, predicate, part_rows=60)
        assert pairs(got) == want and len(want) > 400
        assert "Join" not in got._jdf.queryExecution().executedPlan().toString()  # overlapping pairs are not looked up again
        assert pairs(within_distance(a, b, predicate, strategy="ancestor")) == want


def test_crowded_groups_are_cut_by_place(spark):
    edge = [(9000, 0, 0, (1 << 20) - 1, (1 << 20) - 1), (9001, 7, 7, 7, 7), (9002, 7, 7, 9, 9)]
    rows = [random_boxes(600, s, big=0.01) + edge for s in (9, 10)]
    a, b = (boxes(spark, r) for r in rows)
    assigned = seeds.seed_assign(a, seeds.seed_centres(a, 4))
    cut = seeds.seed_cut(assigned, 20)
    assert cut.count() == 603
    copies = seeds.seed_replicate(b, seeds.seed_mbrs(cut))
    assert copies.count() < 5 * 603  # sent to all cuts, each row would come some 30 times
    for join in (seeds.seed_join(a, b, partitions=4, rounds=2, max_rows_per_partition=20), seeds.seed_join(a, b, partitions=4, local="nested"), tiles.tile_join(a, b, tiles=8, partitions=10, local="sql"), tiles.tile_join(a, b, tiles=8, partitions=10, local="sql", dedup="hash")):
        assert pairs(join) == overlapping(*rows)
    plan = tiles.tile_join(a, b, tiles=8, partitions=10, local="sql")._jdf.queryExecution().executedPlan().toString()
    assert "cx" in plan  # place alone would test all rows of a place against each other
