"""Registered queries of the spatial joins and their DuckDB counterparts."""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from gridloom.functions.grid import CORNERS, curve_key, gray_key, hilbert_key, level_expr, zorder_key
from gridloom.operators import bitmap, seed_join as seeds, tile_join as tiles
from gridloom.operators.brute_join import near_join
from gridloom.operators.describe import ancestor_cells, append_level_store, coverage, describe, level_histogram, mbr_agg, read_level_store, read_store_bitmap, scale_boxes, shift_boxes, with_level, window_query, write_level_store
from gridloom.operators.level_join import anti_join, left_outer_join, level_join, multiway_join, refine, self_join, semi_join, within_distance
from gridloom.operators.predicates import Adjacent, Contains, Inside, Overlap, Within, segments_cross
from gridloom.plans import cost
from gridloom.sources.fixtures import BITS, DUCK, LAST, SIDE, duck, load, load_boxes, sql_of

#: workload: first set, second set, distance in grid units
JOINS = {
    "w1": ("sq1", "sq2", 0), "w2": ("sq2", "sq3", 0), "w3": ("road_a", "road_a_shift", 0), "w4": ("road_b", "road_b_shift", 0),
    "w5": ("tri", "tri", 0), "w6": ("cluster", "cluster", 64), "w6_fine": ("cluster", "cluster", 1), "w7": ("road_a", "road_b", 0),
    "w9_points": ("partpt", "natbox", 0), "w9_docs": ("docsq", "docsq", 0), "w11": ("natbox", "natbox", 0),
}
_BOX = "a.xl - {e} <= b.xh AND b.xl - {e} <= a.xh AND a.yl - {e} <= b.yh AND b.yl - {e} <= a.yh"


def _predicate(eps: int):
    return Within(eps=eps) if eps else Overlap()


def _methods() -> dict:
    return {
        "level_merge": lambda a, b, p: level_join(a, b, p, "merge"),
        "level_merge_hilbert": lambda a, b, p: level_join(a, b, p, "merge", curve="hilbert"),
        "level_merge_gray": lambda a, b, p: level_join(a, b, p, "merge", curve="gray"),
        "level_ancestor": lambda a, b, p: level_join(a, b, p, "ancestor"),
        "level_sweep": lambda a, b, p: level_join(a, b, p, "sweep"),
        "level_broadcast": lambda a, b, p: level_join(a, b, p, "broadcast"),
        "level_pairs": lambda a, b, p: level_join(a, b, p, "level_pairs"),
        "level_prefix_only": lambda a, b, p: level_join(a, b, p, "ancestor", descent=0),
        # partitions by the formula, for a buffer of a tenth of both inputs
        "tile": lambda a, b, p: tiles.tile_join(a, b, p, tiles=8, mapping="round_robin"),
        "tile_many": lambda a, b, p: tiles.tile_join(a, b, p, tiles=32, mapping="round_robin"),
        "tile_buffer": lambda a, b, p: tiles.tile_join(a, b, p, tiles=32, memory_rows=4000, max_rows_per_partition=4000),
        "tile_equijoin": lambda a, b, p: tiles.tile_join(a, b, p, tiles=8, partitions=64, mapping="round_robin", local="sql"),
        "tile_sweep_sort": lambda a, b, p: tiles.tile_join(a, b, p, tiles=16, partitions=16, mapping="hash", dedup="sort"),
        "tile_block": lambda a, b, p: tiles.tile_join(a, b, p, tiles=16, partitions=16, mapping="block"),
        "tile_refpoint": lambda a, b, p: tiles.tile_join(a, b, p, tiles=32, partitions=64, mapping="hash", dedup="refpoint"),
        "tile_repartitioned": lambda a, b, p: tiles.tile_join(a, b, p, tiles=64, partitions=8, mapping="hash", max_rows_per_partition=1500),
        "seed_batch": lambda a, b, p: seeds.seed_join(a, b, p),
        "seed_rounds": lambda a, b, p: seeds.seed_join(a, b, p, partitions=40, rounds=2, max_rows_per_partition=1000),
        "seed_nested": lambda a, b, p: seeds.seed_join(a, b, p, partitions=40, local="nested"),
        "seed_sequential": lambda a, b, p: seeds.seed_join(a, b, p, partitions=40, mode="sequential"),
        "brute": lambda a, b, p: near_join(a, b, p),
    }


_EVERYWHERE = ("level_merge", "level_ancestor", "level_sweep", "tile", "tile_many", "seed_batch")


def _join_query(workload: str, method: str):
    left, right, eps = JOINS[workload]

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _methods()[method](load_boxes(spark, sf_dir, left), load_boxes(spark, sf_dir, right), _predicate(eps))

    return run


def _join_sql(workload: str) -> str:
    left, right, eps = JOINS[workload]
    return f"SELECT a.id AS a_id, b.id AS b_id FROM {duck(left)} a JOIN {duck(right)} b ON {_BOX.format(e=eps)}"


def _pairs_sql(workload: str) -> str:
    return f"({_join_sql(workload)})"


_W1 = JOINS["w1"][:2]


def _two(spark, sf_dir, names=_W1):
    return tuple(load_boxes(spark, sf_dir, n) for n in names)


# levels and keys in SQL: the automaton as a recursive query, other curves by bit loops
_LEVEL = f"({BITS} - CASE WHEN (xor(xl, xh) | xor(yl, yh)) = 0 THEN 0 ELSE length(ltrim(bin(xor(xl, xh) | xor(yl, yh)), '0')) END)::INT"
_CENTRE = "SELECT id, (xl + xh) >> 1 AS x, (yl + yh) >> 1 AS y FROM {of}"
_INTERLEAVE = " | ".join(f"(((x >> {i}) & 1) << {2 * i + 1}) | (((y >> {i}) & 1) << {2 * i})" for i in range(BITS))


def _hilbert_sql(of: str) -> str:
    return f"""
WITH RECURSIVE c AS ({_CENTRE.format(of=of)}),
walk AS (
  SELECT id, x, y, {BITS - 1} AS i, 0::BIGINT AS f, 0::BIGINT AS s, 0::BIGINT AS d FROM c
  UNION ALL
  SELECT id, x, y, i - 1, xor(f, p & (1 - q)), xor(s, 1 - q), d * 4 + xor(3 * p, q) FROM (
    SELECT id, x, y, i, f, s, d, CASE WHEN s = 1 THEN xor((y >> i) & 1, f) ELSE xor((x >> i) & 1, f) END AS p,
      CASE WHEN s = 1 THEN xor((x >> i) & 1, f) ELSE xor((y >> i) & 1, f) END AS q FROM walk WHERE i >= 0) t
)
SELECT id, d AS key FROM walk WHERE i = -1"""


def _prefix_xor_sql() -> str:
    v = "v"
    steps = "SELECT id, v FROM z"
    for n in (1, 2, 4, 8, 16, 32):
        steps = f"SELECT id, xor(v, v >> {n}) AS v FROM ({steps}) g{n}"
    return steps


def _tile_sql(of: str, t: int, d: int, mapping: str) -> str:
    """Distinct (id, pid) of a set's copies."""
    pid = {"round_robin": f"(ty * {t} + tx) % {d}", "block": f"(ty * {int(d**0.5)} // {t}) * {int(d**0.5)} + tx * {int(d**0.5)} // {t}"}[mapping]
    return f"SELECT DISTINCT id, ({pid})::INT AS pid FROM (SELECT id, unnest(range((xl * {t}) >> {BITS}, ((xh * {t}) >> {BITS}) + 1)) AS tx, yl, yh FROM {duck(of)} s) a, LATERAL (SELECT unnest(range((yl * {t}) >> {BITS}, ((yh * {t}) >> {BITS}) + 1)) AS ty) b"


def _cells_sql(of: str, level: int) -> str:
    down = BITS - level
    return f"SELECT DISTINCT cx, cy FROM (SELECT unnest(range(xl >> {down}, (xh >> {down}) + 1)) AS cx, yl, yh FROM {duck(of)} s) a, LATERAL (SELECT unnest(range(yl >> {down}, (yh >> {down}) + 1)) AS cy) b"


def _kept_sql(a: str, b: str, level: int) -> str:
    down = BITS - level
    return f"SELECT DISTINCT b.id FROM {duck(b)} b JOIN ({_cells_sql(a, level)}) m ON m.cx BETWEEN b.xl >> {down} AND b.xh >> {down} AND m.cy BETWEEN b.yl >> {down} AND b.yh >> {down}"


def _tile_replication(spark, sf_dir):
    out = None
    for name in ("sq1", "sq2", "sq3", "tri", "road_a", "road_b"):
        boxes = load_boxes(spark, sf_dir, name)
        n = boxes.agg(F.count(F.lit(1)).alias("n"))
        for t in (8, 32):
            copies = tiles.tile_assign(boxes, t, 10, "round_robin").agg(F.count(F.lit(1)).alias("copies"))
            row = copies.crossJoin(n).select(F.lit(name).alias("name"), F.lit(t).alias("tiles"), "n", "copies")
            out = row if out is None else out.unionByName(row)
    return out


def _tile_replication_sql() -> str:
    rows = [f"SELECT '{n}' AS name, {t} AS tiles, (SELECT count(*) FROM {duck(n)} x) AS n, (SELECT count(*) FROM ({_tile_sql(n, t, 10, 'round_robin')}) y) AS copies" for n in ("sq1", "sq2", "sq3", "tri", "road_a", "road_b") for t in (8, 32)]
    return " UNION ALL ".join(rows)


# the sampled centres in SQL
_HASHED = "(id * 668265263 + 374761393) % 4294967296"


def _seed_sql() -> str:
    h1 = "((id * 668265263::BIGINT + 374761393::BIGINT) % 4294967296::BIGINT)"
    h2 = f"((xor({h1}, {h1} >> 15) * 668265263::BIGINT) % 4294967296::BIGINT)"
    h = f"xor({h2}, {h2} >> 13)"
    return f"""
a AS (SELECT * FROM {duck('sq1')}), b AS (SELECT * FROM {duck('sq2')}),
drawn AS (SELECT xl + xh AS cx2, yl + yh AS cy2, row_number() OVER (ORDER BY {h}, id) - 1 AS pid FROM a),
centres AS (SELECT * FROM drawn WHERE pid < 40),
assigned AS (SELECT a.id, a.xl, a.yl, a.xh, a.yh, arg_min(c.pid, (a.xl + a.xh - c.cx2) ** 2 + (a.yl + a.yh - c.cy2) ** 2 + c.pid * 1e-9)::INT AS pid FROM a CROSS JOIN centres c GROUP BY ALL),
mbrs AS (SELECT pid, min(xl) AS pxl, min(yl) AS pyl, max(xh) AS pxh, max(yh) AS pyh FROM assigned GROUP BY pid)"""


def _assigned(spark, sf_dir):
    a = load_boxes(spark, sf_dir, "sq1")
    return seeds.seed_assign(a, seeds.seed_centres(a, 40))


def _nations(spark, sf_dir):
    """Overlapping order squares counted by the nation of the first order's customer."""
    pairs = level_join(*_two(spark, sf_dir))
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_custkey")
    customer = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_nationkey")
    nation = spark.read.parquet(f"{sf_dir}/nation.parquet").select("n_nationkey", "n_name")
    counted = pairs.groupBy("a_id").agg(F.count(F.lit(1)).alias("k"))
    joined = counted.join(orders, F.col("a_id") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    return joined.groupBy("n_name").agg(F.sum("k").alias("pairs"))


def _area_topk(spark, sf_dir):
    """The twenty pairs with the largest common area."""
    a, b = _two(spark, sf_dir)
    met = level_join(a, b).join(a.alias("a"), F.col("a_id") == F.col("a.id")).join(b.alias("b"), F.col("b_id") == F.col("b.id"))
    area = (F.least("a.xh", "b.xh") - F.greatest("a.xl", "b.xl")) * (F.least("a.yh", "b.yh") - F.greatest("a.yl", "b.yl"))
    return met.select("a_id", "b_id", area.alias("area")).orderBy(F.desc("area"), "a_id", "b_id").limit(20)


def _late(spark, sf_dir):
    """Payload columns come back only for pairs: price sums of overlapping orders."""
    pairs = level_join(*_two(spark, sf_dir))
    price = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_orderpriority")
    return pairs.join(price, F.col("a_id") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("pairs"), F.countDistinct("b_id").alias("partners"))


def _priced(frame: DataFrame, ddl: str, rows_of) -> DataFrame:
    """Cost formulas on measured sizes: the rows that each row of ``frame`` gives."""
    types = {"double": pa.float64(), "int": pa.int32(), "string": pa.string()}
    schema = pa.schema([(n, types[t]) for n, t in (c.split() for c in ddl.split(", "))])

    def run(batches):
        for b in batches:
            rows = [dict(zip(schema.names, row, strict=True)) for r in b.to_pylist() for row in rows_of(r)]
            yield pa.RecordBatch.from_pylist(rows, schema=schema)

    return frame.mapInArrow(run, ddl)


def _sides(spark, sf_dir) -> DataFrame:
    """The sides of the squares of ``tri``, as shares of the grid's: powers of two, so fractions come out exact."""
    return load_boxes(spark, sf_dir, "tri").select(((F.col("xh") - F.col("xl") + 1) / SIDE).alias("d")).distinct()


_SIDES_SQL = f"SELECT DISTINCT (xh - xl + 1)::DOUBLE / {SIDE} AS d FROM {duck('tri')} t"
_COPIES = "sum(((xh * {t} >> 20) - (xl * {t} >> 20) + 1) * ((yh * {t} >> 20) - (yl * {t} >> 20) + 1))"


def _measured(spark, sf_dir) -> DataFrame:
    """na, ra, nb, rb: rows of ``tri`` and of ``sq2``, and their copies to 8 x 8 tiles for each row."""
    a, b = (load_boxes(spark, sf_dir, n).agg(F.count("xl").alias(f"n{k}"), (F.expr(_COPIES.format(t=8)) / F.count("xl")).alias(f"r{k}")) for k, n in (("a", "tri"), ("b", "sq2")))
    return a.crossJoin(b)


def _cost_inputs(r: dict) -> cost.CostInputs:
    pages = lambda n, per: float(math.ceil(n / per))
    return cost.CostInputs(sa=pages(r["na"], 150), sb=pages(r["nb"], 100), j=pages(r["nb"], 500), memory=250, bulk=5, ra=r["ra"], rb=r["rb"], candidates=pages(r["nb"], 375), divisions=10)


_MEASURED_SQL = "SELECT ceil(na / 150.0)::DOUBLE AS sa, ceil(nb / 100.0)::DOUBLE AS sb, ceil(nb / 500.0)::DOUBLE AS j, 250.0::DOUBLE AS m, 5.0::DOUBLE AS b, ra, rb, ceil(nb / 375.0)::DOUBLE AS c, 10 AS d FROM " + ", ".join(
    f"(SELECT count(xl) AS n{k}, ({_COPIES.format(t=8)})::DOUBLE / count(xl) AS r{k} FROM {duck(n)} x) {k}" for k, n in (("a", "tri"), ("b", "sq2"))
)


def _level_fractions(spark, sf_dir):
    return _priced(_sides(spark, sf_dir), "d double, level int, share double", lambda r: [(r["d"], i, f) for i, f in enumerate(cost.level_fractions(r["d"]))])


def _level_fractions_sql() -> str:
    return f"""
WITH s AS ({_SIDES_SQL}), k AS (SELECT d, ceil(-log2(d))::INT AS k FROM s), l AS (SELECT d, k, unnest(range(0, k + 1))::INT AS level FROM k)
SELECT d, level, CASE WHEN level = 0 THEN d * (2 - d) WHEN level = k THEN (1 - 0.5::DOUBLE * pow(2, k) * d) ** 2 ELSE pow(2, level) * d * (1 - 0.75::DOUBLE * pow(2, level) * d) END AS share FROM l"""


def _inside(spark, sf_dir):
    rows_of = lambda r: [(r["d"], j, cost.inside_fraction(r["d"], j), cost.replicated_fraction(r["d"], j)) for j in range(8) if r["d"] <= 2.0**-j]
    return _priced(_sides(spark, sf_dir), "d double, j int, inside double, copied double", rows_of)


def _io(spark, sf_dir):
    def rows_of(r):
        c = _cost_inputs(r)
        rows = [("level_scan", cost.level_scan_io(c)), ("level_merge", cost.level_merge_io(c)), ("level_best", cost.level_best_io(c)), ("level_worst", cost.level_worst_io(c)), ("key_cpu", cost.key_cpu(c)), ("tile_partition", cost.tile_partition_io(c)), ("tile_join_fit", cost.tile_join_io_fit(c)), ("tile_repartition", cost.tile_repartition_io(c)), ("dedup", cost.dedup_io(c)), ("seed_build", cost.seed_build_io(c)), ("seed_second", cost.seed_second_io(c)), ("seed_join_fit", cost.seed_join_io_fit(c)), ("seed_join_nested", cost.seed_join_io_nested(c))]
        return [(n, round(float(v), 6)) for n, v in rows]

    return _priced(_measured(spark, sf_dir), "part string, pages double", rows_of)


def _passes_sql(pages: str, fan: str, slack: str = " - 1e-12") -> str:
    return f"(CASE WHEN {pages} <= 1 THEN 1 ELSE greatest(1, ceil(ln({pages}) / ln({fan}){slack})) END)"


def _dedup_sql(c: str, j: str, m: str, fan: str) -> str:
    return f"CASE WHEN {c} <= {m} THEN {c} + {j} ELSE 2 * {j} * ({c}) / {m} * (1 - pow({fan}, -{_passes_sql(c, fan, '')})) / (1 - 1 / {fan}) END"


def _io_sql() -> str:
    parts = {
        "level_scan": "2 * sa + 2 * sb", "level_merge": "sa + sb + j", "level_best": "5 * sa + 5 * sb + j",
        "level_worst": f"3 * sa + 3 * sb + 2 * {_passes_sql('sa', '(m / b)')} * sa + 2 * {_passes_sql('sb', '(m / b)')} * sb + j", "key_cpu": "0.00001 * (sa + sb) * 100",
        "tile_partition": "(1 + ra) * sa + (1 + rb) * sb", "tile_join_fit": "ra * sa + rb * sb + c", "tile_repartition": "(1 + ra) * ra * sa / 2 + (1 + rb) * rb * sb / 2",
        "dedup": _dedup_sql("c", "j", "m", "(m / b)"), "seed_build": "d + 2 * sa", "seed_second": "(1 + rb) * sb", "seed_join_fit": "sa + rb * sb + j",
        "seed_join_nested": "d * ((sa / d) / m * (rb * sb / d) + sa / d)",
    }
    return f"WITH p AS ({_MEASURED_SQL}) " + " UNION ALL ".join(f"SELECT '{n}' AS part, round(({e})::DOUBLE, 6) AS pages FROM p" for n, e in parts.items())


def _sort_costs(spark, sf_dir):
    """Sorting the levels of uniform squares of each side, and joining re-split tile partitions."""
    ddl = "d double, part string, pages double"

    def of_side(r):
        c, levels = _cost_inputs(r), cost.level_fractions(r["d"])
        return [(r["d"], n, round(float(cost.level_sort_io(c, levels, levels, as_printed=printed)), 6)) for n, printed in (("level_sort", False), ("level_sort_printed", True))]

    measured = _measured(spark, sf_dir)
    once = _priced(measured, ddl, lambda r: [(0.0, "tile_join_repartitioned", round(float(cost.tile_join_io_repartitioned(_cost_inputs(r))), 6))])
    return _priced(_sides(spark, sf_dir).crossJoin(F.broadcast(measured)), ddl, of_side).unionByName(once)


def _sort_costs_sql() -> str:
    return f"""
WITH p AS ({_MEASURED_SQL}), f AS (SELECT d, level, s * share AS n FROM ({_level_fractions_sql()}) x, (SELECT unnest([sa, sb]) AS s FROM p) y), io AS (SELECT d, level, {_passes_sql('n', '50.0::DOUBLE')} * n AS pages FROM f)
SELECT d, 'level_sort' AS part, round(2 * sum(pages), 6) AS pages FROM io GROUP BY d
UNION ALL SELECT d, 'level_sort_printed', round(2 * sum(pages) FILTER (WHERE level > 0), 6) FROM io GROUP BY d
UNION ALL SELECT 0.0::DOUBLE, 'tile_join_repartitioned', round(((1 + ra) * ra * sa / 2 + (1 + rb) * rb * sb / 2 + c)::DOUBLE, 6) FROM p"""


def _store(spark, name: str) -> str:
    """A fresh folder for a level store: in the cluster's shared folder, or a temporary one where none is set."""
    import tempfile
    import uuid

    root = spark.conf.get("spark.checkpoint.dir", None) or "file://" + tempfile.mkdtemp(prefix="gridloom-store-")
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def _appended_store(spark, sf_dir):
    """One half of a set written as a level store, the other appended; rows and key ranges by level."""
    boxes, path = describe(load_boxes(spark, sf_dir, "tri"), curve="zorder"), _store(spark, "levels")
    write_level_store(boxes.where("id % 2 = 0"), path)
    append_level_store(boxes.where("id % 2 <> 0"), path)
    return read_level_store(spark, path).groupBy("level").agg(F.count(F.lit(1)).alias("n"), F.min("key").alias("low"), F.max("key").alias("high"))


def _static_bitmap(spark, sf_dir):
    """The second input filtered by the bitmap that is kept beside the first one's store."""
    a, b = _two(spark, sf_dir, ("left_sq1", "sq2"))
    path, half = _store(spark, "bitmap"), F.col("id") % 2 == 0
    described = describe(a, curve="zorder")
    write_level_store(described.where(half), path, bitmap_level=7)
    append_level_store(described.where(~half), path, bitmap_level=7)
    return bitmap.bitmap_filter(b, read_store_bitmap(spark, path, 7), 7)


def _stored_keys(spark, sf_dir):
    """Keys made once, when the sets were stored: the merge takes level and key as they are."""
    paths = []
    for name in _W1:
        paths.append(_store(spark, name))
        write_level_store(describe(load_boxes(spark, sf_dir, name), curve="zorder"), paths[-1])
    return level_join(*(read_level_store(spark, p) for p in paths), strategy="merge")


def _area_sums(spark, sf_dir):
    """Common area with all partners, summed for each entity."""
    a, b = _two(spark, sf_dir)
    met = level_join(a, b).join(a.alias("a"), F.col("a_id") == F.col("a.id")).join(b.alias("b"), F.col("b_id") == F.col("b.id"))
    area = (F.least("a.xh", "b.xh") - F.greatest("a.xl", "b.xl")) * (F.least("a.yh", "b.yh") - F.greatest("a.yl", "b.yl"))
    return met.groupBy("a_id").agg(F.sum(area).alias("area"))


def _load_percentiles(spark, sf_dir):
    """How evenly a mapping spreads the copies: mean and exact percentiles of the partitions' rows."""
    loads = tiles.tile_loads(load_boxes(spark, sf_dir, "sq1"), 32, 16, "round_robin")
    return loads.agg(F.round(F.avg("rows"), 6).alias("mean"), *[F.round(F.expr(f"percentile(rows, {q})"), 6).alias(f"p{int(100 * q)}") for q in (0.1, 0.5, 0.9)], F.max("rows").alias("most"))


def _densest(spark, sf_dir):
    cells = load_boxes(spark, sf_dir, "cluster").groupBy(F.shiftright("xl", 12).alias("cx"), F.shiftright("yl", 12).alias("cy")).agg(F.count(F.lit(1)).alias("n"))
    return cells.orderBy(F.desc("n"), "cx", "cy").limit(20)


_TILES = (1, 8, 32, 128)


def _compare(spark, sf_dir):
    """Totals of the methods for the self join of ``tri``, with its copies at four tile counts."""
    def rows_of(r):
        rows = []
        for t in _TILES:
            pages, j, ra = float(math.ceil(r["n"] / 150)), float(math.ceil(r["n"] / 750)), r[f"c{t}"] / r["n"]
            c = cost.CostInputs(sa=pages, sb=pages, j=j, memory=200, bulk=5, ra=ra, rb=ra, candidates=j * ra, divisions=40)
            best, totals = cost.plan_join(c)
            rows.append((round(ra, 9), best, *[round(float(totals[m]), 6) for m in ("level", "tile", "seed")]))
        return rows

    counted = load_boxes(spark, sf_dir, "tri").agg(F.count("xl").alias("n"), *[F.expr(_COPIES.format(t=t)).alias(f"c{t}") for t in _TILES])
    return _priced(counted, "r double, best string, level double, tile double, seed double", rows_of)


def _compare_sql() -> str:
    counted = " UNION ALL ".join(f"SELECT ceil(count(xl) / 150.0)::DOUBLE AS s, ceil(count(xl) / 750.0)::DOUBLE AS j, ({_COPIES.format(t=t)})::DOUBLE / count(xl) AS r FROM {duck('tri')} x" for t in _TILES)
    return f"""
WITH r AS ({counted}),
t AS (SELECT r, 10 * s + j AS level, (2 * (1 + r) * s + 2 * r * s + j * r + {_dedup_sql('(j * r)', 'j', '200', '40.0::DOUBLE')})::DOUBLE AS tile, (40 + 2 * s + (1 + r) * s + s + r * s + j)::DOUBLE AS seed FROM r)
SELECT round(r, 9) AS r, CASE WHEN level <= tile AND level <= seed THEN 'level' WHEN tile <= seed THEN 'tile' ELSE 'seed' END AS best,
  round(level, 6) AS level, round(tile, 6) AS tile, round(seed, 6) AS seed FROM t"""


def _foundation() -> dict:
    """name: (query, SQL)."""
    q: dict = {}
    q["q_describe_levels"] = (lambda s, d: describe(load_boxes(s, d, "sq1")).select("id", *CORNERS, "level"), f"SELECT id, xl, yl, xh, yh, {_LEVEL} AS level FROM {duck('sq1')}")
    q["q_hilbert_key"] = (lambda s, d: describe(load_boxes(s, d, "tri")).select("id", "key"), _hilbert_sql(duck("tri")))
    q["q_hilbert_key_table"] = (lambda s, d: describe(load_boxes(s, d, "tri"), fast=True).select("id", "key"), _hilbert_sql(duck("tri")))
    q["q_zorder_key"] = (lambda s, d: load_boxes(s, d, "tri").select("id", curve_key(BITS, "zorder").alias("key")), f"WITH c AS ({_CENTRE.format(of=duck('tri'))}) SELECT id, {_INTERLEAVE} AS key FROM c")
    q["q_gray_key"] = (lambda s, d: load_boxes(s, d, "tri").select("id", curve_key(BITS, "gray").alias("key")), f"WITH c AS ({_CENTRE.format(of=duck('tri'))}), z AS (SELECT id, {_INTERLEAVE} AS v FROM c) SELECT id, v AS key FROM ({_prefix_xor_sql()}) t")
    q["q_level_histogram"] = (
        lambda s, d: level_histogram(with_level(load_boxes(s, d, "tri"))).select("level", "n", F.round("share", 9).alias("share")),
        f"SELECT level, count(*) AS n, round(count(*) / (SELECT count(*) FROM {duck('tri')})::DOUBLE, 9) AS share FROM (SELECT {_LEVEL} AS level FROM {duck('tri')}) x GROUP BY level",
    )
    q["q_coverage"] = (
        lambda s, d: coverage(load_boxes(s, d, "sq2")).select(F.round("coverage", 9).alias("coverage")),
        f"SELECT round(sum((xh - xl)::DOUBLE * (yh - yl)) / ((max(xh) - min(xl))::DOUBLE * (max(yh) - min(yl))), 9) AS coverage FROM {duck('sq2')}",
    )
    q["q_cell_prefix"] = (
        lambda s, d: load_boxes(s, d, "sq1").select(F.shiftright(curve_key(BITS, "zorder"), 2 * (BITS - 5)).alias("cell")).groupBy("cell").agg(F.count(F.lit(1)).alias("n")),
        f"WITH c AS ({_CENTRE.format(of=duck('sq1'))}) SELECT ({_INTERLEAVE}) >> {2 * (BITS - 5)} AS cell, count(*) AS n FROM c GROUP BY 1",
    )
    q["q_window_query"] = (lambda s, d: window_query(load_boxes(s, d, "sq1"), 100000, 200000, 400000, 500000), f"SELECT * FROM {duck('sq1')} WHERE xl <= 400000 AND xh >= 100000 AND yl <= 500000 AND yh >= 200000")
    q["q_shift"] = (lambda s, d: shift_boxes(load_boxes(s, d, "road_b"), LAST), f"SELECT * FROM {duck('road_b_shift')}")
    return q


def _around() -> dict:
    q: dict = {}
    w1, kept7 = _pairs_sql("w1"), _kept_sql("left_sq1", "sq2", 7)
    q["q_self_unordered"] = (lambda s, d: self_join(load_boxes(s, d, "tri"), "unordered"), f"SELECT * FROM {_pairs_sql('w5')} WHERE a_id < b_id")
    three = " AND ".join(f"{x}.xl <= {y}.xh AND {y}.xl <= {x}.xh AND {x}.yl <= {y}.yh AND {y}.yl <= {x}.yh" for x, y in (("a", "b"), ("b", "c")))
    ends = " AND a.xl <= c.xh AND c.xl <= a.xh AND a.yl <= c.yh AND c.yl <= a.yh"
    tables = f"{duck('sq1')} a, {duck('sq2')} b, {duck('sq3')} c"
    q["q_multiway_chain"] = (lambda s, d: multiway_join([load_boxes(s, d, n) for n in ("sq1", "sq2", "sq3")], "chain"), f"SELECT a.id AS id_1, b.id AS id_2, c.id AS id_3 FROM {tables} WHERE {three}")
    q["q_multiway_common"] = (lambda s, d: multiway_join([load_boxes(s, d, n) for n in ("sq1", "sq2", "sq3")], "common"), f"SELECT a.id AS id_1, b.id AS id_2, c.id AS id_3 FROM {tables} WHERE {three}{ends}")
    points = f"{duck('cluster')} a, {duck('cluster')} b"
    q["q_within_eps_refined"] = (
        lambda s, d: within_distance(load_boxes(s, d, "cluster"), load_boxes(s, d, "cluster"), Within(eps=64)),
        f"SELECT a.id AS a_id, b.id AS b_id FROM {points} WHERE {_BOX.format(e=64)} AND (a.xl - b.xl) * (a.xl - b.xl) + (a.yl - b.yl) * (a.yl - b.yl) <= 4096",
    )
    q["q_embedding_eps"] = (
        lambda s, d: within_distance(load_boxes(s, d, "embpt"), load_boxes(s, d, "embpt"), Within(eps=4096)),
        f"SELECT a.id AS a_id, b.id AS b_id FROM {duck('embpt')} a, {duck('embpt')} b WHERE (a.xl - b.xl) * (a.xl - b.xl) + (a.yl - b.yl) * (a.yl - b.yl) <= 4096::BIGINT * 4096",
    )
    turn = lambda p, r, i: f"sign((({p}.x2 - {p}.x1) * ({r}.y{i} - {p}.y1) - ({p}.y2 - {p}.y1) * ({r}.x{i} - {p}.x1))::DOUBLE)"
    roads = f"({sql_of('road_a', DUCK)}) a, ({sql_of('road_b', DUCK)}) b"
    q["q_segments_refined"] = (
        lambda s, d: (lambda a, b: refine(level_join(a, b), a, b, segments_cross("a", "b")))(load(s, d, "road_a"), load(s, d, "road_b")),
        f"SELECT a.id AS a_id, b.id AS b_id FROM {roads} WHERE {_BOX.format(e=0)} AND {turn('a', 'b', 1)} * {turn('a', 'b', 2)} <= 0 AND {turn('b', 'a', 1)} * {turn('b', 'a', 2)} <= 0",
    )
    q["q_adjacent"] = (
        lambda s, d: within_distance(*_two(s, d), Adjacent(eps=500)),
        f"SELECT a.id AS a_id, b.id AS b_id FROM {duck('sq1')} a, {duck('sq2')} b WHERE {_BOX.format(e=500)} AND NOT (a.xl < b.xh AND b.xl < a.xh AND a.yl < b.yh AND b.yl < a.yh)",
    )
    q["q_point_in_box"] = (
        lambda s, d: within_distance(load_boxes(s, d, "natbox"), load_boxes(s, d, "partpt"), Contains()),
        f"SELECT a.id AS a_id, b.id AS b_id FROM {duck('natbox')} a, {duck('partpt')} b WHERE a.xl <= b.xl AND b.xh <= a.xh AND a.yl <= b.yl AND b.yh <= a.yh",
    )
    q["q_box_in_box"] = (
        lambda s, d: within_distance(load_boxes(s, d, "tri"), load_boxes(s, d, "sq1"), Inside()),
        f"SELECT a.id AS a_id, b.id AS b_id FROM {duck('tri')} a, {duck('sq1')} b WHERE b.xl <= a.xl AND a.xh <= b.xh AND b.yl <= a.yl AND a.yh <= b.yh",
    )
    q["q_semi"] = (lambda s, d: semi_join(*_two(s, d)), f"SELECT * FROM {duck('sq1')} WHERE id IN (SELECT a_id FROM {w1} p)")
    q["q_anti"] = (lambda s, d: anti_join(*_two(s, d)), f"SELECT * FROM {duck('sq1')} WHERE id NOT IN (SELECT a_id FROM {w1} p)")
    q["q_left_outer"] = (lambda s, d: left_outer_join(*_two(s, d)), f"SELECT x.id AS a_id, p.b_id FROM {duck('sq1')} x LEFT JOIN {w1} p ON x.id = p.a_id")
    q["q_bitmap_exact"] = (lambda s, d: bitmap.occupancy(load_boxes(s, d, "left_sq1"), 7), _cells_sql("left_sq1", 7))
    q["q_bitmap_expand"] = (
        lambda s, d: bitmap.occupancy(load_boxes(s, d, "left_sq1"), 7, "expand"),
        f"SELECT DISTINCT cx, cy FROM (SELECT unnest(range(((xl >> 13) >> g) << g, ((((xl >> 13) >> g) << g) + (1::BIGINT << g)))) AS cx, yl, g FROM (SELECT xl, yl, greatest(7 - {_LEVEL}, 0) AS g FROM {duck('left_sq1')}) l) a, LATERAL (SELECT unnest(range(((yl >> 13) >> g) << g, ((((yl >> 13) >> g) << g) + (1::BIGINT << g)))) AS cy) b",
    )
    q["q_bitmap_packed"] = (lambda s, d: bitmap.packed_count(bitmap.merge_packed(bitmap.occupancy_packed(bitmap.occupancy(load_boxes(s, d, "sq1"), 9)))), f"SELECT count(*) AS cells FROM ({_cells_sql('sq1', 9)}) c")
    q["q_bitmap_filter"] = (lambda s, d: (lambda a, b: bitmap.bitmap_filter(b, bitmap.occupancy(a, 7), 7))(*_two(s, d, ("left_sq1", "sq2"))), f"SELECT * FROM {duck('sq2')} WHERE id IN ({kept7})")
    q["q_bitmap_tradeoff"] = (
        lambda s, d: bitmap.bitmap_tradeoff(*_two(s, d, ("left_sq1", "sq2")), levels=[2, 4, 6, 8, 10]),
        " UNION ALL ".join(f"SELECT {n} AS level, {4**n}::BIGINT AS bits, (SELECT count(*) FROM ({_kept_sql('left_sq1', 'sq2', n)}) k) AS kept" for n in (2, 4, 6, 8, 10)),
    )
    filtered = f"SELECT a.id AS a_id, b.id AS b_id FROM {duck('left_sq1')} a JOIN {duck('sq2')} b ON {_BOX.format(e=0)}"
    q["q_filtered_level"] = (lambda s, d: level_join(*_two(s, d, ("left_sq1", "sq2")), bitmap_level=8), filtered)
    q["q_filtered_level_both"] = (lambda s, d: level_join(*_two(s, d, ("left_sq1", "sq2")), bitmap_level=8, bitmap_level_both=8), filtered)
    q["q_filtered_tile"] = (lambda s, d: tiles.tile_join(*_two(s, d, ("left_sq1", "sq2")), filter=True), filtered)
    q["q_filtered_seed"] = (lambda s, d: seeds.seed_join(*_two(s, d, ("left_sq1", "sq2"))), filtered)
    q["q_tile_replication"] = (_tile_replication, _tile_replication_sql())
    for m in ("round_robin", "block"):
        q[f"q_tile_loads_{m}"] = (lambda s, d, m=m: tiles.tile_loads(load_boxes(s, d, "sq1"), 16, 16, m), f"SELECT pid, count(*) AS rows FROM ({_tile_sql('sq1', 16, 16, m)}) t GROUP BY pid")
    q["q_dedup_counts"] = (
        lambda s, d: tiles.tile_join(*_two(s, d), tiles=32, partitions=10, mapping="round_robin", dedup="none").agg(F.count(F.lit(1)).alias("candidates"), F.countDistinct("a_id", "b_id").alias("pairs")),
        f"SELECT count(*) AS candidates, (SELECT count(*) FROM {w1} p) AS pairs FROM ({_tile_sql('sq1', 32, 10, 'round_robin')}) ta JOIN ({_tile_sql('sq2', 32, 10, 'round_robin')}) tb USING (pid) JOIN {w1} w ON w.a_id = ta.id AND w.b_id = tb.id",
    )
    q["q_seed_assign_batch"] = (lambda s, d: _assigned(s, d).select("id", "pid"), f"WITH {_seed_sql()} SELECT id, pid FROM assigned")
    q["q_seed_mbrs"] = (lambda s, d: seeds.seed_mbrs(_assigned(s, d)), f"WITH {_seed_sql()} SELECT * FROM mbrs")
    q["q_seed_replication"] = (
        lambda s, d: seeds.seed_replicate(load_boxes(s, d, "sq2"), seeds.seed_mbrs(_assigned(s, d))).groupBy("pid").agg(F.count(F.lit(1)).alias("rows")),
        f"WITH {_seed_sql()} SELECT pid, count(*) AS rows FROM b JOIN mbrs ON xl <= pxh AND pxl <= xh AND yl <= pyh AND pyl <= yh GROUP BY pid",
    )
    q["q_cost_level_fractions"] = (_level_fractions, _level_fractions_sql())
    q["q_cost_inside_fraction"] = (
        _inside,
        f"WITH s AS ({_SIDES_SQL}), t AS (SELECT d, j FROM s, (SELECT unnest(range(0, 8))::INT AS j) k WHERE d <= pow(2, -j)) SELECT d, j, 1 - d * pow(2, j + 1) + d * d * pow(2, 2 * j) AS inside, d * pow(2, j + 1) - d * d * pow(2, 2 * j) AS copied FROM t",
    )
    q["q_cost_io"] = (_io, _io_sql())
    q["q_cost_sort"] = (_sort_costs, _sort_costs_sql())
    q["q_w10_stored_keys"] = (_stored_keys, _join_sql("w1"))
    centred = f"WITH c AS (SELECT id, {_LEVEL} AS level, (xl + xh) >> 1 AS x, (yl + yh) >> 1 AS y FROM {duck('tri')})"
    q["q_store_append"] = (_appended_store, f"{centred}, k AS (SELECT level, {_INTERLEAVE} AS key FROM c) SELECT level, count(*) AS n, min(key) AS low, max(key) AS high FROM k GROUP BY level")
    q["q_bitmap_static"] = (_static_bitmap, f"SELECT * FROM {duck('sq2')} WHERE id IN ({kept7})")
    partners = f"(SELECT count(*) FROM {duck('sq2')} b WHERE EXISTS (SELECT 1 FROM {duck('left_sq1')} a WHERE {_BOX.format(e=0)}))"
    q["q_bitmap_quality"] = (
        lambda s, d: bitmap.bitmap_quality(*_two(s, d, ("left_sq1", "sq2")), levels=[2, 4, 6, 8]),
        " UNION ALL ".join(f"SELECT {n} AS level, {4**n}::BIGINT AS bits, k AS kept, round(k / (SELECT count(*) FROM {duck('sq2')} t)::DOUBLE, 9) AS kept_frac, k - {partners} AS false_keep FROM (SELECT count(*) AS k FROM ({_kept_sql('left_sq1', 'sq2', n)}) k) x" for n in (2, 4, 6, 8)),
    )
    for method, join in (("level", lambda a, b: level_join(a, b)), ("tile", lambda a, b: tiles.tile_join(a, b)), ("seed", lambda a, b: seeds.seed_join(a, b))):
        q[f"q_unfiltered_{method}"] = (lambda s, d, join=join: join(*_two(s, d, ("left_sq1", "sq2"))), filtered)
    q["q_scale"] = (lambda s, d: scale_boxes(load_boxes(s, d, "sq1"), 1.5, LAST), f"SELECT id, xl, yl, least(xl + floor((xh - xl) * 1.5::DOUBLE)::BIGINT, {LAST}) AS xh, least(yl + floor((yh - yl) * 1.5::DOUBLE)::BIGINT, {LAST}) AS yh FROM {duck('sq1')}")
    q["q_ancestor_cells"] = (lambda s, d: ancestor_cells(load_boxes(s, d, "sq1"), top=2), f"SELECT id, up::INT AS level, xl >> ({BITS} - up)::INT AS cx, yl >> ({BITS} - up)::INT AS cy FROM (SELECT *, unnest(range(2, l + 1)) AS up FROM (SELECT *, {_LEVEL} AS l FROM {duck('sq1')}) z WHERE l >= 2) y")
    q["q_mbr_by_level"] = (lambda s, d: mbr_agg(with_level(load_boxes(s, d, "tri")), "level"), f"SELECT {_LEVEL} AS level, min(xl) AS xl, min(yl) AS yl, max(xh) AS xh, max(yh) AS yh FROM {duck('tri')} GROUP BY 1")
    q["q_load_percentiles"] = (
        _load_percentiles,
        f"SELECT round(avg(rows), 6) AS mean, round(quantile_cont(rows, 0.1), 6) AS p10, round(quantile_cont(rows, 0.5), 6) AS p50, round(quantile_cont(rows, 0.9), 6) AS p90, max(rows) AS most FROM (SELECT pid, count(*) AS rows FROM ({_tile_sql('sq1', 32, 16, 'round_robin')}) t GROUP BY pid) l",
    )
    q["q_area_per_entity"] = (
        _area_sums,
        f"SELECT a.id AS a_id, sum((least(a.xh, b.xh) - greatest(a.xl, b.xl)) * (least(a.yh, b.yh) - greatest(a.yl, b.yl)))::BIGINT AS area FROM {duck('sq1')} a JOIN {duck('sq2')} b ON {_BOX.format(e=0)} GROUP BY 1",
    )
    q["q_densest_cells"] = (_densest, f"SELECT xl >> 12 AS cx, yl >> 12 AS cy, count(*) AS n FROM {duck('cluster')} GROUP BY 1, 2 ORDER BY n DESC, cx, cy LIMIT 20")
    q["q_cost_compare"] = (_compare, _compare_sql())
    q["q_pairs_per_entity"] = (lambda s, d: level_join(*_two(s, d)).groupBy("a_id").agg(F.count(F.lit(1)).alias("pairs")), f"SELECT a_id, count(*) AS pairs FROM {w1} p GROUP BY a_id")
    q["q_overlap_area_topk"] = (
        _area_topk,
        f"SELECT a.id AS a_id, b.id AS b_id, (least(a.xh, b.xh) - greatest(a.xl, b.xl)) * (least(a.yh, b.yh) - greatest(a.yl, b.yl)) AS area FROM {duck('sq1')} a JOIN {duck('sq2')} b ON {_BOX.format(e=0)} ORDER BY area DESC, a_id, b_id LIMIT 20",
    )
    q["q_density_rollup"] = (
        lambda s, d: with_level(load_boxes(s, d, "tri")).select("level", F.shiftright("xl", 18).alias("cx"), F.shiftright("yl", 18).alias("cy")).rollup("level", "cx", "cy").agg(F.count(F.lit(1)).alias("n")),
        f"SELECT level, cx, cy, count(*) AS n FROM (SELECT {_LEVEL} AS level, xl >> 18 AS cx, yl >> 18 AS cy FROM {duck('tri')}) t GROUP BY ROLLUP (level, cx, cy)",
    )
    q["q_pairs_by_nation"] = (_nations, f"SELECT n_name, count(*) AS pairs FROM {w1} p JOIN orders ON a_id = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
    q["q_late_materialise"] = (_late, f"SELECT o_orderpriority, count(*) AS pairs, count(DISTINCT b_id) AS partners FROM {w1} p JOIN orders ON a_id = o_orderkey GROUP BY o_orderpriority")
    return q


def _all() -> dict:
    found = _foundation() | _around()
    for w in JOINS:
        names = _methods() if w == "w1" else _EVERYWHERE
        for m in names:
            found[f"q_{w}_{m}"] = (_join_query(w, m), _join_sql(w))
    found["q_w5_tile_refpoint"] = (_join_query("w5", "tile_refpoint"), _join_sql("w5"))
    return found


def queries() -> dict:
    return {name: run for name, (run, _) in _all().items()}


def oracle_sql() -> dict:
    return {name: sql for name, (_, sql) in _all().items() if sql}
