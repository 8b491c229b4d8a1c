"""Derived geometry: integer boxes on a 2^20 grid, computed from the business tables.

Every fixture is one SQL text for two engines; ``Dialect`` spells the few operations that differ.
All arithmetic is integer (BIGINT), so both engines give the same boxes bit for bit.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

BITS = 20
SIDE = 1 << BITS
LAST = SIDE - 1
# fixed values: constants of the portable uniform hash
_MULT, _SALT = 668265263, 374761393


@dataclass(frozen=True)
class Dialect:
    name: str

    @property
    def spark(self) -> bool:
        return self.name == "spark"

    def div(self, a, b) -> str:
        return f"({a}) div ({b})" if self.spark else f"(({a}) // ({b}))"

    def big(self, n) -> str:
        return f"{n}L" if self.spark else f"{n}::BIGINT"

    def cast(self, e) -> str:
        return f"cast({e} AS BIGINT)"

    def xor(self, a, b) -> str:
        return f"(({a}) ^ ({b}))" if self.spark else f"xor({a}, {b})"

    def shr(self, a, n) -> str:
        return f"shiftright({a}, {n})" if self.spark else f"(({a}) >> {n})"

    def micros(self, ts) -> str:
        return f"unix_micros(cast({ts} AS TIMESTAMP))" if self.spark else f"epoch_us({ts})"

    def days(self, d, since) -> str:
        return f"cast(datediff(cast({d} AS DATE), DATE '{since}') AS BIGINT)" if self.spark else f"cast(date_diff('day', DATE '{since}', cast({d} AS DATE)) AS BIGINT)"

    def item(self, array, k) -> str:
        return f"{array}[{k}]" if self.spark else f"{array}[{k + 1}]"

    def u20(self, k, salt: int) -> str:
        """Uniform number below 2^20 from a key and a salt."""
        m = self.big(1 << 32)
        h1 = f"(({self.cast(k)} * {self.big(_MULT)} + {self.big(salt * _SALT)}) % {m})"
        h2 = f"(({self.xor(h1, self.shr(h1, 15))} * {self.big(_MULT)}) % {m})"
        return f"({self.xor(h2, self.shr(h2, 13))} % {self.big(SIDE)})"


SPARK, DUCK = Dialect("spark"), Dialect("duckdb")


def _square(d: Dialect, salt: int, coverage: float) -> str:
    side = f"cast(floor(sqrt({coverage} / (SELECT count(*) FROM orders)) * {SIDE}) AS BIGINT)"
    at = lambda s: d.div(f"{d.u20('o_orderkey', s)} * ({SIDE} - d)", SIDE)
    return f"SELECT id, xl, yl, xl + d AS xh, yl + d AS yh FROM (SELECT o_orderkey AS id, d, {at(salt)} AS xl, {at(salt + 100)} AS yl FROM orders CROSS JOIN (SELECT {side} AS d) s) q"


def _segments(points: str, group: str, order: str) -> str:
    """Boxes of the lines from each point to the next of its group."""
    return f"""SELECT id, least(x1, x2) AS xl, least(y1, y2) AS yl, greatest(x1, x2) AS xh, greatest(y1, y2) AS yh, x1, y1, x2, y2 FROM (
      SELECT id, x AS x1, y AS y1, lead(x) OVER (PARTITION BY {group} ORDER BY {order}) AS x2, lead(y) OVER (PARTITION BY {group} ORDER BY {order}) AS y2 FROM ({points}) p) q WHERE x2 IS NOT NULL"""


def _road_a(d: Dialect) -> str:
    mean = d.div("sum(cast(round(value * 100) AS BIGINT)) OVER w", "count(*) OVER w")
    mean = f"cast({mean} AS BIGINT)"
    x = d.div(f"({d.micros('ts')} - {d.micros(chr(39) + '2024-01-01' + chr(39) if d.spark else 'TIMESTAMP ' + chr(39) + '2024-01-01' + chr(39))}) * {SIDE}", d.big(30 * 86400 * 1000000))
    points = f"""SELECT event_id AS id, event_type, event_id, least(greatest({x}, 0), {LAST}) AS x, least({d.div(f'm * {SIDE}', 20000)}, {LAST}) AS y FROM (
      SELECT event_id, event_type, ts, {mean} AS m FROM events WINDOW w AS (PARTITION BY event_type ORDER BY event_id ROWS BETWEEN 63 PRECEDING AND CURRENT ROW)) e"""
    return _segments(points, "event_type", "event_id")


def _road_b(d: Dialect) -> str:
    mean = f"cast({d.div('sum(cast(round(o_totalprice * 100) AS BIGINT)) OVER w', 'count(*) OVER w')} AS BIGINT)"
    x = d.div(f"{d.days('o_orderdate', '1995-01-01')} * {SIDE}", 2500)
    points = f"""SELECT o_orderkey AS id, o_orderpriority, o_orderdate, o_orderkey, least({x}, {LAST}) AS x, least({d.div(f'm * {SIDE}', 50000000)}, {LAST}) AS y FROM (
      SELECT o_orderkey, o_orderpriority, o_orderdate, {mean} AS m FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 63 PRECEDING AND CURRENT ROW)) o"""
    return _segments(points, "o_orderpriority", "o_orderdate, o_orderkey")


def shifted(d: Dialect, of: str) -> str:
    """The centre of each box becomes the lower-left corner of a box of the same size."""
    cx, cy = d.div("xl + xh", 2), d.div("yl + yh", 2)
    return f"SELECT id, {cx} AS xl, {cy} AS yl, least({cx} + xh - xl, {LAST}) AS xh, least({cy} + yh - yl, {LAST}) AS yh FROM ({of}) s"


def _triangular(d: Dialect) -> str:
    u = f"({d.u20('o_orderkey', 7)} / {float(SIDE)})"
    level = f"cast(floor(CASE WHEN u < 14.0 / 15.0 THEN 4 + sqrt(210 * u) ELSE 19 - sqrt(15 * (1 - u)) END) AS INT)"
    u = f"cast({u} AS DOUBLE)"
    level = level.replace("14.0 / 15.0", "cast(14 AS DOUBLE) / 15")
    at = lambda s: d.div(f"{d.u20('id', s)} * ({SIDE} - d)", SIDE)
    power = f"cast(pow(2, 20 - l) AS BIGINT)"
    return f"""SELECT id, xl, yl, xl + d - 1 AS xh, yl + d - 1 AS yh FROM (SELECT id, d, {at(8)} AS xl, {at(9)} AS yl FROM (
      SELECT id, {power} AS d FROM (SELECT id, {level} AS l FROM (SELECT o_orderkey AS id, {u} AS u FROM orders) a) b) c) e"""


def _cluster(d: Dialect) -> str:
    half, cut = SIDE // 2, d.big(1 << 38)
    at = lambda s: f"least(greatest({half} + {d.div(f'a{s} * a{s} * a{s}', cut)}, 0), {LAST})"
    return f"""SELECT id, x AS xl, y AS yl, x AS xh, y AS yh FROM (SELECT id, {at(11)} AS x, {at(12)} AS y FROM (
      SELECT o_orderkey AS id, {d.u20('o_orderkey', 11)} - {half} AS a11, {d.u20('o_orderkey', 12)} - {half} AS a12 FROM orders) p) q"""


def _natural_boxes(d: Dialect) -> str:
    x = lambda e: f"least({d.div(f'({e}) * {SIDE}', 2600)}, {LAST})"
    y = lambda e: f"least(cast(floor({e} * {SIDE} / 120000) AS BIGINT), {LAST})"
    day, price = d.days("l_shipdate", "1995-01-01"), "cast(l_extendedprice AS DOUBLE)"
    return f"""SELECT cast(row_number() OVER (ORDER BY l_orderkey, l_partkey, l_suppkey, l_extendedprice) AS BIGINT) AS id, {x(day)} AS xl, {y(f'({price} * (1 - cast(l_discount AS DOUBLE)))')} AS yl,
      {x(f'{day} + cast(l_quantity AS BIGINT)')} AS xh, {y(f'({price} * (1 + cast(l_tax AS DOUBLE)))')} AS yh FROM lineitem WHERE l_linenumber = 1"""


def _part_points(d: Dialect) -> str:
    y = f"least(greatest(cast(floor((cast(p_retailprice AS DOUBLE) - 900) / 100 * {LAST}) AS BIGINT), 0), {LAST})"
    return f"SELECT id, x AS xl, y AS yl, x AS xh, y AS yh FROM (SELECT p_partkey AS id, least({d.div(f'cast(p_size AS BIGINT) * {SIDE}', 51)}, {LAST}) AS x, {y} AS y FROM part) p"


def _document_squares(d: Dialect) -> str:
    at = lambda s: d.div(f"{d.u20('id', s)} * ({SIDE} - d)", SIDE)
    return f"SELECT id, xl, yl, xl + d AS xh, yl + d AS yh FROM (SELECT id, d, {at(21)} AS xl, {at(22)} AS yl FROM (SELECT doc_id AS id, least(4 * n_chars, 262143) AS d FROM documents) a) b"


def _embedding_points(d: Dialect) -> str:
    at = lambda k: f"least(greatest(cast(floor((cast({d.item('embedding', k)} AS DOUBLE) + 1) / 2 * {LAST}) AS BIGINT), 0), {LAST})"
    return f"SELECT id, x AS xl, y AS yl, x AS xh, y AS yh FROM (SELECT vec_id AS id, {at(0)} AS x, {at(1)} AS y FROM embeddings) e"


def sql_of(name: str, d: Dialect) -> str:
    """SQL of a fixture: id, xl, yl, xh, yh (road sets also have the end points x1, y1, x2, y2)."""
    if name in ("sq1", "sq2", "sq3"):
        salt = int(name[2])
        return _square(d, salt, {1: 0.4, 2: 0.9, 3: 1.6}[salt])
    if name.endswith("_shift"):
        return shifted(d, sql_of(name.removesuffix("_shift"), d))
    if name == "left_sq1":
        return f"SELECT * FROM ({sql_of('sq1', d)}) s WHERE xl < {1 << 18}"
    return {"road_a": _road_a, "road_b": _road_b, "tri": _triangular, "cluster": _cluster, "natbox": _natural_boxes, "partpt": _part_points, "docsq": _document_squares, "embpt": _embedding_points}[name](d)


TABLES = {"sq1": "orders", "sq2": "orders", "sq3": "orders", "left_sq1": "orders", "road_a": "events", "road_b": "orders", "tri": "orders", "cluster": "orders", "natbox": "lineitem", "partpt": "part", "docsq": "documents", "embpt": "embeddings"}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The fixture as a DataFrame over its Parquet table."""
    table = TABLES[name.removesuffix("_shift")]
    frame = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    view = f"gridloom_{table}_{abs(hash(sf_dir)) % 10**8}"
    frame.createOrReplaceTempView(view)
    return spark.sql(sql_of(name, SPARK).replace(f"FROM {table}", f"FROM {view}"))


def load_boxes(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return load(spark, sf_dir, name).select("id", "xl", "yl", "xh", "yh")


def duck(name: str) -> str:
    return f"(SELECT id, xl, yl, xh, yh FROM ({sql_of(name, DUCK)}) f_{name})"
