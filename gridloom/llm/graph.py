"""Connected components of an edge table, by label passing with pointer jumping, without hot tasks."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from gridloom.llm.common import materialize, workspace

#: A key with a share of 1 / HOT_KEYS of all rows is hot; so at most as many keys are.
HOT_KEYS = 4_096
HOT_ROWS = 64
#: Nodes of one union-find, and edges that are brought together for the second forest.
FOREST_NODES, FOREST_EDGES = 1 << 18, 200_000


def hot_keys(rows: DataFrame, key: str) -> DataFrame:
    """(key) of the hot keys of a materialised table: HOT_KEYS rows at most, from partial counts."""
    least = max(HOT_ROWS, -(-rows.count() // HOT_KEYS))
    return rows.where(F.col(key).isNotNull()).groupBy(key).agg(F.count(F.lit(1)).alias("_rows")).where(F.col("_rows") >= least).select(key)


def look_up(rows: DataFrame, key: str, table: DataFrame, hot: DataFrame) -> DataFrame:
    """``rows`` with the columns of ``table`` (one row a key): hot keys by broadcast, the others by an equi-join.

    Rows without a partner go. ``hot`` comes from ``hot_keys``, so what is broadcast is bounded.
    """
    few = F.broadcast(table.join(F.broadcast(hot), key, "left_semi"))
    return rows.join(few, key).unionByName(rows.join(F.broadcast(hot), key, "left_anti").join(table, key))


def local_forest(edges: DataFrame) -> DataFrame:
    """(x, y): for the edges of each partition, one edge from every node to the smallest node it is connected with.

    The same components from fewer edges: at most one for a node of the partition. The union-find holds
    FOREST_NODES nodes at most; a larger partition gives several forests.
    """
    schema = pa.schema([("x", pa.int64()), ("y", pa.int64())])

    def run(batches):
        parent: dict[int, int] = {}

        def root(v: int) -> int:
            while (p := parent.get(v, v)) != v:
                parent[v] = parent.get(p, p)
                v = p
            return v

        def forest():
            nodes = [v for v in parent if root(v) != v]
            out = pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array([root(v) for v in nodes], pa.int64())], schema=schema)
            parent.clear()
            return out

        for b in batches:
            for x, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                p, q = root(x), root(y)
                parent.setdefault(x, x), parent.setdefault(y, y)
                if p != q:
                    parent[max(p, q)] = min(p, q)
            if len(parent) >= FOREST_NODES:
                yield forest()
        if parent:
            yield forest()

    return edges.mapInArrow(run, "x long, y long")


def connected_components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root) for every node of an edge; root is the smallest node of its component.

    Each round a node takes the smallest label among its neighbours', then the label of its label;
    the tables of a round are written to the shared folder. Nothing is collected but the number of
    labels that changed. A node with very many neighbours and a label with very many nodes are looked
    up by broadcast: neither is a shuffle key of many rows.
    """
    spark = edges.sparkSession
    folder = workspace(spark, "components")
    few = materialize(local_forest(edges.select(F.col(a).cast("long").alias("x"), F.col(b).cast("long").alias("y")).where("x <> y")), f"{folder}/forest")
    # once more over bounded shares of what is left: files are read together, nothing is shuffled
    both = local_forest(few.coalesce(-(-few.count() // FOREST_EDGES) or 1))
    both = materialize(both.unionByName(both.select(F.col("y").alias("x"), F.col("x").alias("y"))).distinct(), f"{folder}/edges")
    centres = materialize(hot_keys(both, "y"), f"{folder}/centres")
    labels = materialize(both.groupBy("x").agg(F.min("y").alias("m")).select(F.col("x").alias("node"), F.least("x", "m").alias("root")), f"{folder}/labels0")
    step = 0
    while True:
        step += 1
        near = look_up(both, "y", labels.select(F.col("node").alias("y"), "root"), centres).groupBy("x").agg(F.min("root").alias("m"))
        better = labels.join(near, F.col("node") == F.col("x"), "left").select("node", F.col("root").alias("old"), F.least("root", F.coalesce("m", "root")).alias("root"))
        better = materialize(better, f"{folder}/near{step}")
        crowded = materialize(hot_keys(better, "root"), f"{folder}/crowded{step}")
        # every label is a node, so it has a row
        jumped = look_up(better, "root", better.select(F.col("node").alias("root"), F.col("root").alias("far")), crowded)
        jumped = materialize(jumped.select("node", "old", F.least("root", "far").alias("root")), f"{folder}/labels{step}")
        labels = jumped.select("node", "root")
        if jumped.where("root <> old").isEmpty():
            return labels


def least_of_group(rows: DataFrame, group: str, value: str, into: str) -> DataFrame:
    """A materialised table with the smallest ``value`` of each row's group (null for rows without a group)."""
    least = rows.where(F.col(group).isNotNull()).groupBy(group).agg(F.min(value).alias(into))
    least = materialize(least, workspace(rows.sparkSession, "least") + "/l")
    named = look_up(rows, group, least, hot_keys(rows, group))
    return named.unionByName(rows.where(F.col(group).isNull()).withColumn(into, F.lit(None).cast(dict(least.dtypes)[into])))
