"""The experiment networks on the given tables, each as nodes, links, rings, a ring tree and its ancestors, built once a session."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meshagg.operators import deploy, topology
from meshagg.store import once, table


@dataclass(frozen=True)
class Net:
    nodes: DataFrame
    links: DataFrame
    rings: DataFrame
    ring_links: DataFrame
    tree: DataFrame
    up: DataFrame
    heights: DataFrame
    m: int
    depth: int
    radius: float


def _net(spark: SparkSession, key: tuple, nodes, radius: float) -> Net:
    part = lambda name, make: once(spark, (*key, name), make)
    nodes = part("nodes", nodes)
    links = part("links", lambda: deploy.radio_links(nodes, radius))
    rings = part("rings", lambda: topology.build_rings(links))
    ring = part("ring_links", lambda: topology.ring_links(links.select("src", "dst"), rings))
    tree = part("tree", lambda: topology.build_tree(links, rings))
    up = part("up", lambda: topology.ancestors(tree))
    heights = part("heights", lambda: topology.node_heights(up))
    depth, m = rings.agg(F.max("level"), F.count("*") - 1).first()
    return Net(nodes, links, rings, ring, tree, up, heights, m, depth, radius)


def lab54(spark: SparkSession, sf_dir: str) -> Net:
    """54 nodes in a square of ten, range 2.5."""
    return _net(spark, (sf_dir, "lab54"), lambda: deploy.place_nodes(spark.range(1, 55).select(F.col("id").alias("node")), 10.0, 10.0), 2.5)


def grid_size(spark: SparkSession, sf_dir: str) -> tuple[int, float]:
    m = min(600, table(spark, sf_dir, "customer").where("c_custkey < 600").count())
    return m, 20 * math.sqrt(m / 600)


def grid600(spark: SparkSession, sf_dir: str, seed: str = "") -> Net:
    """Up to 600 customers at a density of 1.5 a unit square, range 3."""
    m, side = grid_size(spark, sf_dir)
    keys = lambda: table(spark, sf_dir, "customer").where("c_custkey < 600").select((F.col("c_custkey") + 1).alias("node"))
    return _net(spark, (sf_dir, "grid600" + seed), lambda: deploy.place_nodes(keys(), side, side, seed), 3.0)


def supply(spark: SparkSession, sf_dir: str) -> Net:
    """Every supplier, in a square of twenty that grows beyond 600 to keep their density, range 3."""
    keys = table(spark, sf_dir, "supplier").select((F.col("s_suppkey") + 1).alias("node"))
    m = keys.count()
    side = 20 * math.sqrt(max(m, 600) / 600)
    return _net(spark, (sf_dir, "supply"), lambda: deploy.place_nodes(keys, side, side), 3.0 if m >= 100 else 8.0)


#: A tree in the given tables, from the top: a table, the key of its rows, the key of the row above (none: the root).
TRADE = (("region", "r_regionkey", None), ("nation", "n_nationkey", "n_regionkey"), ("customer", "c_custkey", "c_nationkey"), ("orders", "o_orderkey", "o_custkey"), ("lineitem", None, "l_orderkey"))


def trade_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(height, n, share)`` of the tree of all order lines, orders, customers, nations and regions below one root.

    Each row hands up its height and its subtree's count of nodes of every height, so a level is one join and one
    aggregate; a row whose key above isn't there is not in the tree.
    """
    heights, below = range(1, len(TRADE) + 1), None
    for name, key, above in reversed(TRADE):
        rows = table(spark, sf_dir, name).select(*([F.col(key).alias("node")] if key else []), (F.col(above) if above else F.lit(deploy.ROOT)).alias("above"))
        if below is None:
            rows = rows.withColumn("height", F.lit(1))
            had = [F.lit(0)] * len(heights)
        else:
            rows = rows.join(below, "node", "left").withColumn("height", F.coalesce("height", F.lit(0)) + 1)
            had = [F.coalesce(f"n{i}", F.lit(0)) for i in heights]
        counts = [F.sum(c + (F.col("height") == i).cast("int")).alias(f"n{i}") for i, c in zip(heights, had, strict=True)]
        below = rows.groupBy(*([F.col("above").alias("node")] if above else [])).agg(F.max("height").alias("height"), *counts)
    top = F.struct((F.coalesce("height", F.lit(0)) + 1).alias("height"), F.lit(1).cast("long").alias("n"))
    rows = below.select(F.explode(F.array(top, *[F.struct(F.lit(i).alias("height"), F.coalesce(f"n{i}", F.lit(0).cast("long")).alias("n")) for i in heights])).alias("r")).select("r.*").where("n > 0")
    line = Window.orderBy("height")  # a row a height
    return rows.groupBy("height").agg(F.sum("n").alias("n")).withColumn("share", F.sum("n").over(line) / F.sum("n").over(line.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
