"""Connected components of an edge table by alternating star contractions; every step is a distributed join or aggregate."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshagg.llm.shared import materialise


def connected_components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """``edges(a, b)`` -> ``(node, component)`` for each node with an edge; ``component`` is the smallest node reachable.

    A round hangs the larger neighbours of each node on the smallest one, then the smaller neighbours likewise, and
    needs a number of rounds logarithmic in the longest path. Minima are pre-aggregated before the shuffle and joined
    back to the edges, so that a node with very many edges is split by the skew join. Loops and repeated edges are
    ignored; no edges give no rows.
    """
    star = edges.where("a <> b").select(F.greatest("a", "b").alias("v"), F.least("a", "b").alias("u")).distinct()
    seen = None
    for _ in range(most_rounds):
        both = star.union(star.select(F.col("u").alias("v"), F.col("v").alias("u")))
        least = both.groupBy("v").agg(F.least(F.min("u"), F.col("v")).alias("m"))
        large = both.where("u > v").join(least, "v").select(F.col("u").alias("v"), F.col("m").alias("u"))
        large = large.distinct()
        least = large.groupBy("v").agg(F.min("u").alias("m"))
        small = large.join(least, "v").select(F.col("u").alias("v"), F.col("m").alias("u")).where("v <> u")
        star = materialise(small.union(least.select("v", F.col("m").alias("u"))).distinct(), "stars")
        state = star.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
        if state == seen:
            break
        seen = state
    else:
        raise RuntimeError("components did not settle")
    return star.select(F.col("v").alias("node"), F.col("u").alias("component")).union(star.select(F.col("u").alias("node"), F.col("u").alias("component")).distinct())
