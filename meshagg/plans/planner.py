"""Plan choices made before execution, and the multi-level combiner as a plain Spark plan."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshagg.functions.gradients import grad_total
from meshagg.functions.synopsis import MAPS
from meshagg.operators.heavy import summary_step
from meshagg.store import settle

BROADCAST_LINKS = 2_000_000


def spread_links(links: DataFrame, rows: int) -> DataFrame:
    """Links as the small side of a join: broadcast up to a checked number, dealt by receiver beyond it."""
    return F.broadcast(links) if rows <= BROADCAST_LINKS else links.repartition("dst")


def sweep_cost(nodes_at: dict[int, int], degree: float, entries: float | None = None) -> float:
    """Bytes shuffled by a level sweep: synopses of 40 maps, or summaries of so many entries of two words."""
    width = MAPS * 4 if entries is None else 8 * entries
    return sum(n * degree * width for n in nodes_at.values())


def reach_cost(nodes_at: dict[int, int], degree: float) -> float:
    """Bytes shuffled when one bit mask a link is pushed down instead."""
    return sum(n * degree * 8 for n in nodes_at.values())


def tree_combine(local: DataFrame, fan_in: int, eps: float) -> tuple[DataFrame, DataFrame]:
    """(``(item, est)``, ``(n)``): frequent items of ``local(node, item, cnt)`` by folding ``fan_in`` partitions a round into one
    under the gradient of least total load; what travels between rounds is bounded by the tolerance, not by the items."""
    top = local.agg(F.max("node")).first()[0] or 0
    rounds = max(1, math.ceil(math.log(top + 1, fan_in)) + 1)
    gradient = grad_total(eps, float(fan_in), rounds)
    entries = local.select("node", "item", F.col("cnt").cast("double").alias("est"))
    headers = local.groupBy("node").agg(F.sum("cnt").cast("double").alias("n")).withColumn("spent", F.lit(0.0))
    for k in range(1, rounds + 1):
        kept, head = summary_step(entries, headers, gradient, k)
        kept, head = settle(kept, "kept"), settle(head, "head")
        up = F.floor(F.col("node") / fan_in).alias("node")
        entries, headers = kept.select(up, "item", "est"), head.select(up, "n", "spent")
    return kept.select("item", "est"), head.agg(F.sum("n").alias("n"))
