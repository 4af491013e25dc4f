"""The hybrid under control: blocks of epochs, a decision after each, all runs in the same jobs."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from meshagg.networks import Net
from meshagg.operators import modes as zones
from meshagg.plans import sweep
from meshagg.store import settle

Loss = Callable[[int], Column]


def link_masks(net: Net, runs: DataFrame, loss: Loss, first: int, epochs: int, attempts: int = 1, seed: str = "") -> DataFrame:
    """``(run, src, dst, level, mask)`` of every ring link; ``loss(first)`` may use the run's columns, the sender's x and y, and dist."""
    placed = net.ring_links.join(net.nodes.select(F.col("node").alias("src"), "x", "y"), "src").join(net.links, ["src", "dst"])
    rows = placed.join(F.broadcast(runs))
    return rows.withColumn("loss", loss(first)).select("run", "src", "dst", "level", sweep.delivery_mask(F.col("loss"), first, epochs, attempts, seed).alias("mask"))


def hybrid_block(net: Net, modes: DataFrame, masks: DataFrame, first: int, epochs: int) -> DataFrame:
    """``(run, node, mask, sketched, border)`` for one block under given modes."""
    live = sweep.scheme_edges(net, "hybrid", modes).join(masks, ["run", "src", "dst", "level"])
    got = sweep.reach(live, net.depth, epochs)
    rows = got.join(modes, ["run", "node"]).join(sweep.border_nodes(net, modes), ["run", "node"], "left")
    return rows.select("run", "node", "mask", ((F.col("mode") == "M") | F.col("border").isNotNull()).alias("sketched"), "border")


def estimated_share(net: Net, got: DataFrame, first: int, epochs: int) -> DataFrame:
    """``(run, pct)``: the contributing share as the network itself learns it, from a Count that rides along with the query."""
    heard = sweep.by_epoch(got, first, epochs, ("run", "sketched", "border"))
    nodes = heard.select("epoch", "node").distinct()
    count = sweep.gather(heard, nodes.withColumn("value", F.lit(1).cast("long")), sweep.unit_synopses(nodes, "epoch", "node"), replay=False)
    return count.groupBy("run").agg((F.sum("answer") / (net.m * epochs)).alias("pct"))


def run_adaptive(net: Net, runs: DataFrame, loss: Loss, epochs: int = 100, period: int = 10, threshold: float = 0.9, shrink_margin: float = 0.05, start: int = 1, target: str = "half_max", reporters: str = "frontier", damper: bool = False, first: int = 0, signal: str = "exact", carried: bool = False) -> tuple[DataFrame, DataFrame]:
    """``runs(run, strategy, ...)`` -> (``(run, epoch, node, sketched, border)`` of every contribution, ``(run, block, node, mode)``).

    After each period the mean contributing share of the block is compared with the threshold and ``uniform`` or
    ``targeted`` runs take one step; ``fixed`` runs keep their zone. With ``damper`` a run that would turn from growing to
    shrinking or back holds once instead. The share is that of the nodes which contributed, or with ``signal="estimate"``
    the one that the root reads off a Count which rides along. With ``carried`` the targeted strategy compares missing counts
    with the extremes that reached the root in the block, not with the true ones.
    """
    modes = settle(zones.initial_modes(net, start, runs.select("run")), "modes")
    heard, labels, before = None, None, None
    for block in range(epochs // period):
        at = first + block * period
        masks = settle(link_masks(net, runs, loss, at, period), "masks")
        got = settle(hybrid_block(net, modes, masks, at, period), "heard")
        rows = sweep.by_epoch(got, at, period, ("run", "sketched", "border"))
        heard = rows if heard is None else heard.unionByName(rows)
        own = modes.withColumn("block", F.lit(block))
        labels = own if labels is None else labels.unionByName(own)
        if block + 1 == epochs // period:
            break
        told = estimated_share(net, got, at, period) if signal == "estimate" else got.groupBy("run").agg((F.sum(F.bit_count("mask")) / (net.m * period)).alias("pct"))
        share = runs.select("run").join(told, "run", "left").select("run", F.coalesce("pct", F.lit(0.0)).alias("pct"))
        action = zones.decide(share, threshold, shrink_margin)
        if damper:
            action = settle(action, "action")
            if before is not None:
                last = before.select("run", F.col("action").alias("last"))
                action = settle(action.join(last, "run").select("run", F.when((F.col("action") != "hold") & (F.col("last") != "hold") & (F.col("action") != F.col("last")), "hold").otherwise(F.col("action")).alias("action")), "action")
            before = action
        by = lambda s, a=action: a.join(runs.where(F.col("strategy") == s).select("run"), "run", "left_semi")
        lost, learned = zones.missing_counts(net, modes, masks, period, reporters), None
        if carried:
            lost = settle(lost, "missing")
            learned = zones.missing_extremes(net, modes, masks, lost, at, period).groupBy("run").agg(F.max("most").alias("most"), F.min("least").alias("least"))
        part = lambda s: modes.join(runs.where(F.col("strategy") == s).select("run"), "run", "left_semi")
        modes = settle(zones.adapt_uniform(net, part("uniform"), by("uniform")).union(zones.adapt_targeted(net, part("targeted"), by("targeted"), lost, target, extremes=learned)).union(part("fixed")), "modes")
    return heard, labels
