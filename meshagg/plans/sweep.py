"""One network epoch after another without shipping messages: which nodes reach the root is decided first, on bit masks of
epochs per link, and readings are then gathered once.

Synopses are idempotent and tree partials of a lost message are lost as a whole, so pushing one bit per epoch down from the
root gives the same answer as pushing partial results up, level by level. Up to 60 epochs share one BIGINT.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from meshagg.functions import synopsis
from meshagg.functions.draws import draw
from meshagg.networks import Net
from meshagg.operators.deploy import ROOT

MOST = 60


def _bit(i: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), i.cast("int"))


def delivery_mask(loss: Column, first: int, epochs: int, attempts: int = 1, seed: str = "") -> Column:
    """Bit i tells whether the message of epoch ``first + i`` over the link (src, dst) arrives in one of ``attempts``. The draw
    depends on link, epoch and attempt alone, so runs that differ in loss or scheme share it."""

    if not 0 < epochs <= MOST:
        raise ValueError(f"a mask holds 1 to {MOST} epochs, not {epochs}")

    def step(acc, i):
        got = None
        for a in range(attempts):
            ok = draw("d" + seed, F.col("src"), F.col("dst"), F.lit(first) + i, a) >= loss
            got = ok if got is None else got | ok
        return acc.bitwiseOR(F.when(got, _bit(i)).otherwise(F.lit(0).cast("long")))

    return F.aggregate(F.sequence(F.lit(0), F.lit(epochs - 1)), F.lit(0).cast("long"), step)


def reach(masks: DataFrame, depth: int, epochs: int, extra: tuple[str, ...] = ("run",)) -> DataFrame:
    """``masks(run, src, dst, level, mask)`` -> ``(run, node, mask)``: the epochs in which a node's message reaches the root, level by level from the root."""
    e = list(extra)
    every = masks.select(*e).distinct().select(*e, F.lit(ROOT).cast("long").alias("node"), F.lit((1 << epochs) - 1).cast("long").alias("mask"))
    out, up = None, every
    for level in range(1, depth + 1):
        own = masks.where(F.col("level") == level)
        up = own.join(up.select(*e, F.col("node").alias("dst"), F.col("mask").alias("above")), [*e, "dst"]).groupBy(*e, F.col("src").alias("node")).agg(F.bit_or(F.col("mask").bitwiseAND(F.col("above"))).alias("mask"))
        out = up if out is None else out.union(up)
    return out


def tree_reach(masks: DataFrame, up: DataFrame, extra: tuple[str, ...] = ("run",)) -> DataFrame:
    """The same for a tree in one join and one aggregate: the AND over the links of a node's path. ``masks`` holds a row per run and node (src)."""
    e = list(extra)
    path = up.where(F.col("anc") != ROOT).join(masks.select(*e, F.col("src").alias("anc"), "mask"), "anc")
    return path.groupBy(*e, "node").agg(F.bit_and("mask").alias("mask"))


def by_epoch(reached: DataFrame, first: int, epochs: int, extra: tuple[str, ...] = ("run",)) -> DataFrame:
    """``(run, epoch, node)`` of every set bit."""
    rows = reached.select(*extra, "node", "mask", F.explode(F.sequence(F.lit(0), F.lit(epochs - 1))).alias("i"))
    return rows.where(F.col("mask").bitwiseAND(_bit(F.col("i"))) != 0).select(*extra, (F.lit(first) + F.col("i")).alias("epoch"), "node")


def scheme_edges(net: Net, scheme: str, modes: DataFrame | None = None) -> DataFrame:
    """Links that carry messages: ``(run?, src, dst, level)``. ``tree``: to the parent; ``multipath``: to every neighbour one level nearer;
    ``hybrid``: a tree node to its parent, a multipath node to its multipath neighbours one level nearer and the root."""
    parent = net.tree.select(F.col("node").alias("src"), F.col("parent").alias("dst"), "level")
    if scheme == "tree":
        return parent
    if scheme == "multipath":
        return net.ring_links
    own = modes.select("run", F.col("node").alias("src"), "mode")
    low = parent.join(own.where("mode = 'T'").drop("mode"), "src")
    zone = own.where("mode = 'M'").drop("mode")
    high = net.ring_links.join(zone, "src")
    heard = high.join(zone.withColumnRenamed("src", "dst"), ["run", "dst"], "left_semi").union(high.where(F.col("dst") == ROOT).select("run", "dst", "src", "level"))
    return low.select("run", "src", "dst", "level").union(heard.select("run", "src", "dst", "level"))


def border_nodes(net: Net, modes: DataFrame) -> DataFrame:
    """``(run, node, border)`` of tree nodes below the multipath zone: the tree node through which their partial enters it.

    The zone holds every tree ancestor of its nodes, so there is exactly one such node on the way up; its parent converts.
    Tree nodes without one are added exactly at the root.
    """
    t, m = (modes.where(F.col("mode") == k).select("run", F.col("node").alias(c)) for k, c in (("T", "anc"), ("M", "parent")))
    gate = net.tree.select(F.col("node").alias("anc"), "parent").join(t, "anc").join(m, ["run", "parent"], "left_semi").select("run", "anc")
    return net.up.join(gate, "anc").select("run", "node", F.col("anc").alias("border"))


def unit_synopses(keys: DataFrame, *by: str) -> DataFrame:
    """Synopses of one unit for each row of ``keys``."""
    return keys.select(*by, *synopsis.fm_count(*[F.col(c) for c in by]))


def gather(contributors: DataFrame, values: DataFrame, synopses: DataFrame | None, extra: tuple[str, ...] = ("run",), replay: bool = True) -> DataFrame:
    """Answers at the root: ``(run, epoch, contributing, exact, estimate, answer, held)``.

    ``contributors(run, epoch, node, sketched[, border])``; ``values(epoch, node, value)``. Values of nodes that aren't
    sketched are added exactly. Below the zone, values are added exactly up to the border, where the sum becomes one
    synopsis, keyed by the border node; nodes of the zone bring their own ``synopses(epoch, node, ...)``. All are fused and
    evaluated once. ``held`` is the exact sum of what contributed.
    """
    e = [*extra, "epoch"]
    contributors = contributors if "border" in contributors.columns else contributors.withColumn("border", F.lit(None).cast("long"))
    rows = contributors.join(values, ["epoch", "node"])
    base = rows.groupBy(*e).agg(F.count("*").alias("contributing"), F.coalesce(F.sum(F.when(~F.col("sketched"), F.col("value"))), F.lit(0)).alias("exact"), F.sum("value").alias("held"))
    if synopses is None:
        return base.select(*e, "contributing", "exact", F.lit(0.0).alias("estimate"), F.col("exact").cast("double").alias("answer"), "held")
    partial = rows.where("border is not null").groupBy(*e, "border").agg(F.sum("value").alias("partial"))
    turned = synopsis.sum_synopses(partial, "partial", tuple(e), "cv", F.col("epoch"), F.col("border"), replay=replay)
    own = contributors.where("sketched and border is null").join(synopses, ["epoch", "node"]).select(*e, *synopsis.COLUMNS)
    fused = own.union(turned.select(*e, *synopsis.COLUMNS)).groupBy(*e).agg(*synopsis.fm_fuse()).select(*e, synopsis.fm_estimate().alias("estimate"))
    out = base.join(fused, e, "left").withColumn("estimate", F.coalesce("estimate", F.lit(0.0)))
    return out.select(*e, "contributing", "exact", "estimate", (F.col("exact") + F.col("estimate")).alias("answer"), "held")
