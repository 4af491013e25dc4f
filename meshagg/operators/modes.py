"""Mode labels, their correctness, and one step of either adaptation strategy. A zone is a table ``(run, node, mode)`` without the root."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshagg.networks import Net
from meshagg.operators.deploy import ROOT
from meshagg.plans.sweep import by_epoch, reach, scheme_edges


def initial_modes(net: Net, upto_level: int, runs: DataFrame) -> DataFrame:
    """Multipath up to a level: 0 is a pure tree, the depth pure multipath."""
    return net.rings.where(F.col("node") != ROOT).join(F.broadcast(runs)).select("run", "node", F.when(F.col("level") <= upto_level, "M").otherwise("T").alias("mode"))


def edge_violations(net: Net, modes: DataFrame) -> DataFrame:
    """Edges of the aggregation graph from a multipath node into a tree node; there must be none."""
    edges = scheme_edges(net, "hybrid", modes)
    m, t = (modes.where(F.col("mode") == k).select("run", F.col("node").alias(c)) for k, c in (("M", "src"), ("T", "dst")))
    return edges.join(m, ["run", "src"], "left_semi").join(t, ["run", "dst"], "left_semi").select("run", "src", "dst")


def path_violations(net: Net, modes: DataFrame) -> DataFrame:
    """Tree nodes below which a multipath node sends, at any distance; there must be none. Checked on the ancestors, not on edges."""
    m, t = (modes.where(F.col("mode") == k).select("run", F.col("node").alias(c)) for k, c in (("M", "node"), ("T", "anc")))
    return net.up.where("dist > 0").join(m, "node").join(t, ["run", "anc"], "left_semi").select("run", "node", "anc")


def switchable(net: Net, modes: DataFrame) -> DataFrame:
    """``(run, node, mode)`` of nodes that may change: multipath nodes that no multipath node sends to, and tree nodes whose parent is multipath or the root."""
    m = modes.where("mode = 'M'").select("run", "node")
    fed = net.ring_links.join(m.withColumnRenamed("node", "src"), "src").select("run", F.col("dst").alias("node")).distinct()
    zone = m.select("run", F.col("node").alias("parent"))
    t = modes.where("mode = 'T'").select("run", "node").join(net.tree.select("node", "parent"), "node")
    ready = t.join(zone, ["run", "parent"], "left_semi").union(t.where(F.col("parent") == ROOT).select("run", "parent", "node"))
    return m.join(fed, ["run", "node"], "left_anti").select("run", "node", F.lit("M").alias("mode")).union(ready.select("run", "node", F.lit("T").alias("mode")))


def missing_counts(net: Net, modes: DataFrame, masks: DataFrame, epochs: int, reporters: str = "frontier") -> DataFrame:
    """``(run, node, missing)``: mean number of nodes in a multipath node's tree subtrees that it didn't hear of, exact because those subtrees are all tree.

    ``masks(run, src, dst, mask)`` of the tree links. ``switchable`` reporters are the literal rule; ``frontier`` lets every
    multipath node with a tree child report, since else growth stalls (a node is no longer switchable once any outer neighbour is multipath).
    The root reports for the subtrees that hang on it, under node 0, for frontier reporters only.
    """
    t = modes.where("mode = 'T'").select("run", "node")
    link = t.join(net.tree.select("node", "parent"), "node").join(masks.select("run", F.col("src").alias("node"), F.col("dst").alias("parent"), "mask"), ["run", "node", "parent"])
    path = net.up.join(link.select("run", F.col("node").alias("anc"), "mask", "parent"), "anc")
    heard = path.groupBy("run", "node").agg(F.bit_and("mask").alias("mask"), F.max_by("parent", "dist").alias("reporter"))
    lost = heard.groupBy("run", F.col("reporter").alias("node")).agg(F.sum(epochs - F.bit_count("mask")).alias("lost")).select("run", "node", (F.col("lost") / epochs).alias("missing"))
    if reporters == "frontier":
        return lost
    able = switchable(net, modes).where("mode = 'M'").select("run", "node")
    return able.join(lost, ["run", "node"], "left").select("run", "node", F.coalesce("missing", F.lit(0.0)).alias("missing"))


def missing_extremes(net: Net, modes: DataFrame, masks: DataFrame, missing: DataFrame, first: int, epochs: int) -> DataFrame:
    """``(run, epoch, most, least)``: the largest and smallest missing count as the root learns them, each epoch, from reports that are carried up the zone.

    A zone node sends on the larger and the smaller of its own count and of those it heard. Both are idempotent, so what the root
    ends up with is the extreme over the reporters whose message reaches it over any path; what the root itself misses counts too.
    """
    live = scheme_edges(net, "hybrid", modes).join(masks, ["run", "src", "dst", "level"])
    heard = by_epoch(reach(live, net.depth, epochs), first, epochs)
    every = missing.sparkSession.range(first, first + epochs).select(F.col("id").alias("epoch"))
    own = missing.where(F.col("node") == ROOT).join(F.broadcast(every)).select("run", "epoch", "missing")  # one row a run and epoch
    told = missing.join(heard.withColumn("epoch", F.col("epoch").cast("long")), ["run", "node"]).select("run", "epoch", "missing").union(own)
    return told.groupBy("run", "epoch").agg(F.max("missing").alias("most"), F.min("missing").alias("least"))


def switch_invariants(net: Net, modes: DataFrame) -> DataFrame:
    """``(run, multipath, tree, strangers)``: nodes of either kind that may switch, and tree children of a switchable multipath node that may not. No strangers, and a switchable node in each kind that has any, keep the border movable."""
    able = switchable(net, modes)
    m, t = (able.where(F.col("mode") == k).select("run", "node") for k in "MT")
    kids = net.tree.select("node", "parent").join(m.withColumnRenamed("node", "parent"), "parent").select("run", "node")
    strange = kids.join(t, ["run", "node"], "left_anti").groupBy("run").agg(F.count("*").alias("strangers"))
    kinds = able.groupBy("run").agg(F.count_if(F.col("mode") == "M").alias("multipath"), F.count_if(F.col("mode") == "T").alias("tree"))
    return kinds.join(strange, "run", "left").select("run", "multipath", "tree", F.coalesce("strangers", F.lit(0).cast("long")).alias("strangers"))


def decide(signal: DataFrame, threshold: float = 0.9, shrink_margin: float = 0.05) -> DataFrame:
    """``(run, pct)`` -> ``(run, action)``: grow below the threshold, shrink well above it, hold between."""
    return signal.select("run", F.when(F.col("pct") < threshold, "grow").when(F.col("pct") > threshold + shrink_margin, "shrink").otherwise("hold").alias("action"))


def _switch(modes: DataFrame, chosen: DataFrame) -> DataFrame:
    flip = chosen.select("run", "node", F.lit(True).alias("flip")).distinct()
    other = F.when(F.col("mode") == "T", "M").otherwise("T")
    return modes.join(flip, ["run", "node"], "left").select("run", "node", F.when(F.col("flip"), other).otherwise(F.col("mode")).alias("mode"))


def adapt_uniform(net: Net, modes: DataFrame, action: DataFrame) -> DataFrame:
    """All switchable tree nodes become multipath, or all switchable multipath nodes tree: the zone grows or shrinks by one level."""
    able = switchable(net, modes).join(F.broadcast(action), "run")
    return _switch(modes, able.where("(action = 'grow' and mode = 'T') or (action = 'shrink' and mode = 'M')"))


def adapt_targeted(net: Net, modes: DataFrame, action: DataFrame, missing: DataFrame, target: str = "half_max", k: int = 10, extremes: DataFrame | None = None) -> DataFrame:
    """Only the worst subtrees join the zone, only the best leave it.

    Grow: tree children of the reporters whose missing count is the largest (``max``), at least half of it (``half_max``) or
    among the k largest values (``top_k``); if nothing is missing below the zone, hold. Shrink: switchable multipath nodes
    with the least missing count; one without tree children misses none. With ``extremes(run, most, least)`` nodes compare themselves
    with what the root learned of both (``missing_extremes``) instead of the true ones; ``top_k`` doesn't use them.
    """
    from pyspark.sql import Window

    run = Window.partitionBy("run")
    told = missing.withColumn("most", F.max("missing").over(run)) if extremes is None else missing.join(F.broadcast(extremes.select("run", "most")), "run")  # a row a run
    if target == "top_k":
        told = told.withColumn("nth", F.dense_rank().over(run.orderBy(F.desc("missing")))).where(f"nth <= {k} and missing > 0")
    else:
        told = told.where(f"missing >= most * {0.5 if target == 'half_max' else 1.0} and most > 0")
    t = modes.where("mode = 'T'").select("run", "node").join(net.tree.select("node", "parent"), "node")
    grow = t.join(told.select("run", F.col("node").alias("parent")), ["run", "parent"], "left_semi").select("run", "node", F.lit("grow").alias("action"))
    able = switchable(net, modes).where("mode = 'M'").join(missing, ["run", "node"], "left").withColumn("missing", F.coalesce("missing", F.lit(0.0)))
    able = able.withColumn("least", F.min("missing").over(run)) if extremes is None else able.join(F.broadcast(extremes.select("run", "least")), "run")
    shrink = able.where("missing <= least").select("run", "node", F.lit("shrink").alias("action"))
    return _switch(modes, grow.union(shrink).join(F.broadcast(action), ["run", "action"], "left_semi"))


def zone_shape(net: Net, modes: DataFrame, box: tuple[float, float, float, float] = (0, 0, 10, 10)) -> DataFrame:
    """``(run, share, inside)``: the multipath share of nodes, and the share of the zone within a box."""
    from meshagg.operators.deploy import inside

    rows = modes.join(net.nodes, "node").withColumn("in", inside(box))
    return rows.groupBy("run").agg(F.avg((F.col("mode") == "M").cast("int")).alias("share"), F.coalesce(F.avg(F.when(F.col("mode") == "M", F.col("in").cast("int"))), F.lit(0.0)).alias("inside"))


def resync_cost(net: Net, tree: DataFrame) -> DataFrame:
    """Nodes whose send slot would have to change on a switch: those whose parent isn't one level nearer. None in a ring tree."""
    level = net.rings.select(F.col("node").alias("parent"), F.col("level").alias("up"))
    return tree.join(level, "parent").agg(F.count_if(F.col("up") != F.col("level") - 1).alias("resync"))
