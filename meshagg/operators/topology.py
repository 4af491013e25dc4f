"""Rings, trees, heights, subtree sizes and how bushy a tree is."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meshagg.functions.draws import draw
from meshagg.operators.deploy import ROOT
from meshagg.store import settle


#: Rows up to which a level-by-level walk is done by one task in one job; the answer is the same beyond, by a join a level.
SMALL = 200_000


def _in_one_task(rows: DataFrame, extra: list[str], walk, schema: str) -> DataFrame:
    """``walk(rows of one run)`` for every run, in a single task."""

    def run(batches):
        parts = [b for b in batches if len(b)]
        if parts:
            every = pd.concat(parts, ignore_index=True)
            for key, own in every.groupby(extra) if extra else [((), every)]:
                out = walk(own)
                for name, value in zip(extra, key if isinstance(key, tuple) else (key,), strict=True):
                    out.insert(0, name, value)
                yield out

    kinds = "".join(f"{c} {rows.schema[c].dataType.simpleString()}, " for c in extra)
    return rows.coalesce(1).mapInPandas(run, kinds + schema)


def _walk_rings(links: pd.DataFrame) -> pd.DataFrame:
    near: dict[int, list[int]] = {}
    for a, b in zip(links["src"].tolist(), links["dst"].tolist(), strict=True):
        near.setdefault(a, []).append(b)
    level, front = {ROOT: 0}, [ROOT] if ROOT in near else []
    while front:
        reached = sorted({b for a in front for b in near.get(a, ()) if b not in level})
        level.update(dict.fromkeys(reached, level[front[0]] + 1))
        front = reached
    found = level if ROOT in near else {}
    return pd.DataFrame({"node": pd.Series(list(found), dtype="int64"), "level": pd.Series(list(found.values()), dtype="int32")})


def _walk_up(tree: pd.DataFrame) -> pd.DataFrame:
    parent = dict(zip(tree["node"].tolist(), tree["parent"].tolist(), strict=True))
    rows = []
    for node in parent.keys() | set(parent.values()):
        at, dist = node, 0
        while at is not None:
            rows.append((node, at, dist))
            at, dist = parent.get(at), dist + 1
    return pd.DataFrame(rows, columns=["node", "anc", "dist"]).astype({"dist": "int32"})


def build_rings(links: DataFrame, extra: tuple[str, ...] = (), most: int = 1000) -> DataFrame:
    """``(node, level)``: hops from the root, by a frontier that is joined to the links once a round; unreached nodes are absent."""
    e = list(extra)
    hops = links.select(*e, "src", "dst")
    if hops.count() <= SMALL:
        return settle(_in_one_task(hops, e, _walk_rings, "node long, level int"), "rings")
    front = hops.where(F.col("src") == ROOT).select(*e, F.col("src").alias("node")).distinct().withColumn("level", F.lit(0))
    found = front = settle(front, "ring")
    for level in range(1, most):
        reached = hops.join(front.select(*e, F.col("node").alias("src")), [*e, "src"]).select(*e, F.col("dst").alias("node")).distinct()
        front = settle(reached.join(found, [*e, "node"], "left_anti").withColumn("level", F.lit(level)), "ring")
        if front.isEmpty():
            break
        found = found.union(front)
    return settle(found, "rings")


def ring_links(links: DataFrame, rings: DataFrame, extra: tuple[str, ...] = ()) -> DataFrame:
    """Links from a level to the one before: ``(src, dst, level)``."""
    e = list(extra)
    a, b = (rings.select(*e, F.col("node").alias(n), F.col("level").alias(v)) for n, v in (("src", "level"), ("dst", "up")))
    return links.join(a, [*e, "src"]).join(b, [*e, "dst"]).where(F.col("up") == F.col("level") - 1).select(*e, "src", "dst", "level")


def build_tree(links: DataFrame, rings: DataFrame, rule: str = "ring", seed: str = "", extra: tuple[str, ...] = ()) -> DataFrame:
    """``(node, parent, level)``. ``ring``: a random neighbour one level nearer. ``standard``: any random neighbour that joined
    earlier, in the order of level and then of a draw, so that parents on the same level are allowed and no cycle arises."""
    e = list(extra)
    if rule == "ring":
        able = ring_links(links, rings, extra).select(*e, "src", "dst", "level")
    else:
        order = rings.withColumn("turn", F.struct("level", draw("j" + seed, F.col("node")).alias("u"), "node"))
        a, b = (order.select(*e, F.col("node").alias(n), F.col("level").alias(v), F.col("turn").alias(t)) for n, v, t in (("src", "level", "own"), ("dst", "up", "other")))
        able = links.join(a, [*e, "src"]).join(b, [*e, "dst"]).where((F.col("other") < F.col("own")) & (F.col("up") >= F.col("level") - 1) & (F.col("src") != ROOT)).select(*e, "src", "dst", "level")
    pick = F.min(F.struct(draw("p" + seed, F.col("src"), F.col("dst")).alias("u"), F.col("dst").alias("parent"))).alias("best")
    return able.groupBy(*e, F.col("src").alias("node"), "level").agg(pick).select(*e, "node", F.col("best.parent").alias("parent"), "level")


def ancestors(tree: DataFrame, extra: tuple[str, ...] = ()) -> DataFrame:
    """``(node, anc, dist)`` for each node and each node above it, itself at 0; distances double from round to round."""
    e = list(extra)
    if tree.count() <= SMALL:
        return settle(_in_one_task(tree.select(*e, "node", "parent"), e, _walk_up, "node long, anc long, dist int"), "up")
    nodes = tree.select(*e, "node").union(tree.select(*e, F.col("parent").alias("node"))).distinct()
    known = settle(tree.select(*e, "node", F.col("parent").alias("anc"), F.lit(1).alias("dist")), "up")
    reach = 1
    while True:
        more = known.where(F.col("dist") == reach).select(*e, F.col("node"), F.col("anc").alias("mid"))
        far = known.select(*e, F.col("node").alias("mid"), "anc", F.col("dist").alias("d"))
        new = settle(more.join(far, [*e, "mid"]).select(*e, "node", "anc", (F.col("d") + reach).alias("dist")), "up")
        if new.isEmpty():
            break
        known, reach = settle(known.union(new), "up"), 2 * reach
    return known.union(nodes.select(*e, "node", F.col("node").alias("anc"), F.lit(0).alias("dist")))


def node_heights(up: DataFrame, extra: tuple[str, ...] = ()) -> DataFrame:
    """``(node, height, size)``: 1 for a leaf and one more than the highest child else; nodes below and including it."""
    return up.groupBy(*extra, F.col("anc").alias("node")).agg((F.max("dist") + 1).alias("height"), F.count("*").alias("size"))


def height_profile(heights: DataFrame, extra: tuple[str, ...] = ()) -> DataFrame:
    """``(height, n, share)``: nodes of a height, and the fraction up to it."""
    line = Window.partitionBy(*extra).orderBy("height")
    every = Window.partitionBy(*extra)
    own = heights.groupBy(*extra, "height").agg(F.count("*").alias("n"))
    return own.withColumn("share", F.sum("n").over(line) / F.sum("n").over(every))


def _needed(d, height, top, form: str):
    """The share up to a height that a d-dominating tree has at least."""
    below = 1 - F.pow(d, -height)
    return below / (1 - F.pow(d, -top)) if form == "finite" else below


def is_dominating(profile: DataFrame, d: float, form: str = "series", extra: tuple[str, ...] = ()) -> DataFrame:
    top = F.max("height").over(Window.partitionBy(*extra))
    return profile.withColumn("top", top).groupBy(*extra).agg(F.every(F.col("share") >= _needed(F.lit(float(d)), F.col("height"), F.col("top"), form) - 1e-12).alias("dominating"))


def domination_factor(profile: DataFrame, granularity: float = 0.05, form: str = "series", most: float = 60.0, extra: tuple[str, ...] = ()) -> DataFrame:
    """The largest d on a grid for which the tree is d-dominating. ``series`` takes the closed form, ``finite`` compares with a
    balanced tree of the same height, ``integer`` allows whole d only."""
    step = 1.0 if form == "integer" else granularity
    steps = F.sequence(F.lit(math.ceil(1 / step)), F.lit(int(most / step)))
    top = F.max("height").over(Window.partitionBy(*extra))
    tried = profile.withColumn("top", top).withColumn("k", F.explode(steps)).withColumn("d", F.round(F.col("k") * step, 6))
    need = F.when(F.col("d") <= 1, 0.0).otherwise(_needed(F.col("d"), F.col("height"), F.col("top"), form))
    good = tried.groupBy(*extra, "d").agg(F.every(F.col("share") >= need - 1e-12).alias("ok"))
    return good.where("ok").groupBy(*extra).agg(F.max("d").alias("factor"))


def min_same_height_fanout(tree: DataFrame, heights: DataFrame) -> DataFrame:
    """The least number of children one level lower in height that an inner node has: a tree is d-dominating if each has d."""
    child = tree.select("node", "parent").join(heights.select("node", "height"), "node")
    own = heights.where("height > 1").select(F.col("node").alias("parent"), F.col("height").alias("top"))
    return child.join(own, "parent").groupBy("parent").agg(F.count_if(F.col("height") == F.col("top") - 1).alias("n")).agg(F.min("n").alias("fanout"))


def connectivity(nodes: DataFrame, rings: DataFrame, links: DataFrame) -> DataFrame:
    """``(nodes, reached, unreached, depth, mean_degree)``."""
    n = nodes.agg(F.count("*").alias("nodes"))
    r = rings.agg(F.count("*").alias("reached"), F.max("level").alias("depth"))
    degree = links.groupBy("src").agg(F.count("*").alias("k")).agg(F.sum("k").alias("links"))
    return n.join(F.broadcast(r)).join(F.broadcast(degree)).select("nodes", "reached", (F.col("nodes") - F.col("reached")).alias("unreached"), "depth", F.round(F.col("links") / F.col("nodes"), 6).alias("mean_degree"))


def improve_tree(tree: DataFrame, rings: DataFrame, links: DataFrame, rounds: int = 6, seed: str = "") -> DataFrame:
    """Opportunistic parent switching that makes a ring tree bushier.

    A node with two children of equal height just below its own pins two of them and is done; children that nobody pins
    pick a random parent again among reachable nodes one level nearer that aren't done. A node whose pinned children are
    themselves done counts likewise. It ends when no further node is done, or after ``rounds``.
    """
    able = ring_links(links, rings).select(F.col("src").alias("node"), F.col("dst").alias("parent"))
    now = settle(tree, "tree")
    done = pinned = None
    for turn in range(rounds):
        height = node_heights(ancestors(now)).select("node", "height")
        child = now.join(height, "node")
        own = height.select(F.col("node").alias("parent"), F.col("height").alias("top"))
        fit = child.join(own, "parent").where(F.col("height") == F.col("top") - 1)
        line = Window.partitionBy("parent").orderBy(draw("f" + seed, F.col("node")), "node")
        fit = fit.withColumn("nth", F.row_number().over(line)).withColumn("k", F.count("*").over(Window.partitionBy("parent")))
        held = fit.where("k >= 2 and nth <= 2").select("parent", "node")
        pinned = settle(held.select("node").distinct(), "pinned")
        last, done = done, settle(held.select(F.col("parent").alias("node")).distinct(), "done")
        if last is not None and done.join(last, "node", "left_anti").isEmpty():
            break
        free = now.where(F.col("parent") != ROOT).join(pinned, "node", "left_anti").select("node", "level")
        open_ = able.join(done.withColumnRenamed("node", "parent"), "parent", "left_anti")
        pick = F.min(F.struct(draw("s" + seed, F.lit(turn), F.col("node"), F.col("parent")).alias("u"), "parent")).alias("best")
        moved = free.join(open_, "node").groupBy("node", "level").agg(pick).select("node", F.col("best.parent").alias("parent"), "level")
        now = settle(now.join(moved.select("node"), "node", "left_anti").select("node", "parent", "level").union(moved), "tree")
    return now
