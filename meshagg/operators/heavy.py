"""Frequent items: tree summaries under a precision gradient, class-based multipath synopses, the hybrid, and the earlier methods they are compared with."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshagg.functions import synopsis
from meshagg.functions.draws import draw
from meshagg.operators.deploy import ROOT
from meshagg.store import settle


def local_items(items: DataFrame) -> DataFrame:
    """``items(node, item[, cnt])`` -> ``(node, item, cnt)``: the only pass over raw rows, summed before the shuffle."""
    cnt = F.sum("cnt") if "cnt" in items.columns else F.count("*")
    return items.groupBy("node", "item").agg(cnt.cast("long").alias("cnt"))


def exact_heavy(items: DataFrame, support: float) -> DataFrame:
    """``(item, cnt, n)`` of the items with at least ``support`` of all occurrences."""
    own = items.groupBy("item").agg((F.sum("cnt") if "cnt" in items.columns else F.count("*")).cast("long").alias("cnt"))
    total = own.agg(F.sum("cnt").alias("n"))
    return own.join(F.broadcast(total)).where(F.col("cnt") >= support * F.col("n"))


def summary_step(entries: DataFrame, headers: DataFrame, gradient: list[float], height: int, extra: tuple[str, ...] = ()) -> tuple[DataFrame, DataFrame]:
    """Summaries of the nodes of one height: ``entries(node, item, est)`` hold own counts and received estimates, ``headers(node, n, spent)`` the
    received n and the decrements the children already took. Counts are added per item, lowered by what the gradient still allows, and dropped at zero."""
    key = [*extra, "node"]
    head = headers.groupBy(*key).agg(F.sum("n").alias("n"), F.sum("spent").alias("spent"))
    head = head.withColumn("cut", F.lit(gradient[height - 1]) * F.col("n") - F.col("spent"))
    kept = entries.groupBy(*key, "item").agg(F.sum("est").alias("est")).join(head.select(*key, "cut"), key)
    kept = kept.select(*key, "item", (F.col("est") - F.col("cut")).alias("est")).where("est > 1e-9")
    return kept, head.select(*key, "n", (F.lit(gradient[height - 1]) * F.col("n")).alias("spent"))


def tree_heavy(local: DataFrame, tree: DataFrame, heights: DataFrame, gradient: list[float], delivered: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(root's ``(item, est)``, its ``(n)``, load ``(node, height, entries, words)``) of the tree algorithm.

    Nodes are taken by height, so children come first. ``delivered(node)`` names the nodes whose message arrives, all if it is
    None. A summary without entries still carries n. An entry is two words, an item and a counter, and the header one more.
    """
    high = settle(heights.select("node", "height"), "heights")
    top = high.agg(F.max("height")).first()[0]
    entries = local.join(high, "node").select("node", "item", F.col("cnt").cast("double").alias("est"), "height")
    headers = high.join(local.groupBy("node").agg(F.sum("cnt").alias("n")), "node", "left").select("node", F.coalesce("n", F.lit(0)).cast("double").alias("n"), F.lit(0.0).alias("spent"), "height")
    entries, headers = settle(entries, "entries"), settle(headers, "headers")
    load = None
    for k in range(1, top + 1):
        at = lambda df, k=k: df.where(F.col("height") == k)
        kept, head = summary_step(at(entries).select("node", "item", "est"), at(headers).select("node", "n", "spent"), gradient, k)
        kept, head = settle(kept, "kept"), settle(head, "head")
        if k == top:
            root = kept.where(F.col("node") == ROOT).select("item", "est"), head.where(F.col("node") == ROOT).select("n")
        sent = at(high).where(F.col("node") != ROOT).join(kept.groupBy("node").agg(F.count("*").alias("entries")), "node", "left")
        sent = sent.select("node", "height", F.coalesce("entries", F.lit(0)).alias("entries")).withColumn("words", 2 * F.col("entries") + 1)
        load = sent if load is None else load.union(sent)
        up = tree.select("node", "parent").join(high.select(F.col("node").alias("parent"), F.col("height").alias("above")), "parent")
        up = up if delivered is None else up.join(delivered.select("node"), "node", "left_semi")
        if k < top:
            entries = settle(entries.where(F.col("height") > k).union(kept.join(up, "node").select(F.col("parent").alias("node"), "item", "est", "above")), "entries")
            headers = settle(headers.where(F.col("height") > k).union(head.join(up, "node").select(F.col("parent").alias("node"), "n", "spent", "above")), "headers")
    return *root, load


def report_frequent(est: DataFrame, n: DataFrame, support: float, eps: float, eps_c: float = 0.0) -> DataFrame:
    """Items reported as frequent: estimates over (support - eps) * n; noisy ones get a slack of (1 - eps_c) / (1 + eps_c), which keeps false negatives out."""
    line = (1 - eps_c) / (1 + eps_c) * (support - eps)
    return est.join(F.broadcast(n.select(F.col("n").alias("total")))).where(F.col("est") > line * F.col("total")).select("item", "est")


def check_deficient(est: DataFrame, local: DataFrame, eps: float) -> DataFrame:
    """``(item, cnt, est, within)``: whether max(0, c - eps * N) <= estimate <= c for every item; an item without an entry is estimated 0."""
    exact = local.groupBy("item").agg(F.sum("cnt").alias("cnt"))
    total = exact.agg(F.sum("cnt").alias("n"))
    both = exact.join(est, "item", "full_outer").join(F.broadcast(total))
    c, e = F.coalesce("cnt", F.lit(0)), F.coalesce("est", F.lit(0.0))
    return both.select("item", c.cast("long").alias("cnt"), F.round(e, 4).alias("est"), ((e <= c + 1e-6) & (e >= F.greatest(F.lit(0.0), c - eps * F.col("n")) - 1e-6)).alias("within"))


# --- multipath: class-based synopses -------------------------------------------------------------------------------


def eta_for(eps_c: float) -> float:
    """The slack of the pruning rule that leaves only truly light items out."""
    return (1 + eps_c) / (1 - eps_c)


def _slots(rows: DataFrame, k: int, grain: float, extra: tuple[str, ...] = ()) -> DataFrame:
    keys = F.col("node"), F.coalesce(F.col("item").cast("string"), F.lit("")), *map(F.col, extra)
    return rows.withColumn("slots", synopsis.min_slots(F.col("est"), k, *keys, grain=grain) if k else F.array().cast("array<double>"))


def mp_generate(local: DataFrame, eps: float, log_n: float, k: int = 0, grain: float = 0.0, extra: tuple[str, ...] = ()) -> DataFrame:
    """``(node, cls, n, item, est, slots)`` at the source: items with at most cls * n * eps / log N are pruned, cls = floor(log2 n). A header row has item null.

    With ``k`` slots, ``slots`` holds the accuracy-preserving synopsis of each count; without, counts are exact. ``extra``
    columns tell runs apart, which then draw on their own.
    """
    key = [*extra, "node"]
    head = local.groupBy(*key).agg(F.sum("cnt").cast("double").alias("n")).where("n > 0").withColumn("cls", F.floor(F.log2("n")).cast("int"))
    line = F.lit(0.0) if log_n <= 0 else F.col("cls") * F.col("n") * eps / log_n
    kept = local.join(head, key).where(F.col("cnt") > line)
    rows = kept.select(*key, "cls", "n", "item", F.col("cnt").cast("double").alias("est")).union(head.select(*key, "cls", "n", F.lit(None).cast(local.schema["item"].dataType), F.col("n").alias("est")))
    return _slots(rows, k, grain, extra)


def fuse_node(pdf: pd.DataFrame, eps: float, log_n: float, eta: float, k: int) -> pd.DataFrame:
    """Fusion at a node: from the smallest class on, pairs of one class are added until each class has one synopsis at most.

    A pair whose n exceeds 2^(cls + 1) rises by a class and drops items with eps * n / log N >= eta * estimate. The order of
    equal classes is that of the origin's id. With slots addition is the minimum per slot; without, ``est`` is added.
    A synopsis is a matrix, a row an item and the last one for n; rows that hold nothing are infinite, or zero without slots.
    """
    codes, items = pd.factorize(pdf["item"])
    codes = np.where(codes < 0, len(items), codes)
    given = np.array(pdf["slots"].tolist(), float) if k else pdf["est"].to_numpy(float)[:, None]
    nothing = np.inf if k else 0.0
    value = lambda x: (k - 1) / x.sum(1) if k else x[:, 0]
    held: dict[int, list[np.ndarray]] = {}
    for (cls, _), rows in sorted(pdf.groupby(["cls", "origin"]).indices.items()):
        one = np.full((len(items) + 1, given.shape[1]), nothing)
        one[codes[rows]] = given[rows]
        held.setdefault(int(cls), []).append(one)
    out: list[tuple[int, np.ndarray]] = []
    while held:
        cls = min(held)
        group = held.pop(cls)
        while len(group) > 1:
            both = np.minimum(group[0], group[1]) if k else group[0] + group[1]
            n = value(both[-1:])[0]
            group = group[2:]
            if n > 2 ** (cls + 1):
                if log_n:
                    both[:-1][eps * n / log_n >= eta * value(both[:-1])] = nothing
                held.setdefault(cls + 1, []).append(both)
            else:
                group.insert(0, both)
        out += [(cls, one) for one in group]
    parts = []
    for cls, one in out:
        rows = np.flatnonzero(np.isfinite(one[:, 0]) if k else one[:, 0] > 0)
        names = pd.Series(items.take(rows[rows < len(items)]), dtype=object).tolist() + [None] * int((rows == len(items)).sum())
        parts.append(pd.DataFrame({"cls": cls, "item": pd.Series(names, dtype=object), "est": value(one[rows]), "slots": list(one[rows]) if k else [[]] * len(rows)}))
    return pd.concat(parts, ignore_index=True) if parts else pd.DataFrame({"cls": [], "item": [], "est": [], "slots": []})


def multipath_heavy(source: DataFrame, edges: DataFrame, depth: int, eps: float, log_n: float, eps_c: float, k: int, slot_words: float = 1.0) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(root's ``(run, item, est)``, its ``(run, n)``, load ``(run, node, words)``).

    ``source(run, node, cls, item, est, slots[, origin])``, where origin tells synopses of one node apart; ``edges(run, src, dst, level)`` are the transmissions that arrive. Levels
    are fused from the outermost in; fusion depends on order and is grouped by receiver, on pruned rows only. Copies of one
    synopsis that reach a node over several neighbours leave slot minima unchanged. An entry is a word for its item and
    ``slot_words`` for each slot.
    """
    item_type, eta = source.schema["item"].dataType.simpleString(), eta_for(eps_c)
    schema = f"run string, node long, cls int, item {item_type}, est double, slots array<double>"

    def fuse(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        out = fuse_node(pdf, eps, log_n, eta, k)
        out.insert(0, "node", key[1])
        out.insert(0, "run", key[0])
        if item_type == "bigint":
            out["item"] = out["item"].astype("Int64")
        return out

    source = source if "origin" in source.columns else source.withColumn("origin", F.col("node"))
    level = edges.select("run", F.col("src").alias("node"), "level").distinct()
    arriving = load = None
    for at in range(depth, -1, -1):
        own = source.join(level.where(F.col("level") == at), ["run", "node"]).drop("level") if at else source.where(F.col("node") == ROOT)
        own = own.select("run", "node", "cls", "item", "est", "slots", "origin")
        rows = own if arriving is None else own.unionByName(arriving)
        done = settle(rows.groupBy("run", "node").applyInPandas(fuse, schema), "fused")
        if at:
            words = done.groupBy("run", "node").agg(F.ceil(F.sum(F.lit(1 + (k * slot_words or 1)))).alias("words"))
            load = words if load is None else load.union(words)
            sent = edges.where(F.col("level") == at).select("run", F.col("src").alias("node"), "dst")
            arriving = done.join(sent, ["run", "node"]).select("run", F.col("dst").alias("node"), "cls", "item", "est", "slots", F.col("node").alias("origin"))
    if k:
        least = done.select("run", "item", F.posexplode("slots")).groupBy("run", "item", "pos").agg(F.min("col").alias("least"))
        final = least.groupBy("run", "item").agg(((k - 1) / F.sum("least")).alias("est"))
    else:
        final = done.groupBy("run", "item").agg(F.sum("est").alias("est"))
    return final.where("item is not null"), final.where("item is null").select("run", F.col("est").alias("n")), load


def heavy_convert(summary: DataFrame, eps: float, log_n: float, k: int = 0, grain: float = 0.0, extra: tuple[str, ...] = ()) -> DataFrame:
    """A tree summary ``(node, n, item, est)`` as a synopsis: estimates are put through the source's threshold as if they were true counts."""
    key = [*extra, "node"]
    head = summary.select(*key, "n").distinct().where("n > 0").withColumn("cls", F.floor(F.log2("n")).cast("int"))
    line = F.lit(0.0) if log_n <= 0 else F.col("cls") * F.col("n") * eps / log_n
    kept = summary.drop("n").where("item is not null").join(head, key).where(F.col("est") > line).select(*key, "cls", "n", "item", "est")
    rows = kept.union(head.select(*key, "cls", "n", F.lit(None).cast(summary.schema["item"].dataType), F.col("n").alias("est")))
    return _slots(rows, k, grain)


def hybrid_heavy(local: DataFrame, net, modes: DataFrame, heard: DataFrame, low_heard: DataFrame, eps_a: float, eps_b: float, gradient: list[float], log_n: float, eps_c: float, k: int, grain: float = 0.0) -> tuple[DataFrame, DataFrame]:
    """(``(run, item, est)``, ``(run, n)``) of one epoch of each run: tree summaries with tolerance eps_a below the zone, converted at its border, synopses with eps_b inside; the root adds both.

    ``modes(run, node, mode)``; ``heard(run, src, dst)`` are the transmissions of multipath nodes that arrive, and
    ``low_heard`` those of tree nodes, which may have been sent more often. A zone without nodes is the tree algorithm, one
    with all nodes the multipath algorithm. All runs share the jobs.
    """
    run = ("run",)
    t, m = (settle(modes.where(F.col("mode") == x).select("run", "node"), x.lower()) for x in "TM")
    low = net.tree.join(t, "node").join(low_heard.select("run", F.col("src").alias("node"), F.col("dst").alias("parent")), ["run", "node", "parent"], "left_semi").select("run", "node", "parent")
    low = settle(low, "low")
    high = settle(net.heights.select("node", "height").join(t, "node").select("run", "node", "height"), "heights")
    top = high.agg(F.coalesce(F.max("height"), F.lit(0))).first()[0]
    entries = local.join(high, "node").select("run", "node", "item", F.col("cnt").cast("double").alias("est"), "height")
    headers = local.groupBy("node").agg(F.sum("cnt").cast("double").alias("n")).join(high, "node").select("run", "node", "n", F.lit(0.0).alias("spent"), "height")
    border = None
    out = low.join(t.withColumnRenamed("node", "parent"), ["run", "parent"], "left_anti").select("run", "node", "parent")
    up = low.join(high.select("run", F.col("node").alias("parent"), F.col("height").alias("above")), ["run", "parent"]).select("run", "node", "parent", "above")
    for h in range(1, top + 1):
        kept, head = summary_step(entries.where(F.col("height") == h).select("run", "node", "item", "est"), headers.where(F.col("height") == h).select("run", "node", "n", "spent"), gradient, h, run)
        kept, head = settle(kept, "kept"), settle(head, "head")
        told = head.join(out, ["run", "node"]).join(kept, ["run", "node"], "left").select("run", "node", "parent", "n", "item", "est")
        border = told if border is None else border.union(told)
        if h < top:
            entries = settle(entries.where(F.col("height") > h).union(kept.join(up, ["run", "node"]).select("run", F.col("parent").alias("node"), "item", "est", "above")), "entries")
            headers = settle(headers.where(F.col("height") > h).union(head.join(up, ["run", "node"]).select("run", F.col("parent").alias("node"), "n", "spent", "above")), "headers")
    source = mp_generate(local, eps_b, log_n, k, grain).join(m, "node").select("run", "node", "cls", "item", "est", "slots", F.col("node").alias("origin"))
    direct = None
    if border is not None:
        border = settle(border, "border")
        direct = border.where(F.col("parent") == ROOT)
        turned = heavy_convert(border.where(F.col("parent") != ROOT).drop("parent"), eps_b, log_n, k, grain, run)
        # A converted summary enters at its receiver under the sender's id.
        at = border.select("run", "node", "parent").distinct()
        source = source.unionByName(turned.join(at, ["run", "node"]).select("run", F.col("parent").alias("node"), "cls", "item", "est", "slots", F.col("node").alias("origin")))
    inner = m.withColumnRenamed("node", "dst").union(m.select("run").distinct().select("run", F.lit(ROOT).cast("long")))
    zone = heard.join(m.withColumnRenamed("node", "src"), ["run", "src"], "left_semi").join(inner, ["run", "dst"], "left_semi")
    level = net.rings.select(F.col("node").alias("src"), "level")
    silent = m.join(net.rings, "node").select("run", F.col("node").alias("src"), F.lit(-1).cast("long").alias("dst"), "level")
    edges = settle(zone.join(level, "src").select("run", "src", "dst", "level").union(silent), "edges")
    est, n, _ = multipath_heavy(settle(source, "source"), edges, net.depth, eps_b, log_n, eps_c, k)
    est, n = est.select("run", "item", "est"), n.select("run", "n")
    if direct is not None:
        est = est.union(direct.where("item is not null").select("run", "item", "est")).groupBy("run", "item").agg(F.sum("est").alias("est"))
        n = n.union(direct.select("run", "node", "n").distinct().select("run", "n")).groupBy("run").agg(F.coalesce(F.sum("n"), F.lit(0.0)).alias("n"))
    return est, n


# --- earlier methods -----------------------------------------------------------------------------------------------


def counting_heavy(local: DataFrame, budget_words: int = 1000, extra: tuple[str, ...] = (), replay: bool = True) -> DataFrame:
    """A synopsis count for every item in a message of ``budget_words``: ``(item, est)``.

    Items share the budget: each takes a word for its id, and the rest of its share in maps, at most 40. A node's count
    becomes one sum synopsis, however often the item occurs there. Synopses are fused by OR, so any set of paths that
    reaches the root gives the same maps, and what is lost on the way is a matter of which nodes are in ``local``.
    """
    e = list(extra)
    own = local.groupBy(*e, "node", "item").agg(F.sum("cnt").alias("cnt"))
    fused = synopsis.sum_synopses(own, "cnt", (*e, "item"), F.lit("ct"), F.col("item"), F.col("node"), *map(F.col, e), replay=replay)
    items = fused.groupBy(*e).agg(F.count("*").alias("items")) if e else fused.agg(F.count("*").alias("items"))
    maps = F.least(F.lit(synopsis.MAPS), F.greatest(F.lit(1), F.floor(F.lit(budget_words) / F.col("items")) - 1))
    rows = fused.join(F.broadcast(items), e) if e else fused.join(F.broadcast(items))
    return rows.select(*e, "item", synopsis.fm_estimate_of(maps).alias("est"))


def sampling_heavy(local: DataFrame, k: int = 1000, extra: tuple[str, ...] = ()) -> tuple[DataFrame, DataFrame]:
    """(``(item, est)``, ``(n)``) of a uniform sample of k occurrences, those with the least draws: mergeable, and proof against duplicates.

    The draws of the occurrences of an item at a node are exponential; their least k come in order, each a step after the
    one before, so no more than k rows arise however often the item occurs.
    """
    from pyspark.sql import Window

    e = list(extra)
    turns = local.withColumn("nth", F.explode(F.sequence(F.lit(1).cast("long"), F.least(F.col("cnt"), F.lit(k)))))
    gap = -F.log1p(-draw("bs", F.col("node"), F.col("item"), F.col("nth"), *map(F.col, e))) / (F.col("cnt") - F.col("nth") + 1)
    line = Window.partitionBy(*e, "node", "item").orderBy("nth").rowsBetween(Window.unboundedPreceding, 0)
    turns = turns.select(*e, "node", "item", "nth", F.sum(gap).over(line).alias("draw"))
    if e:
        rank = F.row_number().over(Window.partitionBy(*e).orderBy("draw", "node", "item", "nth"))
        taken = settle(turns.withColumn("rank", rank).where(F.col("rank") <= k).drop("rank"), "sample")
    else:
        taken = settle(turns.orderBy("draw", "node", "item", "nth").limit(k), "sample")
    return taken.groupBy(*e, "item").agg(F.count("*").cast("double").alias("est")), taken.groupBy(*e).agg(F.count("*").cast("double").alias("n"))


def quantile_heavy(local: DataFrame, net, eps: float) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(root's ``(item, est)``, its ``(n)``, load) by quantile summaries pruned alike at every node: an item's count is its rank gap in the root's summary."""
    from meshagg.operators.quantiles import quantile_tree

    h = net.heights.agg(F.max("height")).first()[0]
    b = math.ceil(2 * h / eps)
    root, n, load = quantile_tree(local.select("node", F.col("item").cast("double").alias("value"), "cnt"), net.tree, net.heights, [b] * h)
    est = root.select(F.col("value").cast("long").alias("item"), ((F.col("rmin") + F.col("rmax") - F.col("bmin") - F.col("bmax")) / 2).alias("est"))
    return est.where("est > 0"), n, load


def words_of_load(load: DataFrame) -> DataFrame:
    """``(total, average, largest)`` words sent per node."""
    return load.agg(F.sum("words").alias("total"), F.avg("words").alias("average"), F.max("words").alias("largest"))
