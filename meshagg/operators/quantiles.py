"""Mergeable quantile summaries up a tree: children are merged, and each node prunes to the size its share of the tolerance allows."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshagg.functions.gradients import steps
from meshagg.operators.deploy import ROOT
from meshagg.store import settle


_BOUNDS = ("rmin", "rmax", "bmin", "bmax")


def prune_sizes(gradient: list[float]) -> list[int]:
    """Entries b(i) to keep at height i, less one: pruning to b + 1 adds 1 / (2 b) to the rank error."""
    return [math.ceil(1 / (2 * s)) if s > 0 else 1 << 30 for s in steps(gradient)]


def merge_summaries(parts: list[pd.DataFrame]) -> pd.DataFrame:
    """One summary out of several. An entry bounds how many values are at most its own (rmin, rmax) and how many are smaller
    (bmin, bmax); bounds add up with what each other summary tells about the entry's value or about its neighbours there."""
    out = parts[0].sort_values("value", kind="stable").reset_index(drop=True)
    for other in parts[1:]:
        rows = []
        for x, y in ((out, other), (other, out)):
            v, at = y["value"].to_numpy(), x["value"].to_numpy()
            left, right = np.searchsorted(v, at, "left"), np.searchsorted(v, at, "right")
            same, nth = right > left, np.minimum(left, len(v) - 1)
            low = np.where(left > 0, y["rmin"].to_numpy()[np.maximum(left - 1, 0)], 0.0)
            high = np.where(left < len(v), y["bmax"].to_numpy()[nth], y["rmax"].iloc[-1])
            add = {c: np.where(same, y[c].to_numpy()[nth], low if c.endswith("min") else high) for c in _BOUNDS}
            rows.append(pd.DataFrame({"value": at, **{c: x[c].to_numpy() + add[c] for c in _BOUNDS}}))
        out = pd.concat(rows).drop_duplicates("value").sort_values("value").reset_index(drop=True)
    return out


def prune(summary: pd.DataFrame, b: int, n: float) -> pd.DataFrame:
    """The entries nearest to b + 1 evenly spread ranks, the ends included."""
    if len(summary) <= b + 1:
        return summary
    mid = ((summary["rmin"] + summary["rmax"]) / 2).to_numpy()
    want = np.linspace(1, n, b + 1)
    at = np.searchsorted(mid, want)
    at = np.clip(at, 1, len(mid) - 1)
    at = np.where(np.abs(mid[at - 1] - want) <= np.abs(mid[at] - want), at - 1, at)
    return summary.iloc[np.unique(np.concatenate([[0], at, [len(mid) - 1]]))]


def _merge_and_prune(b: int):
    def step(pdf: pd.DataFrame) -> pd.DataFrame:
        parts, node = [], pdf["node"].iloc[0]
        for origin, part in sorted(pdf.groupby("origin"), key=lambda x: x[0]):
            part = part.sort_values("value")
            if origin == node:
                ends = part["rmin"].cumsum()
                part = part.assign(rmax=ends, bmin=ends - part["rmin"], bmax=ends - part["rmin"], rmin=ends)
            parts.append(part[["value", *_BOUNDS]].sort_values("value").reset_index(drop=True))
        n = float(sum(p["rmax"].iloc[-1] for p in parts))
        return prune(merge_summaries(parts), b, n).assign(node=node, n=n)[["node", "value", *_BOUNDS, "n"]]

    return step


def quantile_tree(local: DataFrame, tree: DataFrame, heights: DataFrame, sizes: list[int]) -> tuple[DataFrame, DataFrame, DataFrame]:
    """``local(node, value, cnt)`` -> (root's ``(value, rmin, rmax, bmin, bmax)``, its ``(n)``, load ``(node, height, entries, words)``); an entry is five words, the header one."""
    high = settle(heights.select("node", "height"), "heights")
    top = high.agg(F.max("height")).first()[0]
    own = local.groupBy("node", "value").agg(F.sum("cnt").cast("double").alias("cnt"))
    rows = settle(own.join(high, "node").select("node", "height", F.col("node").alias("origin"), "value", F.col("cnt").alias("rmin"), *[F.lit(None).cast("double").alias(c) for c in _BOUNDS[1:]]), "ranks")
    schema = "node long, value double, rmin double, rmax double, bmin double, bmax double, n double"
    load = done = None
    for k in range(1, top + 1):
        done = settle(rows.where(F.col("height") == k).groupBy("node").applyInPandas(_merge_and_prune(sizes[k - 1]), schema), "summaries")
        sent = high.where((F.col("height") == k) & (F.col("node") != ROOT)).join(done.groupBy("node").agg(F.count("*").alias("entries")), "node", "left")
        sent = sent.select("node", "height", F.coalesce("entries", F.lit(0)).alias("entries")).withColumn("words", 5 * F.col("entries") + 1)
        load = sent if load is None else load.union(sent)
        if k < top:
            up = tree.select("node", "parent").join(high.select(F.col("node").alias("parent"), F.col("height").alias("above")), "parent")
            rows = settle(rows.where(F.col("height") > k).union(done.join(up, "node").select(F.col("parent"), "above", F.col("node"), "value", *_BOUNDS)), "ranks")
    root = done.where(F.col("node") == ROOT)
    return root.select("value", *_BOUNDS), root.select("n").distinct(), load


def query_quantile(summary: DataFrame, n: float, share: float) -> DataFrame:
    """The value whose middle rank is nearest to share * n."""
    return summary.select("value", F.abs((F.col("rmin") + F.col("rmax")) / 2 - share * n).alias("off")).orderBy("off", "value").limit(1).select("value")


def check_rank(summary: DataFrame, local: DataFrame, n: float, eps: float, shares: tuple[float, ...]) -> DataFrame:
    """``(share, within)``: whether the answer's true rank interval comes within eps * n of share * n."""
    out = None
    for share in shares:
        answer = query_quantile(summary, n, share)
        rank = local.join(F.broadcast(answer.withColumnRenamed("value", "answer"))).agg(F.sum(F.when(F.col("value") <= F.col("answer"), F.col("cnt"))).alias("hi"), F.coalesce(F.sum(F.when(F.col("value") < F.col("answer"), F.col("cnt"))), F.lit(0)).alias("lo"))
        row = rank.select(F.lit(share).alias("share"), ((F.col("lo") + 1 <= share * n + eps * n + 1) & (F.col("hi") >= share * n - eps * n - 1)).alias("within"))
        out = row if out is None else out.union(row)
    return out
