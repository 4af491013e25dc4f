"""Benchmark decontamination by greedy string tiling over shared token seeds; reordered passages count in full."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meshagg.llm.shared import materialise, table
from meshagg.llm.tokens import Words, chunks, grams

#: Shortest tile in words, least share of a test item that tiles must cover, and most words of all test items for which seeds are broadcast.
TILE, COVERAGE, BROADCAST_WORDS = 5, 0.8, 2_000_000

_MARKS = np.zeros(256, bool)
_MARKS[[c for c in range(33, 127) if not chr(c).isalnum()]] = True


def plain_words(data: np.ndarray, offsets: np.ndarray) -> Words:
    """Words in ASCII lower case, with ASCII punctuation as white space."""
    return Words(np.where(_MARKS[data], np.uint8(32), data), offsets, lower=True)


def tile(item: np.ndarray, text: np.ndarray, least: int = TILE) -> list[tuple[int, int, int]]:
    """Greedy string tiles ``(start in item, start in text, length)``: again and again the longest match of unmarked words, until none has ``least``.

    Seeds are equal windows of ``least`` words found by their rolling (Karp-Rabin) fingerprints; each is extended word
    by word. Ties go to the first place in the item, then in the text. An item shorter than ``least`` is one window.
    """
    least = min(least, len(item))
    if not least or len(text) < least:
        return []
    a, b = grams(item, least)[: len(item) - least + 1], grams(text, least)[: len(text) - least + 1]
    where: dict[int, list[int]] = {}
    for i, g in enumerate(a.tolist()):
        where.setdefault(g, []).append(i)
    seeds = [(i, int(j)) for j in np.flatnonzero(np.isin(b, a)) for i in where[int(b[j])]]
    free_a, free_b = np.ones(len(item), bool), np.ones(len(text), bool)
    runs: list[tuple[int, int, int]] = []
    have = set(seeds)
    for i, j in seeds:  # the first seed of each diagonal run stands for it
        if (i - 1, j - 1) not in have:
            n = least
            while (i + n - least + 1, j + n - least + 1) in have:
                n += 1
            runs.append((i, j, n))
    tiles = []
    while runs:
        runs.sort(key=lambda r: (-r[2], r[0], r[1]))
        i, j, n = runs[0]
        tiles.append((i, j, n))
        free_a[i : i + n] = False
        free_b[j : j + n] = False
        left = []
        for i, j, n in runs[1:]:  # what earlier tiles left of a run
            open_ = free_a[i : i + n] & free_b[j : j + n]
            if open_.all():
                left.append((i, j, n))
                continue
            edge = np.flatnonzero(np.diff(np.concatenate([[0], open_.view(np.int8), [0]])))
            left += [(i + int(s), j + int(s), int(e - s)) for s, e in edge.reshape(-1, 2) if e - s >= least]
        runs = left
    return tiles


class Seeds:
    """The words of all test items and an index from seed fingerprint to items; as large as the benchmark."""

    def __init__(self, ids: list[int], items: list[np.ndarray], least: int):
        self.ids, self.items, self.least = ids, items, least
        self.windows = [grams(w, min(least, len(w)))[: max(1, len(w) - least + 1)] if len(w) else np.zeros(0, np.uint64) for w in items]
        found = [(int(g), n) for n, w in enumerate(self.windows) for g in set(w.tolist())]
        found.sort()
        self.gram, self.item = np.array([f[0] for f in found], np.uint64), np.array([f[1] for f in found], np.int64)
        self.sizes = sorted({min(least, len(w)) for w in items if len(w)})

    def reach(self, n: int, held: np.ndarray) -> int:
        """Words of item ``n``, repeats counted, inside a window whose fingerprint is ``held``; tiles cover no more."""
        words = len(self.items[n])
        at = np.flatnonzero(np.isin(self.windows[n], held))
        edge = np.zeros(words + 1, np.int64)
        np.add.at(edge, at, 1)
        np.add.at(edge, at + min(self.least, words), -1)
        return int((np.cumsum(edge)[:-1] > 0).sum())


def item_words(texts: list[str | None]) -> list[np.ndarray]:
    out: list[np.ndarray] = []
    for first, last, data, offsets in chunks(pa.array(texts, pa.string())):
        w = plain_words(data, offsets)
        out += [w.hash[w.first[i] : w.first[i + 1]] for i in range(last - first)]
    return out


def _scan(seeds: Seeds, coverage: float):
    def near(at: np.ndarray, size: int, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The words within ``size`` of a seed, with a gap between stretches."""
        keep = np.zeros(len(words), bool)
        for s in at:
            keep[max(0, s - size) : s + size] = True
        edge = np.flatnonzero(np.diff(np.concatenate([[0], keep.view(np.int8), [0]]))).reshape(-1, 2)
        return edge[:, 0], edge[:, 1]

    def run(batches):
        for batch in batches:
            rows: list[tuple] = []
            ids = batch.column("doc_id").to_pylist()
            for first, last, data, offsets in chunks(batch.column("text")):
                w = plain_words(data, offsets)
                if not len(w.hash):
                    continue
                doc = np.repeat(np.arange(last - first), np.diff(w.first))
                pairs: dict[tuple[int, int], list[int]] = {}
                windows = {}
                for size in seeds.sizes:
                    g = windows[size] = grams(w.hash, size)
                    lo, hi = np.searchsorted(seeds.gram, g, "left"), np.searchsorted(seeds.gram, g, "right")
                    for at in np.flatnonzero(hi > lo):
                        if at + size <= w.first[doc[at] + 1]:
                            for n in seeds.item[lo[at] : hi[at]]:
                                pairs.setdefault((int(doc[at]), int(n)), []).append(int(at))
                for (d, n), at in pairs.items():
                    item = seeds.items[n]
                    if seeds.reach(n, windows[min(seeds.least, len(item))][at]) < coverage * len(item):
                        continue
                    text = w.hash[w.first[d] : w.first[d + 1]]
                    starts, ends = near(np.array(at) - w.first[d], len(item), text)
                    gap = np.zeros(1, np.uint64)  # no word's fingerprint
                    part = np.concatenate([x for s, e in zip(starts, ends, strict=True) for x in (text[s:e], gap)])
                    tiles = tile(item, part, seeds.least)
                    covered = sum(t[2] for t in tiles)
                    if covered >= coverage * len(item):
                        rows.append((ids[first + d], seeds.ids[n], len(item), covered, len(tiles), covered / len(item)))
            yield pa.RecordBatch.from_pylist([dict(zip(("doc_id", "item_id", "n_words", "n_covered", "n_tiles", "coverage"), r, strict=True)) for r in rows], schema=_OUT)

    return run


_OUT = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("n_words", pa.int64()), ("n_covered", pa.int64()), ("n_tiles", pa.int64()), ("coverage", pa.float64())])
_DDL = "doc_id long, item_id long, n_words long, n_covered long, n_tiles long, coverage double"


def _seed_rows(least: int, size: int):
    """``(id, gram, n)``: windows of ``size`` words (0: of ``least``, or the whole text if that is shorter), and at how many places a text has each."""

    def run(batches):
        for batch in batches:
            for first, last, data, offsets in chunks(batch.column("text")):
                w = plain_words(data, offsets)
                n = np.diff(w.first)
                doc = np.repeat(np.arange(last - first), n)
                wide = np.minimum(n, least)[doc] if size == 0 else np.full(len(doc), size)
                keep = np.arange(len(doc)) + wide <= w.first[1:][doc] if len(doc) else np.zeros(0, bool)
                g = np.zeros(len(doc), np.uint64)
                for k in np.unique(wide):
                    g = np.where(wide == k, grams(w.hash, int(k)), g)
                ids = np.array(batch.column("id").to_pylist()[first:last], np.int64)
                rows = pa.table({"id": pa.array(ids[doc[keep]], pa.int64()), "gram": pa.array(g[keep].view(np.int64))}).group_by(["id", "gram"]).aggregate([([], "count_all")])
                yield from rows.select(["id", "gram", "count_all"]).rename_columns(["id", "gram", "n"]).to_batches()

    return run


def _tile_pairs(least: int, coverage: float):
    def run(batches):
        for pdf in batches:
            rows = []
            for d, n, text, item in zip(pdf["doc_id"], pdf["item_id"], pdf["text"], pdf["item"], strict=True):
                words, asked = item_words([text])[0], item_words([item])[0]
                tiles = tile(asked, words, least)
                covered = sum(t[2] for t in tiles)
                if len(asked) and covered >= coverage * len(asked):
                    rows.append((d, n, len(asked), covered, len(tiles), covered / len(asked)))
            yield pd.DataFrame(rows, columns=_OUT.names).astype({c: "float64" if c == "coverage" else "int64" for c in _OUT.names})

    return run


def contaminated(docs: DataFrame, benchmark: DataFrame, least: int = TILE, coverage: float = COVERAGE, broadcast_words: int = BROADCAST_WORDS) -> DataFrame:
    """Pairs of a document and a test item that it holds: ``(doc_id, item_id, n_words, n_covered, n_tiles, coverage)``.

    A pair counts when tiles of at least ``least`` words, each taken from anywhere in the document, cover ``coverage`` of
    the item's words. Words are compared in ASCII lower case without ASCII punctuation. Null and empty texts and items
    match nothing; equal items each give their pair; empty tables give no rows; further columns are ignored; ids must
    not be null. The size of the benchmark is checked: up to ``broadcast_words`` words its seeds go to every executor;
    beyond that documents and items meet in a shuffle join on each item's rarest seeds, and pairs are tiled after it.
    """
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text"))
    words = items.agg(F.sum(F.coalesce(F.length("text"), F.lit(0)))).first()[0] or 0
    if words / 2 <= broadcast_words:
        held = items.collect()
        seeds = Seeds([r.item_id for r in held], item_words([r.text for r in held]), least)
        return docs.mapInArrow(_scan(seeds, coverage), _DDL)
    asked = items.withColumnRenamed("item_id", "id").mapInArrow(_seed_rows(least, 0), "id long, gram long, n long").select(F.col("id").alias("item_id"), "gram", "n")
    asked = materialise(asked, "asked")
    grams_ = asked.select("gram").distinct()
    found = None
    for size in range(1, least + 1):  # items shorter than a tile are sought as a whole
        rows = docs.withColumnRenamed("doc_id", "id").mapInArrow(_seed_rows(least, size), "id long, gram long, n long")
        rows = rows.select(F.col("id").alias("doc_id"), "gram").join(grams_, "gram", "left_semi")
        found = rows if found is None else found.union(rows)
    found = materialise(found, "found")
    # Tiles that cover enough words hold at least ``need`` of an item's windows, so a document shares one of any
    # windows - need + 1 with it: the rarest ones are asked for, and a common window brings no pairs by itself.
    held = asked.join(found.groupBy("gram").agg(F.count("*").alias("seen")), "gram", "left").withColumn("seen", F.coalesce("seen", F.lit(0)))
    held = held.withColumn("windows", F.sum("n").over(Window.partitionBy("item_id")))
    words_ = F.when(F.col("windows") == 1, 1).otherwise(F.col("windows") + least - 1)
    held = held.withColumn("need", F.greatest(F.lit(1), F.ceil(words_ * coverage / least - 1e-9)))
    rarer = Window.partitionBy("item_id").orderBy("seen", "gram").rowsBetween(Window.unboundedPreceding, -1)
    rare = held.withColumn("before", F.coalesce(F.sum("n").over(rarer), F.lit(0))).where("before <= windows - need").select("item_id", "gram")
    pairs = found.join(rare, "gram").select("doc_id", "item_id").distinct()
    return pairs.join(docs, "doc_id").join(items.withColumnRenamed("text", "item"), "item_id").mapInPandas(_tile_pairs(least, coverage), _DDL)


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` that hold no test item, with their columns as they are."""
    found = contaminated(docs, benchmark, **options).select("doc_id").distinct()
    return docs.join(found, "doc_id", "left_anti").select(*docs.columns)


def op2_contaminated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
