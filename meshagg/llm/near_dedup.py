"""Near-duplicate groups by compressed min-hash registers (leading-zero count and mantissa bits per bucket).

Path: shingle sets -> equal sets collapse onto their smallest document -> 128 registers of 16 bits -> 32 bands of four
registers -> members of a band are compared with its smallest document -> collision-corrected estimate -> the exact
Jaccard of the full sets -> components. Bands that still hold several components are then compared block by block,
so that a band's choice of centre loses no link. For bands, though not for estimates, the empty buckets of a small set
borrow registers of its other buckets, so that a band always stands for four draws and one shingle in common is not enough.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshagg.llm.components import connected_components
from meshagg.llm.shared import materialise, table
from meshagg.llm.tokens import mix, shingle_sets

BUCKET_BITS, ZERO_BITS, MANTISSA_BITS, ROWS_A_BAND = 7, 6, 10, 4
BUCKETS = 1 << BUCKET_BITS
BANDS = BUCKETS // ROWS_A_BAND
EMPTY = np.uint16(0)
#: A share of all documents beyond which copies of one set are a hot group.
HOT = 0.002
#: Constant of the expected number of random register collisions (published approximation).
COLLISION = 0.169919487159739093975315012348


def registers(hashes: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """A row of 128 registers per set. A bucket's register describes its least hash: 1 + zeros before the first one bit, then the ten bits after it; 0 if the bucket is empty."""
    n = len(bounds) - 1
    out = np.zeros((n, BUCKETS), np.uint16)
    if not len(hashes):
        return out
    doc = np.repeat(np.arange(n), np.diff(bounds))
    bucket = (hashes >> np.uint64(64 - BUCKET_BITS)).astype(np.int64)
    cell = doc * BUCKETS + bucket
    least = np.ones(len(cell), bool)
    least[1:] = cell[1:] != cell[:-1]  # hashes are sorted within a set, so the first of a bucket is its least
    rest = hashes[least] << np.uint64(BUCKET_BITS)
    top = rest
    zeros = np.zeros(len(rest), np.uint64)
    for step in (32, 16, 8, 4, 2, 1):
        small = top < (np.uint64(1) << np.uint64(64 - step))
        zeros[small] += np.uint64(step)
        top = np.where(small, top << np.uint64(step), top)
    zeros = np.minimum(zeros, np.uint64((1 << ZERO_BITS) - 2))
    mantissa = (top << np.uint64(1)) >> np.uint64(64 - MANTISSA_BITS)
    out.reshape(-1)[cell[least]] = ((zeros + np.uint64(1)) << np.uint64(MANTISSA_BITS) | mantissa).astype(np.uint16)
    return out


@lru_cache(1)
def _donors() -> np.ndarray:
    """(attempt, bucket): the buckets that an empty one asks for a register, all of them in a fixed pseudorandom order."""
    return np.argsort(mix(np.arange(1, BUCKETS * BUCKETS + 1, dtype=np.uint64)).reshape(BUCKETS, BUCKETS), axis=1).T


def densify(regs: np.ndarray) -> np.ndarray:
    """Registers in which each empty bucket holds that of the first filled bucket it asks; rows without any stay empty. A register of two sets is equal with the chance of their Jaccard, filled or borrowed."""
    out = regs.copy()
    row, cell = np.nonzero((regs == EMPTY) & (regs != EMPTY).any(1)[:, None])
    for donor in _donors():
        if not len(row):
            break
        got = regs[row, donor[cell]]
        out[row, cell] = got
        row, cell = row[got == EMPTY], cell[got == EMPTY]
    return out


def band_keys(regs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Keys of the bands with any register filled: (row, key)."""
    words = np.ascontiguousarray(regs).view(np.uint64).reshape(len(regs), BUCKETS // ROWS_A_BAND)
    keys = mix(words ^ mix(np.arange(1, words.shape[1] + 1, dtype=np.uint64))[None, :])
    keys = keys & ~np.uint64(BANDS - 1) | np.arange(words.shape[1], dtype=np.uint64)  # the last bits number the band
    row, band = np.nonzero(words)
    return row, keys[row, band].view(np.int64)


def estimate(x: np.ndarray, y: np.ndarray, n: np.ndarray, m: np.ndarray) -> np.ndarray:
    """Jaccard estimates of pairs of register rows for sets of n and m members, less the collisions expected by chance."""
    used = ((x | y) != 0).sum(1)
    equal = ((x == y) & (x != 0)).sum(1)
    chance = COLLISION * 2.0 ** (BUCKET_BITS - MANTISSA_BITS) * 4 * n * m / np.maximum(1, (n + m).astype(float) ** 2)
    return np.maximum(0, equal - np.minimum(chance, equal * 0.5)) / np.maximum(1, used)


def _binary(rows: np.ndarray) -> pa.Array:
    width = rows.shape[1] * rows.itemsize
    return pa.FixedSizeBinaryArray.from_buffers(pa.binary(width), len(rows), [None, pa.py_buffer(np.ascontiguousarray(rows))]).cast(pa.binary())


def _sketcher(shingle: int):
    def run(batches):
        for batch in batches:
            for first, last, hashes, bounds in shingle_sets(batch.column("text"), shingle):
                n = np.diff(bounds)
                prints = np.zeros((2, last - first), np.uint64)
                if len(hashes):
                    full = n > 0
                    for i, salt in enumerate((0x51ED270B, 0xB492B66F)):
                        prints[i, full] = np.add.reduceat(mix(hashes ^ np.uint64(salt)), bounds[:-1][full])
                regs = registers(hashes, bounds)
                row, key = band_keys(densify(regs))
                at = np.searchsorted(row, np.arange(last - first + 1)).astype(np.int32)
                yield pa.record_batch([batch.column("doc_id").slice(first, last - first).cast(pa.int64()), pa.array(n.astype(np.int64)), pa.array(prints[0].view(np.int64)), pa.array(prints[1].view(np.int64)), _binary(regs), pa.ListArray.from_arrays(pa.array(at), pa.array(key))], names=["doc_id", "n_shingles", "print_a", "print_b", "regs", "bands"])

    return run


def _estimator(least: float):
    def run(batches):
        for b in batches:
            if b.num_rows:
                x, y = (np.frombuffer(b.column(c).cast(pa.binary(2 * BUCKETS)).buffers()[1], np.uint16).reshape(-1, BUCKETS)[b.column(c).offset :][: b.num_rows] for c in ("regs_a", "regs_b"))
                keep = estimate(x, y, b.column("n_a").to_numpy(), b.column("n_b").to_numpy()) >= least
                yield b.select(["a", "b"]).filter(pa.array(keep))

    return run


def _verifier(shingle: int, percent: int):
    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                sets = []
                for c in ("text_a", "text_b"):
                    sets.append([h[bounds[i] : bounds[i + 1]] for first, last, h, bounds in shingle_sets(part.column(c), shingle) for i in range(last - first)])
                keep = []
                for x, y in zip(*sets, strict=True):
                    common = len(np.intersect1d(x, y, assume_unique=True))
                    keep.append(100 * common >= percent * (len(x) + len(y) - common) and common > 0)
                yield part.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return run


def _by_tile(work, columns: dict[str, str]):
    """Apply ``work`` to the rows of each (band, x, y); rows come sorted by tile."""

    def run(batches):
        rest = None
        for pdf in batches:
            pdf = pdf if rest is None else pd.concat([rest, pdf], ignore_index=True)
            if not len(pdf):
                continue
            key = pdf[["band", "x", "y"]].to_numpy()
            cut = np.flatnonzero((key[1:] != key[:-1]).any(1)) + 1
            rest = pdf.iloc[cut[-1] if len(cut) else 0 :]
            done = [work(pdf.iloc[lo:hi]) for lo, hi in zip([0, *cut[:-1]], cut, strict=False)]
            if done:
                yield pd.concat(done).astype(columns)
        if rest is not None:
            yield work(rest).astype(columns)

    return run


def _likely(pdf: pd.DataFrame, percent: int, least: float):
    """(left row, rows on the right of other components whose sizes and registers allow a link) of a tile.

    Two documents may meet in many bands; they are compared in the first open one that they share.
    """
    n, (left, right) = pdf["n_shingles"].to_numpy(), (np.flatnonzero(pdf[c].to_numpy()) for c in ("left", "right"))
    comp = np.unique(pdf["component"].to_numpy(), return_inverse=True)[1]
    regs = np.frombuffer(b"".join(pdf["regs"]), np.uint16).reshape(-1, BUCKETS)
    nth = int(pdf["band"].iloc[0]) & (BANDS - 1)
    open_ = (pdf["open"].to_numpy()[:, None] >> np.arange(BANDS)) & 1 > 0
    before = np.ascontiguousarray(np.where(open_, densify(regs).view(np.uint64), 0)[:, :nth].T)  # open bands before this one
    for i in left:
        j = right[(comp[right] != comp[i]) & (100 * np.minimum(n[right], n[i]) >= percent * np.maximum(n[right], n[i]))]
        if len(j) and len(own := np.flatnonzero(before[:, i])):
            j = j[~(before[own] == before[own, i][:, None]).any(0)[j]]
        j = j[estimate(regs[i][None, :], regs[j], n[i], n[j]) >= least] if len(j) else j
        if len(j):
            yield i, j, comp


def _live(percent: int, least: float):
    """The rows of a tile that registers leave any partner in; no more rows than came in, and no texts."""

    def work(pdf: pd.DataFrame) -> pd.DataFrame:
        keep = np.zeros(len(pdf), bool)
        for i, j, _ in _likely(pdf, percent, least):
            keep[i] = keep[j] = True
        return pdf.loc[keep, list(_TILE)]

    return _by_tile(work, _TILE)


_TILE = {"band": "int64", "x": "int32", "y": "int32", "doc_id": "int64", "component": "int64", "left": "bool", "right": "bool"}


def _links(shingle: int, percent: int, least: float):
    """Verified links across components in each tile, no more than join its members together."""

    def work(pdf: pd.DataFrame) -> pd.DataFrame:
        ids, n = pdf["doc_id"].to_numpy(), pdf["n_shingles"].to_numpy()
        parts = [(h, np.diff(bounds)) for _, _, h, bounds in shingle_sets(pa.array(pdf["text"], pa.string()), shingle)]
        local = np.unique(np.concatenate([x[0] for x in parts]), return_inverse=True)[1]
        at, mark = np.concatenate([[0], np.cumsum(np.concatenate([x[1] for x in parts]))]), np.zeros(local.max() + 1, np.int64)
        out: list[tuple] = []
        for i, j, comp in _likely(pdf, percent, least):
            j = j[comp[j] != comp[i]]  # links found since may have joined them
            own = local[at[i] : at[i + 1]]
            mark[own] = 1
            common = np.array([mark[local[at[k] : at[k + 1]]].sum() for k in j], np.int64)
            mark[own] = 0
            for k in j[100 * common >= percent * (n[i] + n[j] - common)]:
                if comp[k] != comp[i]:
                    comp[comp == comp[k]] = comp[i]
                    out.append((min(ids[i], ids[k]), max(ids[i], ids[k])))
        return pd.DataFrame(out, columns=["a", "b"])

    return _by_tile(work, {"a": "int64", "b": "int64"})


def near_duplicates(docs: DataFrame, shingle: int = 5, percent: int = 80, block: int = 1024) -> DataFrame:
    """``docs(doc_id, text, ...)`` -> ``(doc_id, n_shingles, component_id, kept, n_links)`` for every row.

    Words are split at ASCII white space and A-Z is lower-cased; a document's set holds its distinct word shingles, or
    its whole word sequence if that is shorter. Documents are linked when 100 * |intersection| >= percent * |union|,
    confirmed on the full sets of 64-bit shingle fingerprints. ``component_id`` is the smallest doc_id reachable,
    ``kept`` marks it, ``n_links`` counts the verified links between different texts that were needed to show it.
    Null and empty texts have empty sets and link with nothing. Rows with one doc_id count as one document that links
    as any of their texts does; a row without one links as its equals do, and alone has a null component. Further columns
    are ignored. An empty table gives no rows. Four of 128 registers make a band: a pair at 0.85 shares a band with
    probability 1 - 5e-11 (0.8: 1 - 5e-8); two short texts with one of about n shingles in common, with 32 / n^4 or so.
    """
    least = percent / 100 - 0.15  # more than four standard deviations of 128 registers
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    sketch = materialise(docs.mapInArrow(_sketcher(shingle), "doc_id long, n_shingles long, print_a long, print_b long, regs binary, bands array<long>"), "sketches")
    same = ["n_shingles", "print_a", "print_b"]
    some = sketch.where("n_shingles > 0").select("doc_id", *same)
    heads = materialise(some.groupBy(*same).agg(F.min("doc_id").alias("head"), F.count("*").alias("size")), "heads")  # a row for each different set
    first = heads.select(F.col("head").alias("doc_id"))

    bands = sketch.select("doc_id", F.explode("bands").alias("band")).join(first, "doc_id", "left_semi")
    busy = bands.groupBy("band").agg(F.min("doc_id").alias("centre"), F.count("*").alias("size")).where("size > 1")
    busy = materialise(bands.join(busy, "band").select("band", "doc_id", "centre", "size"), "bands")
    inside = busy.select("doc_id").distinct()
    texts = materialise(docs.join(inside, "doc_id", "left_semi"), "candidates")
    regs = materialise(sketch.join(inside, "doc_id", "left_semi").select("doc_id", "n_shingles", "regs"), "registers")

    def likely(pairs: DataFrame) -> DataFrame:
        a, b = (regs.select(F.col("doc_id").alias(s), F.col("n_shingles").alias(f"n_{s}"), F.col("regs").alias(f"regs_{s}")) for s in "ab")
        sized = pairs.join(b, "b").join(a, "a").where(f"100 * least(n_a, n_b) >= {percent} * greatest(n_a, n_b)")
        return sized.mapInArrow(_estimator(least), "a long, b long")

    def confirmed(pairs: DataFrame) -> DataFrame:
        a, b = (texts.select(F.col("doc_id").alias(s), F.col("text").alias(f"text_{s}")) for s in "ab")
        return pairs.join(b, "b").join(a, "a").mapInArrow(_verifier(shingle, percent), "a long, b long")

    star = busy.where("doc_id <> centre").select(F.col("centre").alias("a"), F.col("doc_id").alias("b")).distinct()
    star = materialise(likely(star), "stars")
    links = materialise(confirmed(star), "links")
    found = connected_components(links)

    # Bands that hold members of more than one component: compare across components, in blocks of bounded size.
    # A band of two was settled above; of bands with the same members one is enough.
    of = busy.where("size > 2").join(found.withColumnRenamed("node", "doc_id"), "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
    mixed = of.groupBy("band").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count("*").alias("n"), F.sum(F.xxhash64("doc_id").cast("decimal(20,0)")).alias("who")).where("lo <> hi")
    mixed = mixed.groupBy("n", "who").agg(F.min("band").alias("band")).select("band")
    open_ = materialise(of.join(mixed, "band").select("band", "doc_id", "component", "size"), "open")
    # Tiles of a band grow with the root of its size, so that both their number and their size stay moderate. A tile sends on verified links only, as many as join its members.
    dealt = open_.withColumn("n", F.ceil(F.col("size") / F.greatest(F.lit(block), 2 * F.sqrt("size"))).cast("int")).withColumn("i", F.pmod(F.xxhash64("doc_id", "band"), F.col("n")).cast("int"))
    tiles = dealt.select("band", "doc_id", "component", "i", F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("j"))
    tiles = tiles.select("band", F.least("i", "j").alias("x"), F.greatest("i", "j").alias("y"), "doc_id", "component", (F.col("i") <= F.col("j")).alias("left"), (F.col("i") >= F.col("j")).alias("right"))
    dealt_by = lambda rows: rows.repartition("band", "x", "y").sortWithinPartitions("band", "x", "y")
    kind = "band long, x int, y int, doc_id long, component long, left boolean, right boolean"
    number = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("band").bitwiseAND(BANDS - 1).cast("int"))
    regs = materialise(regs.join(open_.groupBy("doc_id").agg(F.bit_or(number).alias("open")), "doc_id"), "registers")
    live = materialise(dealt_by(tiles.join(regs, "doc_id")).mapInPandas(_live(percent, least), kind), "live")  # texts follow only those that can link
    extra = materialise(dealt_by(live.join(regs, "doc_id").join(texts, "doc_id")).mapInPandas(_links(shingle, percent, least), "a long, b long").distinct(), "links")
    links = links.union(extra)
    if not extra.isEmpty():
        found = connected_components(links)

    degree = links.select(F.explode(F.array("a", "b")).alias("head")).groupBy("head").agg(F.count("*").alias("n_links"))
    told = heads.join(found.withColumnRenamed("node", "head"), "head", "left").join(degree, "head", "left")
    told = materialise(told.select(*same, "size", F.coalesce("component", "head").alias("component_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links")), "told")
    # Documents find their set's row; sets of more than HOT of all documents are fewer than 1 / HOT and go to every task.
    most = HOT * (heads.agg(F.sum("size")).first()[0] or 0)
    hot = F.broadcast(told.where(F.col("size") > max(1.0, most)).select(*same, F.struct("component_id", "n_links").alias("_hot")))
    some = some.join(hot, same, "left")
    out = some.where("_hot is not null").select("doc_id", "n_shingles", "_hot.component_id", "_hot.n_links")
    out = out.union(some.where("_hot is null").join(told, same).select("doc_id", "n_shingles", "component_id", "n_links"))
    out = out.union(sketch.where("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"), F.lit(0).cast("long").alias("n_links")))
    return out.select("doc_id", "n_shingles", "component_id", (F.col("doc_id") == F.col("component_id")).alias("kept"), "n_links")


def op1_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), shingle=3, percent=85)
