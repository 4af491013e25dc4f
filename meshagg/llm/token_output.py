"""Token output in training order: every fixed-length sequence gets a global slot by a keyed Feistel permutation; shards have a fixed stride."""

from __future__ import annotations

import base64
import json
import math
import os
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meshagg.llm.shared import materialise, scratch_path, table
from meshagg.llm.tokens import mix

TOKENIZERS = "/opt/tokenizers"
#: Tokens a sequence, sequences a shard; rows a bucket of the training order, and most buckets.
LENGTH, SHARD, ROWS_A_BUCKET, BUCKETS = 512, 4096, 2048, 65_536


@lru_cache(4)
def _encoding(folder: str, name: str):
    import tiktoken

    with open(os.path.join(folder, name), "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    from meshagg import _tokenizer_assets

    return tiktoken.Encoding(name, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def feistel(index: np.ndarray, size: int, key: int, rounds: int = 6) -> np.ndarray:
    """A keyed permutation of 0 .. size - 1: a balanced Feistel network on the least even number of bits that holds ``size``; values at or over ``size`` walk on along their cycle."""
    half = max(1, math.ceil(math.log2(max(2, size)) / 2))
    mask = np.uint64((1 << half) - 1)
    keys = mix(np.arange(1, rounds + 1, dtype=np.uint64) + np.uint64(key % 2**63) * np.uint64(rounds + 1)) if rounds else np.zeros(0, np.uint64)

    def once(x: np.ndarray) -> np.ndarray:
        left, right = x >> np.uint64(half), x & mask
        for k in keys:
            left, right = right, left ^ (mix(right ^ k) & mask)
        return left << np.uint64(half) | right

    with np.errstate(over="ignore"):
        x = once(np.asarray(index, np.uint64))
        while (out := x >= np.uint64(size)).any():
            x[out] = once(x[out])
    return x.astype(np.int64)


def end_of(folder: str, name: str) -> tuple[int, int]:
    """(the token that ends a document, bytes an id): the first id after the vocabulary, two bytes where all ids fit."""
    end = _encoding(folder, name).max_token_value + 1
    return end, 2 if end < 1 << 16 else 4


def _tokenise(folder: str, name: str, length: int):
    def run(batches):
        coder, (end, width) = _encoding(folder, name), end_of(folder, name)
        bucket, held = None, 0  # rows come sorted by bucket
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                ids, sizes, starts = [], [], []
                for text, own in zip(part.column("text").to_pylist(), part.column("bucket").to_pylist(), strict=True):
                    if own != bucket:
                        bucket, held = own, 0
                    row = np.array([*coder.encode_ordinary(text or ""), end], f"<u{width}")
                    ids.append(row.tobytes())
                    sizes.append(-(-len(row) // length))
                    starts.append(held)
                    held += sizes[-1]
                yield pa.record_batch([part.column("doc_id"), part.column("bucket"), pa.array(starts, pa.int64()), pa.array(sizes, pa.int64()), pa.array(ids, pa.binary())], names=["doc_id", "bucket", "before", "sequences", "ids"])

    return run


def _deal(size: int, key: int, length: int, end: int, width: int):
    def run(batches):
        fill, stride = int(end).to_bytes(width, "little"), width * length
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                count = part.column("sequences").to_numpy()
                row = np.repeat(np.arange(part.num_rows), count)
                nth = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
                slot = feistel(part.column("base").to_numpy()[row] + nth, size, key)
                ids = part.column("ids").to_pylist()
                pieces = [ids[r][stride * k : stride * (k + 1)] for r, k in zip(row.tolist(), nth.tolist(), strict=True)]
                held = np.array([len(p) // width for p in pieces], np.int64)
                full = [p + fill * (length - n) for p, n in zip(pieces, held.tolist(), strict=True)]
                yield pa.record_batch([pa.array(slot), pa.array(np.array(part.column("doc_id").to_pylist(), dtype=object)[row], pa.int64()), pa.array(nth), pa.array(held), pa.array(full, pa.binary())], names=["slot", "doc_id", "nth", "n_tokens", "ids"])

    return run


def token_sequences(docs: DataFrame, length: int = LENGTH, shard: int = SHARD, key: int = 20240117, folder: str = TOKENIZERS, name: str = "byte_bpe_50k.tiktoken") -> DataFrame:
    """``docs(doc_id, text, ...)`` -> ``(slot, shard, offset, doc_id, nth, n_tokens, ids)``, a row per sequence, dealt and sorted by slot.

    A document's tokens and an end token are cut into sequences of ``length``; the last is filled up with end tokens and
    ``n_tokens`` tells how many count. ``ids`` holds little-endian ids of 16 bits (32 where the vocabulary needs them), so
    a sequence takes a fixed stride, at ``offset`` of its shard. Slots 0 .. n - 1 are each used once.

    Which sequence gets which slot depends on the key and on the rows alone, not on files, splits or partitions: rows are
    dealt by a hash of id and text into at most 65,536 buckets and numbered there by id and text; the buckets' totals are
    summed on their own. So a run that is repeated, or another copy of the table, trains in the same order. Null and empty texts
    give one sequence with the end token; rows with null ids are numbered by their texts; equal rows count each and are
    interchangeable; an empty table gives no rows; further columns are ignored.
    """
    spark = docs.sparkSession
    end, width = end_of(folder, name)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    buckets = max(1, min(BUCKETS, -(-rows.count() // ROWS_A_BUCKET)))
    rows = rows.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "text"), F.lit(buckets)).cast("int")).repartition("bucket").sortWithinPartitions("bucket", "doc_id", "text")
    path = scratch_path(spark, "tokens")
    rows.mapInArrow(_tokenise(folder, name, length), "doc_id long, bucket int, before long, sequences long, ids binary").write.option("compression", "zstd").parquet(path)
    held = spark.read.parquet(path)
    totals = materialise(held.groupBy("bucket").agg(F.sum("sequences").alias("n")), "totals")  # a row a bucket
    size = totals.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    line = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    first = totals.select("bucket", F.coalesce(F.sum("n").over(line), F.lit(0)).alias("first"))
    placed = held.join(F.broadcast(first), "bucket").select("doc_id", "sequences", "ids", (F.col("first") + F.col("before")).alias("base"))
    out = placed.mapInArrow(_deal(max(1, size), key, length, end, width), "slot long, doc_id long, nth long, n_tokens long, ids binary")
    out = out.withColumn("shard", F.floor(F.col("slot") / shard).cast("long"))
    out = out.repartitionById(max(1, -(-size // shard)), F.col("shard").cast("int")).sortWithinPartitions("slot")
    return out.select("slot", "shard", (F.col("slot") % shard * width * length).alias("offset"), "doc_id", "nth", "n_tokens", "ids")


def write_shards(sequences: DataFrame, folder: str, length: int = LENGTH, shard: int = SHARD, width: int = 2) -> int:
    """Write ``token_sequences`` as ``shard-<n>.bin`` files of fixed stride into a mounted folder that all executors share; the number of sequences.

    Each partition holds one shard, in slot order. A shard is written under a temporary name and renamed when complete, so
    a task that is run again replaces its file. ``shards.json``, written last, tells how many sequences there are; a job
    that was stopped leaves none. A folder that only Spark can write to takes ``sequences.write.parquet``.
    """
    os.makedirs(folder, exist_ok=True)

    def write(rows) -> None:
        out = at = None
        for r in rows:
            if at != r.shard:
                if out:
                    out.close()
                    os.replace(temporary, f"{folder}/shard-{at:08d}.bin")
                at, temporary = r.shard, f"{folder}/.shard-{r.shard:08d}.{os.getpid()}"
                out = open(temporary, "wb")  # noqa: SIM115
            out.write(r.ids)
        if out:
            out.close()
            os.replace(temporary, f"{folder}/shard-{at:08d}.bin")

    sequences.select("shard", "ids").foreachPartition(write)
    sizes = [os.path.getsize(f"{folder}/{f}") for f in sorted(os.listdir(folder)) if f.startswith("shard-")]
    count = sum(sizes) // (width * length)
    told = {"sequences": count, "length": length, "shard": shard, "width": width}
    if any(x != shard * width * length for x in sizes[:-1]) or sum(sizes) != count * width * length:
        raise ValueError("shards of an unexpected size; was the folder empty?")
    with open(f"{folder}/shards.json", "w") as f:
        json.dump(told, f)
    return count


def read_slots(folder: str, first: int = 0, last: int | None = None):
    """(slot, ids) of slots ``first`` .. ``last - 1`` in order, each found by its stride; reading can resume at any slot. A missing or short shard is an error."""
    with open(f"{folder}/shards.json") as f:
        told = json.load(f)
    shard, stride = told["shard"], told["width"] * told["length"]
    last = told["sequences"] if last is None else last
    if not 0 <= first <= last <= told["sequences"]:
        raise IndexError(f"slots {first} to {last} of {told['sequences']}")
    for n in range(first // shard, -(-last // shard)):
        with open(f"{folder}/shard-{n:08d}.bin", "rb") as f:
            f.seek(max(0, first - n * shard) * stride)
            for slot in range(max(first, n * shard), min(last, (n + 1) * shard)):
                row = f.read(stride)
                if len(row) < stride:
                    raise EOFError(f"shard {n} ends before slot {slot}")
                yield slot, np.frombuffer(row, f"<u{told['width']}")


def op6_token_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_sequences(table(spark, sf_dir, "documents"))
