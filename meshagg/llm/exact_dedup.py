"""Exact duplicates through an extendible-hash index kept as tables in the shared folder."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshagg.llm.shared import SPACE, materialise, table

#: Most bits of the directory; owners that share a hot link.
MOST_BITS, SALTS = 20, 64


def directory(loads: dict[int, int], bits: int, capacity: int, first_bits: int = 1) -> list[tuple[int, int, int]]:
    """Buckets ``(first slot, slots, local depth)`` over the ``2 ** bits`` slots of the directory at its largest depth.

    A bucket whose slots hold more than ``capacity`` keys is halved, which doubles the directory where its depth grows,
    until it fits or consists of one slot; what is still too full then is chained.
    """
    total = [0]
    for slot in range(1 << bits):
        total.append(total[-1] + loads.get(slot, 0))
    out, todo = [], [(s << (bits - min(first_bits, bits)), min(first_bits, bits)) for s in range(1 << min(first_bits, bits))]
    while todo:
        slot, depth = todo.pop()
        width = 1 << (bits - depth)
        if depth < bits and total[slot + width] - total[slot] > capacity:
            todo += [(slot, depth + 1), (slot + width // 2, depth + 1)]
        else:
            out.append((slot, width, depth))
    return sorted(out)


def _normal(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.regexp_replace(F.coalesce(F.col("text").cast("string"), F.lit("")), SPACE, " ").alias("body")).withColumn("hash", F.xxhash64("body"))


def exact_duplicates(docs: DataFrame, capacity: int = 16384, hot_share: float = 0.002) -> DataFrame:
    """``docs(doc_id, text, ...)`` -> ``(doc_id, keep_id, group_size, kept, text_sha256, bucket)`` for every row.

    Texts are equal when identical after each run of ASCII white space became one space; null counts as empty, so null
    and empty texts form one group. Of equal texts the smallest doc_id stays. An empty table gives no rows; further
    columns are ignored; rows with a null doc_id join their group but are never kept. ``bucket`` tells where in the
    index a row's text is.

    Entries (hash, digest, doc_id) are written first. Entries of equal hash and digest are summed before they are
    shuffled, so a group of copies of any size is one chain link. Loads per slot, at most 2 ** 20 numbers, give the
    directory, which is kept as a table from slot to bucket. The index holds the chain links by bucket, a range of hash
    values, and is the only way from a row to its group: a row goes through the directory to its bucket, whose owner
    follows the chain of its hash to its digest and compares bytes with the link's text. Rows of a link that holds more
    than ``hot_share`` of all rows (at most 1 / hot_share links) are dealt over ``SALTS`` owners, each with a copy of
    the link. Rows that differ in spite of equal digests are grouped by their whole text.
    """
    spark = docs.sparkSession
    body = _normal(docs).withColumn("text_sha256", F.sha2("body", 256))
    entries = materialise(body.select("doc_id", "hash", "text_sha256"), "entries")
    chains = materialise(entries.groupBy("hash", "text_sha256").agg(F.min("doc_id").alias("head"), F.count("*").alias("size")), "chains")
    links, rows = chains.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
    bits = min(MOST_BITS, max(1, math.ceil(math.log2(max(2, links / capacity))) + 3))
    slot = F.shiftrightunsigned("hash", 64 - bits)
    loads = {r.slot: r.n for r in chains.select(slot.alias("slot")).groupBy("slot").agg(F.count("*").alias("n")).collect()}
    slots = [(s, i) for i, (first, width, _) in enumerate(directory(loads, bits, capacity)) for s in range(first, first + width)]
    doors = F.broadcast(spark.createDataFrame(slots, "slot long, bucket int"))  # 2 ** 20 rows at most

    # The index: links by bucket, those of hot groups once for each salt.
    hot = F.col("size") > F.lit(max(1.0, hot_share * rows))
    link = chains.withColumn("slot", slot).join(doors, "slot").withColumn("hot", hot).withColumn("salt", F.explode(F.when(F.col("hot"), F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))))
    index = materialise(link.select("bucket", "hash", "text_sha256", "salt", "head", "size", "hot").repartition("bucket", "hash", "text_sha256", "salt").sortWithinPartitions("bucket", "hash", "text_sha256"), "index")
    hot_links = F.broadcast(index.where("hot and salt = 0").select("hash", "text_sha256", F.lit(True).alias("_hot")))  # 1 / hot_share rows at most
    key = ["bucket", "hash", "text_sha256", "salt"]

    def found(rows: DataFrame) -> DataFrame:
        """Rows with what the index tells of their link, by way of the directory."""
        rows = rows.withColumn("slot", slot).join(doors, "slot").join(hot_links, ["hash", "text_sha256"], "left")
        rows = rows.withColumn("salt", F.when(F.col("_hot"), F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int")).otherwise(0)).drop("slot", "_hot")
        return rows.join(index.drop("hot").hint("merge"), key)

    member = materialise(found(body).where("size > 1").select("doc_id", "head", "salt", "hash", "body"), "members")
    heads = member.where("doc_id = head").select("head", F.col("body").alias("head_body"), "hash")
    hot_heads = index.where("hot").select("head", F.col("salt").alias("_salt"))
    heads = heads.join(F.broadcast(hot_heads), "head", "left").select("head", "head_body", F.coalesce("_salt", F.lit(0)).alias("salt"))  # SALTS / hot_share rows at most
    differ = materialise(member.where("doc_id is null or doc_id <> head").join(heads.hint("merge"), ["head", "salt"]).where("body <> head_body").select("doc_id", "head", "body"), "collisions")
    out = found(entries).select("doc_id", F.col("head").alias("keep_id"), F.col("size").alias("group_size"), "text_sha256", "bucket")
    if not differ.isEmpty():
        own = differ.groupBy("head", "body").agg(F.min("doc_id").alias("own_id"), F.count("*").alias("own_size"))
        lost = differ.groupBy("head").agg(F.count("*").alias("lost"))
        own = differ.join(own, ["head", "body"]).select("doc_id", "own_id", "own_size")
        out = out.join(own, "doc_id", "left").join(lost.withColumnRenamed("head", "keep_id"), "keep_id", "left")
        out = out.withColumn("group_size", F.coalesce("own_size", F.col("group_size") - F.coalesce("lost", F.lit(0)))).withColumn("keep_id", F.coalesce("own_id", "keep_id"))
    return out.select("doc_id", "keep_id", F.col("group_size").cast("long").alias("group_size"), F.coalesce(F.col("doc_id") == F.col("keep_id"), F.lit(False)).alias("kept"), "text_sha256", "bucket")


def op8_exact_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_duplicates(table(spark, sf_dir, "documents")).drop("bucket")


SQL = r"""
WITH t AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS body FROM documents)
SELECT doc_id, min(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size, doc_id = min(doc_id) OVER g AS kept, sha256(body) AS text_sha256
FROM t WINDOW g AS (PARTITION BY body)
"""
