"""Epochs as event-time windows: exact state needs deduplication, synopsis state takes duplicates as they come, rows behind the watermark are lost messages."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshagg.functions import synopsis
from meshagg.networks import Net
from meshagg.operators import modes as zones
from meshagg.plans import adaptive
from meshagg.sources.io import SCHEMAS
from meshagg.store import folder, settle


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event table as a file stream."""
    return spark.readStream.schema(SCHEMAS["events"]).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and read its result back."""
    spark = stream.sparkSession
    if mode == "complete":
        name = f"sink_{uuid.uuid4().hex}"
        stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{folder(spark)}/{name}").trigger(availableNow=True).start().awaitTermination()
        return spark.table(name)
    path = f"{folder(spark)}/sink-{uuid.uuid4().hex}"
    stream.writeStream.format("parquet").option("checkpointLocation", f"{path}-state").outputMode(mode).trigger(availableNow=True).start(path).awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def tumbling(events: DataFrame, width: str = "6 hours") -> DataFrame:
    return events.groupBy(F.window("ts", width)).agg(F.count("*").alias("n"), F.sum(F.round("value").cast("long")).alias("total")).select(F.unix_timestamp("window.start").alias("start"), "n", "total")


def sliding(events: DataFrame) -> DataFrame:
    return events.groupBy(F.window("ts", "12 hours", "6 hours")).agg(F.count("*").alias("n")).select(F.unix_timestamp("window.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "12 hours") -> DataFrame:
    return events.groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n")).select("user_id", F.unix_timestamp("session_window.start").alias("start"), "n")


def exact_state(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Exact counts: repeated messages are dropped by id within the watermark, so state grows with the ids it spans."""
    once = events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])
    return once.groupBy(F.window("ts", "6 hours")).agg(F.count("*").alias("n")).select(F.unix_timestamp("window.start").alias("start"), "n")


def sketch_state(events: DataFrame) -> DataFrame:
    """Counts by synopsis: 20 numbers of state a window however many rows, and repeated messages change nothing."""
    bits = events.select("ts", *synopsis.fm_count(F.col("event_id")))
    fused = bits.groupBy(F.window("ts", "6 hours")).agg(*synopsis.fm_fuse())
    return fused.select(F.unix_timestamp("window.start").alias("start"), F.round(synopsis.fm_estimate(), 6).alias("estimate"))


def summary_state(events: DataFrame, eps: float = 0.05) -> DataFrame:
    """A running deficient summary per event type: counts are added batch by batch and lowered as the tolerance allows, so state stays below 1 / eps entries."""
    out = "event_type string, item bigint, est double, n bigint"

    def step(key, batches, state):
        n, cut, held = state.get if state.exists else (0, 0.0, "")
        entries = {int(a): float(b) for a, b in (x.split(":") for x in held.split(",") if x)}
        for pdf in batches:
            for item, cnt in pdf["item"].value_counts().items():
                entries[int(item)] = entries.get(int(item), 0.0) + int(cnt)
            n += len(pdf)
            lower = eps * n / 2 - cut  # half the tolerance now, so that the decrement of later batches stays small
            entries, cut = {i: c - lower for i, c in entries.items() if c > lower}, cut + lower
        state.update((n, cut, ",".join(f"{i}:{c}" for i, c in sorted(entries.items()))))
        yield pd.DataFrame([(key[0], i, c, n) for i, c in entries.items()], columns=["event_type", "item", "est", "n"])

    rows = events.select("event_type", F.floor(F.col("value") / 5).cast("long").alias("item"))
    return rows.groupBy("event_type").applyInPandasWithState(step, out, "n bigint, cut double, held string", "append", "NoTimeout")


def controller(spark: SparkSession, events: DataFrame, net: Net, loss: float = 0.2, strategy: str = "uniform", period: int = 10, threshold: float = 0.9, seconds: int = 21_600, place: str | None = None) -> tuple[DataFrame, DataFrame]:
    """The zone under control of a stream: (``(block, pct, action)``, ``(block, node, mode)``), a version of the modes for each block of ``period`` epochs.

    Epochs are windows of event time. For each block that a micro-batch has events of, messages are sent under the block's
    modes, the share heard at the root decides, and the next block's modes are written as a new version. A block without
    events keeps the last version. Draws depend on links and epochs alone and versions are replaced as a whole, so a batch that
    runs again, or a block spread over batches, writes the same; a stream restarted with its ``place`` goes on from there.
    """
    place, runs = place or f"{folder(spark)}/control-{uuid.uuid4().hex}", spark.createDataFrame([("a",)], "run string")
    kinds = {"modes": "node long, mode string, block int", "decisions": "pct double, action string, block int"}
    read = lambda kind: spark.read.schema(kinds[kind]).parquet(f"{place}/{kind}")

    def step(block: int) -> None:
        try:
            last = read("modes").where(F.col("block") <= block).agg(F.max("block")).first()[0]
        except AnalysisException:  # the first block of a new place
            last = None
        now = zones.initial_modes(net, 1, runs) if last is None else runs.join(read("modes").where(F.col("block") == last).select("node", "mode"))
        now = settle(now, "modes")
        if last != block:
            now.select("node", "mode").write.mode("overwrite").parquet(f"{place}/modes/block={block}")
        masks = settle(adaptive.link_masks(net, runs, lambda e: F.lit(loss), block * period, period), "masks")
        share = adaptive.hybrid_block(net, now, masks, block * period, period).groupBy("run").agg((F.sum(F.bit_count("mask")) / (net.m * period)).alias("pct"))
        share = runs.join(share, "run", "left").select("run", F.coalesce("pct", F.lit(0.0)).alias("pct"))
        told = settle(share.join(zones.decide(share, threshold), "run"), "decision")
        told.select("pct", "action").write.mode("overwrite").parquet(f"{place}/decisions/block={block}")
        action = told.select("run", "action")
        then = zones.adapt_uniform(net, now, action) if strategy == "uniform" else zones.adapt_targeted(net, now, action, zones.missing_counts(net, now, masks, period))
        then.select("node", "mode").write.mode("overwrite").parquet(f"{place}/modes/block={block + 1}")

    def decide(batch: DataFrame, _: int) -> None:
        for row in batch.select(F.floor(F.unix_timestamp("ts") / (seconds * period)).alias("block")).distinct().sort("block").collect():  # one a block of epochs
            step(row.block)

    events.writeStream.foreachBatch(decide).option("checkpointLocation", f"{place}/state").trigger(availableNow=True).start().awaitTermination()
    return read("decisions").select("block", "pct", "action"), read("modes").select("block", "node", "mode")
