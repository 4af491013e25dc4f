"""Cost and accuracy measures."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def message_count(nodes: int, attempts: int = 1) -> int:
    """Transmissions an epoch: one a node, times the attempts; receptions don't count."""
    return nodes * attempts


def packets(words: int, packet_bytes: int = 48, word_bytes: int = 4) -> int:
    return max(1, math.ceil(words * word_bytes / packet_bytes))


def load_stats(load: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """``(total, average, largest)`` words a node."""
    return load.groupBy(*by).agg(F.sum("words").alias("total"), F.round(F.avg("words"), 6).alias("average"), F.max("words").alias("largest"))


def latency_slots(depth: int, attempts: int = 1) -> int:
    return depth * attempts


def rms_error(answers: DataFrame, by: tuple[str, ...] = ("run",), constant_truth: bool = True) -> DataFrame:
    """``answers(answer, truth)`` -> ``rms``: root mean square deviation over the truth; with a truth of its own for each epoch, of the relative error."""
    off = F.col("answer") - F.col("truth")
    own = F.sqrt(F.avg(off * off)) / F.avg("truth") if constant_truth else F.sqrt(F.avg(F.pow(off / F.col("truth"), F.lit(2))))
    return answers.groupBy(*by).agg(own.alias("rms"))


def relative_error(answers: DataFrame) -> DataFrame:
    return answers.withColumn("error", F.abs(F.col("answer") - F.col("truth")) / F.col("truth"))


def error_split(answers: DataFrame) -> DataFrame:
    """``answers(answer, held, truth)``: what the lost nodes cost, and what the sketch of the others adds."""
    return answers.withColumn("communication", (F.col("held") - F.col("truth")) / F.col("truth")).withColumn("approximation", (F.col("answer") - F.col("held")) / F.col("held"))


def fp_fn(reported: DataFrame, truth: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """``(reported, truth, wrong, missed, fp, fn)``: wrong over reported, missed over true items."""
    a, b = reported.select(*by, "item").withColumn("r", F.lit(1)), truth.select(*by, "item").withColumn("t", F.lit(1))
    own = a.join(b, [*by, "item"], "full_outer").groupBy(*by).agg(F.count("r").alias("reported"), F.count("t").alias("truth"), F.count_if(F.col("t").isNull()).alias("wrong"), F.count_if(F.col("r").isNull()).alias("missed"))
    return own.withColumn("fp", F.coalesce(F.col("wrong") / F.nullif("reported", F.lit(0)), F.lit(0.0))).withColumn("fn", F.coalesce(F.col("missed") / F.nullif("truth", F.lit(0)), F.lit(0.0)))


def convergence_epochs(errors: DataFrame, change: int, band: float, by: tuple[str, ...] = ("run",)) -> DataFrame:
    """Epochs from a change until the error stays within a band."""
    after = Window.partitionBy(*by).orderBy("epoch").rowsBetween(0, Window.unboundedFollowing)
    rows = errors.where(F.col("epoch") >= change).withColumn("worst", F.max("error").over(after))
    return rows.groupBy(*by).agg(F.min(F.when(F.col("worst") <= band, F.col("epoch") - change)).alias("epochs"))


def best_of_two(errors: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    """``errors(scheme, rms)`` -> the lower one of tree and multipath."""
    return errors.where("scheme in ('tree', 'multipath')").groupBy(*keys).agg(F.min("rms").alias("rms"), F.min_by("scheme", "rms").alias("scheme"))


def improvement(errors: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    best = best_of_two(errors, keys).select(*keys, F.col("rms").alias("best"))
    return errors.where("scheme not in ('tree', 'multipath')").join(best, list(keys)).withColumn("factor", F.col("best") / F.col("rms"))
