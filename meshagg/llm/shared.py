"""Helpers that every training-data operator uses: scratch tables in the shared folder and dense indexing."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: White space as the contracts define it, for Java regular expressions.
SPACE = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"


def scratch_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``. Where that is unset, a local folder if the master is local, and an error if not."""
    place = spark.conf.get("spark.checkpoint.dir", None)
    if not place:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        place = tempfile.mkdtemp(prefix="meshagg-scratch-")
        spark.conf.set("spark.checkpoint.dir", place)
    return place.rstrip("/")


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder; what is written there is deleted when the application ends."""
    place = f"{scratch_dir(spark)}/{name}-{uuid.uuid4().hex}"
    path = spark._jvm.org.apache.hadoop.fs.Path(place)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(path)
    return place


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it again: lineage is cut and lost executors lose nothing."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def word_count(text: Column) -> Column:
    """Number of words of a text, null counting as empty; stays in the JVM."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


PRIME = 2**31 - 1
SPREAD = 1_103_515_245


def spread(key: Column, buckets: int) -> Column:
    """A bucket for a whole number by plain arithmetic, which any SQL engine can repeat."""
    return F.pmod(F.pmod(F.pmod(key, F.lit(PRIME)) * F.lit(SPREAD), F.lit(PRIME)), F.lit(buckets)).cast("int")


def running_offset(df: DataFrame, order: str, size: str, out: str, group: list[str] | None = None, rows_a_bucket: int = 2048) -> DataFrame:
    """Add ``out``: the sum of ``size`` over the rows before this one, within ``group``; the order is a hash bucket of ``order``, then ``order``.

    A running sum over a whole group would put a hot group into one task. Rows are dealt into hash buckets instead;
    bucket totals (at most 65,536 a group) are accumulated on their own and added to the sums within buckets.
    The result depends on the rows alone, never on how they are partitioned. ``order`` must be unique.
    """
    group = group or []
    rows = df.count()
    buckets = max(1, min(65536, -(-rows // rows_a_bucket)))
    dealt = df.withColumn("_bucket", spread(F.col(order), buckets))
    sums = dealt.groupBy(*group, "_bucket").agg(F.sum(size).alias("_sum"))
    before = Window.partitionBy(*group).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select(*[F.col(g).alias(f"_g{i}") for i, g in enumerate(group)], F.col("_bucket").alias("_b"), F.coalesce(F.sum("_sum").over(before), F.lit(0)).alias("_base"))
    inside = Window.partitionBy(*group, "_bucket").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    dealt = dealt.withColumn("_in", F.coalesce(F.sum(size).over(inside), F.lit(0)))
    match = F.col("_bucket") == F.col("_b")
    for i, g in enumerate(group):
        match = match & F.col(g).eqNullSafe(F.col(f"_g{i}"))
    return dealt.join(sums, match).withColumn(out, (F.col("_base") + F.col("_in")).cast("long")).select(*df.columns, out)
