"""Results of iterations, written to the shared folder so that lineage stays short and lost executors lose nothing."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``. Where that is unset, a local folder if the master is local, and an error if not."""
    place = spark.conf.get("spark.checkpoint.dir", None)
    if not place:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        place = tempfile.mkdtemp(prefix="meshagg-")
        spark.conf.set("spark.checkpoint.dir", place)
    return place.rstrip("/")


def settle(df: DataFrame, name: str = "step") -> DataFrame:
    """Write a result and read it again; it is deleted when the application ends."""
    spark = df.sparkSession
    place = f"{folder(spark)}/{name}-{uuid.uuid4().hex}"
    path = spark._jvm.org.apache.hadoop.fs.Path(place)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(path)
    df.write.parquet(place)
    return spark.read.schema(df.schema).parquet(place)


_kept: dict[tuple, DataFrame] = {}


def once(spark: SparkSession, key: tuple, make) -> DataFrame:
    """``settle(make())``, once a session and key; for topologies that many queries share."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _kept:
        _kept[key] = settle(make(), str(key[1]).strip("/").replace("/", "-")[-40:])
    return _kept[key]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
