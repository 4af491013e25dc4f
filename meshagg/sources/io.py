"""Readers with explicit schemas, pruned to the columns asked for, and sinks partitioned by network and run."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

# The schemas of the input tables.
SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "events": "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string",
}


def read_table(spark: SparkSession, place: str, name: str, columns: list[str] | None = None, form: str = "parquet") -> DataFrame:
    """A table with its schema given, never inferred; ``columns`` prunes the scan."""
    reader = spark.read.format(form)
    if name in SCHEMAS:
        reader = reader.schema(SCHEMAS[name])
    if form == "csv":
        reader = reader.option("header", True)
    df = reader.load(f"{place}/{name}.{form}")
    return df.select(*columns) if columns else df


def write_runs(df: DataFrame, path: str, form: str = "parquet", by: tuple[str, ...] = ("run",)) -> None:
    """Results partitioned by run, so that later reads prune; rows are dealt by run first, which keeps files few."""
    out = df.repartition(*by).write.format(form).partitionBy(*by)
    (out.option("header", True) if form == "csv" else out).save(path)
