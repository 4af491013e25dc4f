"""Streams run over the event table and read back, beside the batch answer."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F

from meshagg import networks
from meshagg.functions import synopsis
from meshagg.registry import query
from meshagg.streaming import streams as s
from meshagg.store import settle, table

_W = "(floor(epoch(ts))::BIGINT // 21600) * 21600"


@query("str_tumbling", f"SELECT {_W} AS start, count(*) AS n, sum(round(value)::BIGINT)::BIGINT AS total FROM events GROUP BY 1")
def str_tumbling(spark, d):
    return s.drain(s.tumbling(s.event_stream(spark, d)), "complete")


@query("str_sliding", f"SELECT start - k * 21600 AS start, count(*) AS n FROM (SELECT {_W} AS start FROM events), (VALUES (0), (1)) v(k) GROUP BY 1")
def str_sliding(spark, d):
    return s.drain(s.sliding(s.event_stream(spark, d)), "complete")


@query("str_session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), k AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS nth FROM g) SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start, count(*) AS n FROM k GROUP BY user_id, nth")
def str_session(spark, d):
    return s.drain(s.sessions(s.event_stream(spark, d)), "complete")


@query("str_dedup", f"SELECT {_W} AS start, count(*) AS n FROM events GROUP BY 1")
def str_dedup(spark, d):
    """Every row sent twice, counted once."""
    e = s.event_stream(spark, d)
    once = e.union(e).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "ts")
    return s.drain(once).groupBy((F.floor(F.unix_timestamp("ts") / 21600) * 21600).alias("start")).agg(F.count("*").alias("n"))


@query("str_watermark_late", f"SELECT start, n FROM (SELECT {_W} AS start, count(*) AS n FROM events GROUP BY 1) WHERE start + 21600 <= (SELECT max(epoch(ts)) - 3600 FROM events)")
def str_watermark_late(spark, d):
    """Windows are told once the watermark has passed them; the last ones are still open."""
    return s.drain(s.exact_state(s.event_stream(spark, d)))


@query("str_sketch_state", f"WITH b AS (SELECT {_W} AS start, {', '.join(synopsis.fm_count_sql('event_id'))} FROM events), f AS (SELECT start, {', '.join(f'bit_or({c}) AS {c}' for c in synopsis.COLUMNS)} FROM b GROUP BY start) SELECT start, round({synopsis.fm_estimate_sql()}, 6) AS estimate FROM f")
def str_sketch_state(spark, d):
    """Every row sent twice, and the synopses are those of the rows sent once."""
    e = s.event_stream(spark, d)
    return s.drain(s.sketch_state(e.union(e)), "complete")


@query("str_summary_state")
def str_summary_state(spark, d):
    return s.drain(s.summary_state(s.event_stream(spark, d)))


@query("str_controller")
def str_controller(spark, d):
    """Share heard, decision and size of the zone in each block of ten epochs."""
    told, modes = s.controller(spark, s.event_stream(spark, d), networks.lab54(spark, d))
    return told.join(modes.groupBy("block").agg(F.count_if(F.col("mode") == "M").alias("zone")), "block")


@query("src_sensors", "SELECT event_id % 54 + 1 AS node, floor(epoch(ts))::BIGINT // 21600 - 78888 AS epoch, value FROM events")
def src_sensors(spark, d):
    """Every event as a reading of its node, through the sensor source: Spark lays the readings out in the shared folder, and the source's tasks read them from there."""
    from meshagg.sources.sensor import SensorSource

    epoch = F.floor(F.unix_timestamp("ts") / 21600) - 78888
    laid = settle(table(spark, d, "events").select((F.col("event_id") % 54 + 1).alias("node"), epoch.cast("long").alias("epoch"), "value"), "readings")
    spark.dataSource.register(SensorSource)
    return spark.read.format("sensors").option("files", "\n".join(laid.inputFiles())).load()


@query("udtf_gradient", "SELECT i::INT AS height, round((0.05 * (1 - pow(4.0, -i / 2.0)))::DOUBLE, 9) AS eps FROM range(1, 6) r(i)")
def udtf_gradient(spark, d):
    from pyspark.sql.functions import udtf

    from meshagg.functions.gradients import grad_total

    class Gradient:
        def eval(self, eps: float, fanout: float, h: int):
            for i, x in enumerate(grad_total(eps, fanout, h), 1):
                yield i, round(x, 9)

    return udtf(Gradient, returnType="height int, eps double")(F.lit(0.05), F.lit(4.0), F.lit(5))


@query("udf_arrow_estimate", f"WITH b AS (SELECT user_id, {', '.join(synopsis.fm_count_sql('event_id'))} FROM events), f AS (SELECT user_id, {', '.join(f'bit_or({c}) AS {c}' for c in synopsis.COLUMNS)} FROM b GROUP BY user_id) SELECT user_id, round({synopsis.fm_estimate_sql()}, 4) AS estimate FROM f")
def udf_arrow_estimate(spark, d):
    """A vectorised function for ad-hoc use: the number that a synopsis, an array of packed maps, stands for."""
    maps, phi = synopsis.MAPS, synopsis.PHI

    @F.pandas_udf("double")
    def estimate(packed: pd.Series) -> pd.Series:
        import numpy as np

        x = np.array(packed.tolist(), np.int64).view(np.uint64)
        both = np.concatenate([x & np.uint64(2**32 - 1), x >> np.uint64(32)], 1)
        runs = np.log2((~both & (both + np.uint64(1))).astype(float))
        return pd.Series(np.where(x.any(1), 2.0 ** (runs.sum(1) / maps) / phi, 0.0))

    bits = table(spark, d, "events").select("user_id", *synopsis.fm_count(F.col("event_id"))).groupBy("user_id").agg(*synopsis.fm_fuse())
    return bits.select("user_id", F.round(estimate(F.array(*synopsis.COLUMNS)), 4).alias("estimate"))


@query("str_join_static", "SELECT c.c_mktsegment AS segment, count(*) AS n FROM events e JOIN customer c ON c.c_custkey = e.user_id GROUP BY 1")
def str_join_static(spark, d):
    """The stream joined to a table at rest."""
    known = table(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return s.drain(s.event_stream(spark, d).join(known, "user_id").groupBy("segment").agg(F.count("*").alias("n")), "complete")


@query("str_join_stream", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def str_join_stream(spark, d):
    """Messages joined to their acknowledgements, a second stream, within an hour of event time; state older than that is dropped."""
    sent = s.event_stream(spark, d).select("event_id", "event_type", "ts").withWatermark("ts", "2 hours")
    acks = s.event_stream(spark, d).select(F.col("event_id").alias("ack_id"), (F.col("ts") + F.expr("interval 5 minutes")).alias("ack_ts")).withWatermark("ack_ts", "2 hours")
    both = sent.join(acks, F.expr("event_id = ack_id and ack_ts >= ts and ack_ts <= ts + interval 1 hour"))
    return s.drain(both.select("event_id", "event_type")).groupBy("event_type").agg(F.count("*").alias("n"))
