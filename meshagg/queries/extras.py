"""Samples, user functions, several queries over one zone, and the combiner plan."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from meshagg import networks
from meshagg.functions.draws import draw, draw_sql
from meshagg.operators import deploy, heavy, topology
from meshagg.plans.planner import tree_combine
from meshagg.queries.items import EPS, buckets
from meshagg.queries.items import _WITHIN as WITHIN
from meshagg.queries.netsql import READINGS, network
from meshagg.queries.network import answer_sql, on_stream, readings, stream_answer
from meshagg.registry import query
from meshagg.store import table

_DRAW = draw_sql("'bk'", "event_id")


@query("smp_bottom_k", f"SELECT event_type, event_id FROM events QUALIFY row_number() OVER (PARTITION BY event_type ORDER BY {_DRAW}, event_id) <= 50")
def smp_bottom_k(spark, d):
    w = Window.partitionBy("event_type").orderBy(draw("bk", F.col("event_id")), "event_id")
    return table(spark, d, "events").withColumn("rn", F.row_number().over(w)).where("rn <= 50").select("event_type", "event_id")


@query("rel_join_range_links", "WITH v AS (SELECT vec_id + 1 AS node, embedding[1]::DOUBLE AS x, embedding[2]::DOUBLE AS y FROM embeddings) SELECT a.node AS src, b.node AS dst FROM v a JOIN v b ON a.node <> b.node AND (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= 0.0025")
def rel_join_range_links(spark, d):
    v = table(spark, d, "embeddings").select((F.col("vec_id") + 1).alias("node"), F.element_at("embedding", 1).cast("double").alias("x"), F.element_at("embedding", 2).cast("double").alias("y"))
    return deploy.radio_links(v, 0.05).select("src", "dst")


_SAMPLE = f"SELECT value FROM events ORDER BY {_DRAW}, event_id LIMIT 500"


def _sample(spark, d):
    return table(spark, d, "events").orderBy(draw("bk", F.col("event_id")), "event_id").limit(500).select("value")


@query("agg_sample_quantile", f"SELECT round(median(value), 6) AS med, round(quantile_cont(value, 0.9), 6) AS p90 FROM ({_SAMPLE})")
def agg_sample_quantile(spark, d):
    return _sample(spark, d).agg(F.round(F.median("value"), 6).alias("med"), F.round(F.percentile("value", F.lit(0.9)), 6).alias("p90"))


@query("agg_sample_moment", f"SELECT round(avg(value), 6) AS mean, round(stddev_samp(value), 6) AS sd, round(avg(value * value), 4) AS second FROM ({_SAMPLE})")
def agg_sample_moment(spark, d):
    return _sample(spark, d).agg(F.round(F.avg("value"), 6).alias("mean"), F.round(F.stddev_samp("value"), 6).alias("sd"), F.round(F.avg(F.col("value") * F.col("value")), 4).alias("second"))


@query("agg_shared_zone", answer_sql("hybrid", "sum", "n") + f'SELECT s.epoch, s.contributing AS nodes, round(n.exact + n.estimate, 4) AS n, round(s.exact + s.estimate, 4) AS total, x.lo, x.hi FROM "sum" s JOIN n USING (epoch) JOIN (SELECT a.epoch, min(r.lo) AS lo, max(r.hi) AS hi FROM alive a JOIN {READINGS} r ON r.epoch = a.epoch AND r.node = a.node GROUP BY a.epoch) x USING (epoch)')
def agg_shared_zone(spark, d):
    """Several queries over one zone and one set of messages: count, sum, least and largest reading."""
    total, n = stream_answer(spark, d, "hybrid", "total"), stream_answer(spark, d, "hybrid", "cnt")
    ends = on_stream(spark, d, "hybrid").join(readings(spark, d), ["epoch", "node"]).groupBy("epoch").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    rows = total.select("epoch", F.col("contributing").alias("nodes"), F.round("answer", 4).alias("total")).join(n.select("epoch", F.round("answer", 4).alias("n")), "epoch")
    return rows.join(ends, "epoch").select("epoch", "nodes", "n", "total", "lo", "hi")


@query("udaf_deficient", "WITH c AS (SELECT event_type, floor(value / 5)::BIGINT AS item, count(*) AS cnt FROM events GROUP BY 1, 2), n AS (SELECT *, cnt - 0.05 * sum(cnt) OVER (PARTITION BY event_type) AS est FROM c) SELECT event_type, string_agg(printf('%d:%.2f', item, est::DOUBLE), ',' ORDER BY item) AS summary FROM n WHERE est > 1e-9 GROUP BY event_type")
def udaf_deficient(spark, d):
    """A grouped vectorised aggregate for ad-hoc SQL: the deficient summary of a group's value buckets, as item:estimate."""
    eps = EPS

    def summary(x: pd.Series) -> str:
        est = x.value_counts().sort_index() - eps * len(x)
        return ",".join(f"{int(i)}:{e:.2f}" for i, e in est[est > 1e-9].items())

    return table(spark, d, "events").groupBy("event_type").agg(F.pandas_udf(summary, "string", F.PandasUDFType.GROUPED_AGG)(F.floor(F.col("value") / 5)).alias("summary"))


@query("udtf_heavy_hitters", f"WITH c AS (SELECT event_type, floor(value / 5)::BIGINT AS item, count(*) AS cnt FROM events GROUP BY 1, 2) SELECT event_type, item, cnt AS est FROM c QUALIFY cnt > 0.04 * sum(cnt) OVER (PARTITION BY event_type)")
def udtf_heavy_hitters(spark, d):
    """A table function for ad-hoc SQL: items of each partition above 5 % less 1 %, by a summary that never holds more than 2 / 0.01 entries.

    When it is full, all counts are lowered by as much as drops half of the entries, and what was taken off is added to none.
    """
    from pyspark.sql.functions import udtf

    class HeavyHitters:
        def __init__(self):
            self.held, self.n, self.key = {}, 0, None

        def eval(self, row):
            self.key = row["event_type"]
            self.n += 1
            self.held[row["item"]] = self.held.get(row["item"], 0) + 1
            if len(self.held) > 200:
                cut = sorted(self.held.values())[len(self.held) // 2]
                self.held = {i: c - cut for i, c in self.held.items() if c > cut}

        def terminate(self):
            for i, c in self.held.items():
                if c > 0.04 * self.n:
                    yield self.key, i, c

    rows = table(spark, d, "events").select("event_type", F.floor(F.col("value") / 5).cast("long").alias("item"))
    return udtf(HeavyHitters, returnType="event_type string, item long, est long")(rows.asTable().partitionBy("event_type"))


@query("topo_fanout", network("lab54") + ", c AS (SELECT t.parent, count(*) FILTER (h.height = p.height - 1) AS n FROM tree t JOIN heights h ON h.node = t.node JOIN heights p ON p.node = t.parent GROUP BY t.parent) SELECT min(n) AS fanout FROM c")
def topo_fanout(spark, d):
    net = networks.lab54(spark, d)
    return topology.min_same_height_fanout(net.tree, net.heights)


@query("heavy_combine", WITHIN)
def heavy_combine(spark, d):
    """The combiner tree over 54 partitions, four into one a round."""
    local = buckets(spark, d)
    return heavy.check_deficient(tree_combine(local, 4, EPS)[0], local, EPS).drop("est")
