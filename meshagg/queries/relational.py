"""The relational surface the methods stand on: scans, joins, aggregates, windows, set operations and functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from meshagg.registry import query
from meshagg.store import table


def money(c):
    return F.round(F.sum(F.col(c).cast("decimal(18,2)")).cast("double"), 2)


@query("rel_scan_project_filter", "SELECT event_id, user_id, value FROM events WHERE event_type = 'click' AND value > 100")
def rel_scan_project_filter(spark, d):
    return table(spark, d, "events").where("event_type = 'click' and value > 100").select("event_id", "user_id", "value")


@query("rel_predicates", "SELECT l_orderkey, l_linenumber, l_returnflag FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'F%' AND l_tax IS NOT DISTINCT FROM 0.04")
def rel_predicates(spark, d):
    x = table(spark, d, "lineitem")
    return x.where(F.col("l_quantity").between(10, 12) & F.col("l_returnflag").isin("A", "R") & F.col("l_linestatus").like("F%") & F.col("l_tax").eqNullSafe(0.04)).select("l_orderkey", "l_linenumber", "l_returnflag")


@query("rel_case_null", "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 1000 THEN 'low' ELSE 'ok' END AS band, coalesce(nullif(c_mktsegment, 'BUILDING'), 'none') AS segment FROM customer")
def rel_case_null(spark, d):
    band = F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal") < 1000, "low").otherwise("ok")
    return table(spark, d, "customer").select("c_custkey", band.alias("band"), F.coalesce(F.nullif("c_mktsegment", F.lit("BUILDING")), F.lit("none")).alias("segment"))


_JOIN = "SELECT s_nationkey, count(*) AS n, round(sum(l_quantity::DECIMAL(18,2))::DOUBLE, 2) AS quantity FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_nationkey"


def _join(hint):
    def run(spark, d):
        s = table(spark, d, "supplier").select("s_suppkey", "s_nationkey")
        return table(spark, d, "lineitem").join(s.hint(hint), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_nationkey").agg(F.count("*").alias("n"), money("l_quantity").alias("quantity"))

    return run


for _name, _hint in (("broadcast", "broadcast"), ("sortmerge", "merge"), ("shuffle_hash", "shuffle_hash")):
    query(f"rel_join_{_name}", _JOIN)(_join(_hint))


@query("rel_join_interval_phase", "SELECT from_epoch, count(*) AS n FROM (SELECT CAST(epoch(date_trunc('day', ts)) / 86400 AS BIGINT) % 40 * 10 AS e FROM events) JOIN (VALUES (0, 100), (100, 200), (200, 300), (300, 400)) p(from_epoch, to_epoch) ON e >= from_epoch AND e < to_epoch GROUP BY from_epoch")
def rel_join_interval_phase(spark, d):
    phases = spark.createDataFrame([(0, 100), (100, 200), (200, 300), (300, 400)], "from_epoch int, to_epoch int")
    e = table(spark, d, "events").select((F.unix_date(F.to_date("ts")).cast("long") % 40 * 10).alias("e"))
    return e.join(F.broadcast(phases), (F.col("e") >= F.col("from_epoch")) & (F.col("e") < F.col("to_epoch"))).groupBy("from_epoch").agg(F.count("*").alias("n"))


@query("rel_join_asof_mode", "SELECT e.event_id, m.value AS last_value FROM events e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') m ON e.user_id = m.user_id AND e.event_id >= m.event_id WHERE e.event_type = 'click'")
def rel_join_asof_mode(spark, d):
    """The value in force at an event: a union in which the last one so far is carried on."""
    e = table(spark, d, "events").where("event_type in ('click', 'purchase')")
    line = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    held = F.last(F.when(F.col("event_type") == "purchase", F.col("value")), ignorenulls=True).over(line)
    return e.withColumn("last_value", held).where("event_type = 'click'").select("event_id", "last_value")


@query("rel_semi", "SELECT c_custkey, c_name FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')")
def rel_semi(spark, d):
    o = table(spark, d, "orders").where("o_orderstatus = 'F'")
    return table(spark, d, "customer").join(o, F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey", "c_name")


@query("rel_anti", "SELECT c_custkey, c_name FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def rel_anti(spark, d):
    return table(spark, d, "customer").join(table(spark, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey", "c_name")


@query("rel_full_outer", "SELECT coalesce(a.k, b.k) AS k, coalesce(n_a, 0) AS n_a, coalesce(n_b, 0) AS n_b FROM (SELECT l_suppkey AS k, count(*) AS n_a FROM lineitem WHERE l_quantity > 48 GROUP BY 1) a FULL JOIN (SELECT l_suppkey AS k, count(*) AS n_b FROM lineitem WHERE l_quantity < 3 GROUP BY 1) b ON a.k = b.k")
def rel_full_outer(spark, d):
    x = table(spark, d, "lineitem")
    a = x.where("l_quantity > 48").groupBy(F.col("l_suppkey").alias("k")).agg(F.count("*").alias("n_a"))
    b = x.where("l_quantity < 3").groupBy(F.col("l_suppkey").alias("k")).agg(F.count("*").alias("n_b"))
    return a.join(b, "k", "full_outer").select("k", F.coalesce("n_a", F.lit(0)).alias("n_a"), F.coalesce("n_b", F.lit(0)).alias("n_b"))


@query("rel_lateral", "SELECT r_name, n_name, n_rank FROM region, LATERAL (SELECT n_name, row_number() OVER (ORDER BY n_name) AS n_rank FROM nation WHERE n_regionkey = r_regionkey) WHERE n_rank <= 2")
def rel_lateral(spark, d):
    table(spark, d, "region").createOrReplaceTempView("lat_region")
    table(spark, d, "nation").createOrReplaceTempView("lat_nation")
    return spark.sql("SELECT r_name, n_name, cast(n_rank as bigint) AS n_rank FROM lat_region, LATERAL (SELECT n_name, row_number() OVER (ORDER BY n_name) AS n_rank FROM lat_nation WHERE n_regionkey = r_regionkey) WHERE n_rank <= 2")


@query("rel_agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_extendedprice::DECIMAL(18,2))::DOUBLE, 2) AS price, min(l_quantity) AS lo, max(l_quantity) AS hi FROM lineitem GROUP BY ALL")
def rel_agg_hash(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), money("l_extendedprice").alias("price"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"))


@query("rel_agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
def rel_agg_distinct(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"))


@query("rel_agg_filtered", "SELECT user_id, count(*) FILTER (value > 100) AS big, count(*) AS n FROM events GROUP BY user_id")
def rel_agg_filtered(spark, d):
    return table(spark, d, "events").groupBy("user_id").agg(F.count_if(F.col("value") > 100).alias("big"), F.count("*").alias("n"))


for _kind, _sql in (("cube", "CUBE (o_orderstatus, o_orderpriority)"), ("rollup", "ROLLUP (o_orderstatus, o_orderpriority)")):
    query(f"rel_{_kind}", f"SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {_sql}")(lambda spark, d, kind=_kind: getattr(table(spark, d, "orders"), kind)("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))


@query("rel_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")
def rel_grouping_sets(spark, d):
    o = table(spark, d, "orders")
    return o.groupingSets([["o_orderstatus"], ["o_orderpriority"]], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query("rel_pivot", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events WHERE event_type IN ('click', 'view') GROUP BY user_id")
def rel_pivot(spark, d):
    return table(spark, d, "events").where("event_type in ('click', 'view')").groupBy("user_id").pivot("event_type", ["click", "view"]).count().na.fill(0)


@query("rel_unpivot", "SELECT l_returnflag, 'hi' AS measure, max(l_quantity) AS value FROM lineitem GROUP BY 1 UNION ALL SELECT l_returnflag, 'lo', min(l_quantity) FROM lineitem GROUP BY 1")
def rel_unpivot(spark, d):
    own = table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.max("l_quantity").alias("hi"), F.min("l_quantity").alias("lo"))
    return own.unpivot(["l_returnflag"], ["hi", "lo"], "measure", "value")


@query("rel_win_rank", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def rel_win_rank(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return table(spark, d, "orders").select("o_orderkey", *[f.over(w).cast("long").alias(n) for n, f in (("rn", F.row_number()), ("rk", F.rank()), ("dr", F.dense_rank()), ("nt", F.ntile(4)))])


@query("rel_win_analytic", "SELECT event_id, lag(value) OVER w AS before, lead(value, 2) OVER w AS later, first_value(value) OVER w AS first, round(cume_dist() OVER w, 9) AS cd FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def rel_win_analytic(spark, d):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return table(spark, d, "events").select("event_id", F.lag("value").over(w).alias("before"), F.lead("value", 2).over(w).alias("later"), F.first("value").over(w).alias("first"), F.round(F.cume_dist().over(w), 9).alias("cd"))


@query("rel_win_rows_frame", "SELECT event_id, count(*) OVER w AS n, max(value) OVER w AS hi FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING)")
def rel_win_rows_frame(spark, d):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(-2, 1)
    return table(spark, d, "events").select("event_id", F.count("*").over(w).alias("n"), F.max("value").over(w).alias("hi"))


@query("rel_win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS n FROM events")
def rel_win_range_frame(spark, d):
    return table(spark, d, "events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-500, 0)).alias("n"))


@query("rel_topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def rel_topk_global(spark, d):
    return table(spark, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice")


@query("rel_topk_group", "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 2")
def rel_topk_group(spark, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, d, "orders").withColumn("rn", F.row_number().over(w)).where("rn <= 2").select("o_custkey", "o_orderkey")


@query("rel_limit_offset", "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice, p_partkey LIMIT 10 OFFSET 25")
def rel_limit_offset(spark, d):
    return table(spark, d, "part").orderBy("p_retailprice", "p_partkey").offset(25).limit(10).select("p_partkey", "p_retailprice")


@query("rel_union", "SELECT c_nationkey AS k, 'c' AS kind FROM customer UNION ALL SELECT s_nationkey, 's' FROM supplier")
def rel_union(spark, d):
    return table(spark, d, "customer").select(F.col("c_nationkey").alias("k"), F.lit("c").alias("kind")).unionByName(table(spark, d, "supplier").select(F.lit("s").alias("kind"), F.col("s_nationkey").alias("k")))


@query("rel_intersect_all", "SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier")
def rel_intersect_all(spark, d):
    return table(spark, d, "customer").select(F.col("c_nationkey").alias("k")).intersectAll(table(spark, d, "supplier").select("s_nationkey"))


@query("rel_except_all", "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
def rel_except_all(spark, d):
    return table(spark, d, "customer").select(F.col("c_nationkey").alias("k")).exceptAll(table(spark, d, "supplier").select("s_nationkey"))


@query("fn_string", "SELECT doc_id, lower(substr(coalesce(text, ''), 1, 20)) AS head, length(text) AS n, md5(text) AS digest, concat_ws('/', lang, source) AS path FROM documents")
def fn_string(spark, d):
    return table(spark, d, "documents").select("doc_id", F.lower(F.substring(F.coalesce("text", F.lit("")), 1, 20)).alias("head"), F.length("text").cast("long").alias("n"), F.md5(F.col("text").cast("binary")).alias("digest"), F.concat_ws("/", "lang", "source").alias("path"))


@query("fn_math", "SELECT event_id, floor(value / 5)::BIGINT AS bucket, round(sqrt(value), 9) AS root, round(pow(value, 2), 6) AS square, greatest(value, 10.0) AS hi, least(value, 10.0) AS lo FROM events")
def fn_math(spark, d):
    v = F.col("value")
    return table(spark, d, "events").select("event_id", F.floor(v / 5).alias("bucket"), F.round(F.sqrt(v), 9).alias("root"), F.round(F.pow(v, F.lit(2)), 6).alias("square"), F.greatest(v, F.lit(10.0)).alias("hi"), F.least(v, F.lit(10.0)).alias("lo"))


@query("fn_bits", "SELECT event_id, bit_count(event_id)::BIGINT AS ones, event_id & 255 AS low, event_id | 1 AS odd, (event_id << 3) AS shifted FROM events")
def fn_bits(spark, d):
    e = F.col("event_id")
    return table(spark, d, "events").select("event_id", F.bit_count(e).cast("long").alias("ones"), e.bitwiseAND(255).alias("low"), e.bitwiseOR(1).alias("odd"), F.shiftleft(e, 3).alias("shifted"))


@query("fn_date", "SELECT event_id, epoch(date_trunc('hour', ts))::BIGINT AS hour, floor(epoch(ts))::BIGINT // 21600 AS epoch, dayofweek(ts)::BIGINT + 1 AS dow FROM events")
def fn_date(spark, d):
    return table(spark, d, "events").select("event_id", F.unix_timestamp(F.date_trunc("hour", "ts")).alias("hour"), F.floor(F.unix_timestamp("ts") / 21600).alias("epoch"), F.dayofweek("ts").cast("long").alias("dow"))


@query("fn_array", "SELECT vec_id, len(embedding)::BIGINT AS n, round(list_max(embedding)::DOUBLE, 6) AS hi, len(list_filter(embedding, lambda x: x > 0))::BIGINT AS positive FROM embeddings")
def fn_array(spark, d):
    return table(spark, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.round(F.array_max("embedding").cast("double"), 6).alias("hi"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


@query("fn_map", "SELECT user_id, event_type AS k, count(*) AS v FROM events GROUP BY ALL")
def fn_map(spark, d):
    own = table(spark, d, "events").groupBy("user_id", "event_type").count()
    maps = own.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))).alias("m"))
    return maps.select("user_id", F.explode("m").alias("k", "v"))


@query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(spark, d):
    return table(spark, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("fn_stats", "SELECT event_type, round(median(value), 6) AS med, round(quantile_cont(value, 0.9), 6) AS p90, round(stddev_samp(value), 6) AS sd, round(corr(value, user_id), 6) AS r FROM events GROUP BY event_type")
def fn_stats(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.round(F.median("value"), 6).alias("med"), F.round(F.percentile("value", F.lit(0.9)), 6).alias("p90"), F.round(F.stddev_samp("value"), 6).alias("sd"), F.round(F.corr("value", "user_id"), 6).alias("r"))
