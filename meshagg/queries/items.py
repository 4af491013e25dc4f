"""Synopsis laws, gradients, frequent items, quantiles and measures."""

from __future__ import annotations

import math

from pyspark.sql import functions as F

from meshagg import networks
from meshagg.functions import gradients as g
from meshagg.functions import synopsis
from meshagg.functions.draws import draw, draw_sql
from meshagg.operators import heavy, metrics, quantiles, topology
from meshagg.plans import sweep
from meshagg.queries.netsql import READINGS, STREAM, TRADE, answer, edges, heard, network, roles, zone
from meshagg.queries.network import EPOCHS, FACTOR, LOSS, contributors, on_stream, readings
from meshagg.registry import query
from meshagg.store import once, settle, table

SUPPORT, EPS = 0.01, 0.05
_BUCKETS = "(SELECT event_id % 54 + 1 AS node, floor(value / 5)::BIGINT AS item, count(*) AS cnt FROM events GROUP BY 1, 2)"


def buckets(spark, d):
    """Value buckets of the event stream, dealt evenly to 54 nodes."""
    e = table(spark, d, "events").select((F.col("event_id") % 54 + 1).alias("node"), F.floor(F.col("value") / 5).alias("item"))
    return once(spark, (d, "buckets"), lambda: heavy.local_items(e))


def words(spark, d):
    """Words of the documents on a node per source; a heavy-tailed stream."""
    w = table(spark, d, "documents").select(F.abs(F.hash("source")).alias("h"), F.explode(F.split(F.lower("text"), r"\s+")).alias("item")).where("item <> ''")
    return once(spark, (d, "words"), lambda: heavy.local_items(w.select((F.col("h") % 54 + 1).cast("long").alias("node"), "item")))


def gradient(spark, d, kind, eps=EPS):
    net = networks.lab54(spark, d)
    h, f = net.heights.agg(F.max("height")).first()[0], topology.domination_factor(topology.height_profile(net.heights)).first()[0]
    total, link = g.grad_total(eps, f, h), g.grad_maxlink(eps, h)
    return {"total": total, "maxlink": link, "blend": g.grad_blend(total, link)}[kind]


# --- synopses ------------------------------------------------------------------------------------------------------


@query("syn_fm_count", f"WITH b AS (SELECT user_id, {', '.join(synopsis.fm_count_sql('event_id'))} FROM events), f AS (SELECT user_id, {', '.join(f'bit_or({c}) AS {c}' for c in synopsis.COLUMNS)} FROM b GROUP BY user_id) SELECT user_id, round({synopsis.fm_estimate_sql()}, 6) AS estimate FROM f")
def syn_fm_count(spark, d):
    e = table(spark, d, "events").select("user_id", *synopsis.fm_count(F.col("event_id")))
    return e.groupBy("user_id").agg(*synopsis.fm_fuse()).select("user_id", F.round(synopsis.fm_estimate(), 6).alias("estimate"))


_FUSED = ", ".join(f"bit_or({c}) AS {c}" for c in synopsis.COLUMNS)
_PER_USER = "SELECT event_type, user_id, sum(round(value)::BIGINT)::BIGINT AS v FROM events GROUP BY 1, 2"


@query("syn_fm_sum", f"WITH e AS ({_PER_USER}), b AS (SELECT event_type, v, {', '.join(synopsis.fm_sum_sql('v', 'event_type', 'user_id'))} FROM e), f AS (SELECT event_type, sum(v)::BIGINT AS truth, {_FUSED} FROM b GROUP BY 1) SELECT event_type, truth, round({synopsis.fm_estimate_sql()}, 4) AS estimate, round({synopsis.fm_estimate_sql('mean_estimate')}, 4) AS literal FROM f")
def syn_fm_sum(spark, d):
    """Sums by bit vectors beside the truth."""
    e = table(spark, d, "events").groupBy("event_type", "user_id").agg(F.sum(F.round("value").cast("long")).alias("v"))
    bits = synopsis.sum_synopses(e, "v", ("event_type",), F.col("event_type"), F.col("user_id"))
    truth = e.groupBy("event_type").agg(F.sum("v").alias("truth"))
    return truth.join(bits, "event_type").select("event_type", "truth", F.round(synopsis.fm_estimate(), 4).alias("estimate"), F.round(synopsis.fm_estimate("mean_estimate"), 4).alias("literal"))


_K = synopsis.slots_for(0.1)


@query("syn_weighted_min", f"WITH e AS ({_PER_USER}), s AS (SELECT event_type, i, min(-ln(1 - {draw_sql(repr('wm'), 'i', 'event_type', 'user_id')}) / v) AS w FROM e, range({_K}) r(i) WHERE v > 0 GROUP BY 1, 2), t AS (SELECT event_type, sum(v)::BIGINT AS truth FROM e GROUP BY 1) SELECT event_type, any_value(truth) AS truth, round({_K - 1} / sum(w), 2) AS estimate FROM s JOIN t USING (event_type) GROUP BY event_type")
def syn_weighted_min(spark, d):
    e = table(spark, d, "events").groupBy("event_type", "user_id").agg(F.sum(F.round("value").cast("long")).alias("v"))
    slots = e.select("event_type", "v", *synopsis.weighted_min(F.col("v"), _K, F.col("event_type"), F.col("user_id")))
    return slots.groupBy("event_type").agg(F.sum("v").alias("truth"), *[F.min(f"w{i}").alias(f"w{i}") for i in range(_K)]).select("event_type", "truth", F.round(synopsis.weighted_min_estimate(_K), 2).alias("estimate"))


_EVENT_BITS = f"b AS (SELECT user_id, {', '.join(synopsis.fm_count_sql('event_id'))} FROM events)"


@query("syn_idempotence", f"WITH {_EVENT_BITS}, f AS (SELECT {_FUSED} FROM b) SELECT round({synopsis.fm_estimate_sql()}, 4) AS once, round({synopsis.fm_estimate_sql()}, 4) AS twice, TRUE AS same FROM f")
def syn_idempotence(spark, d):
    """Every message heard twice gives the same synopsis."""
    bits = table(spark, d, "events").select(*synopsis.fm_count(F.col("event_id")))
    a, b = (x.agg(*synopsis.fm_fuse()).select(F.array(*synopsis.COLUMNS).alias(n), F.round(synopsis.fm_estimate(), 4).alias(m)) for x, n, m in ((bits, "a", "once"), (bits.union(bits), "b", "twice")))
    return a.join(F.broadcast(b)).select("once", "twice", (F.col("a") == F.col("b")).alias("same"))


def _convert(how):
    def run(spark, d):
        """Exact counts turned into synopses, by unit insertions or one sum insertion, keyed by the converting node."""
        own = table(spark, d, "events").groupBy(F.col("user_id").alias("node")).agg(F.count("*").alias("c"))
        if how == "units":
            units = own.withColumn("unit", F.explode(F.sequence(F.lit(1).cast("long"), "c"))).select("node", *synopsis.fm_count(F.lit("cv"), F.col("node"), F.col("unit")))
            bits = units.groupBy("node").agg(*synopsis.fm_fuse())
        else:
            bits = synopsis.sum_synopses(own, "c", ("node",), F.lit("cv"), F.col("node"))
        return own.join(bits, "node").select("node", "c", F.round(synopsis.fm_estimate(), 4).alias("estimate"))

    return run


_OWN = "WITH e AS (SELECT user_id AS node, count(*) AS c FROM events GROUP BY 1), "
_CONVERTED = f", f AS (SELECT node, max(c) AS c, {_FUSED} FROM b GROUP BY node) SELECT node, c, round({synopsis.fm_estimate_sql()}, 4) AS estimate FROM f"
query("syn_convert_units", _OWN + f"u AS (SELECT node, c, unnest(range(1, c + 1)) AS unit FROM e), b AS (SELECT node, c, {', '.join(synopsis.fm_count_sql(repr('cv'), 'node', 'unit'))} FROM u)" + _CONVERTED)(_convert("units"))
query("syn_convert_sum", _OWN + f"b AS (SELECT node, c, {', '.join(synopsis.fm_sum_sql('c', repr('cv'), 'node'))} FROM e)" + _CONVERTED)(_convert("sum"))


@query("syn_rle_bits", f"WITH {_EVENT_BITS}, f AS (SELECT user_id, {_FUSED} FROM b GROUP BY user_id), r AS (SELECT user_id, ({synopsis.rle_bits_sql()})::BIGINT AS bits FROM f) SELECT user_id, bits, bits <= 384 AS fits FROM r")
def syn_rle_bits(spark, d):
    """Bits of each user's synopsis after run-length encoding, and whether they fit a packet of 48 bytes."""
    e = table(spark, d, "events").select("user_id", *synopsis.fm_count(F.col("event_id")))
    return e.groupBy("user_id").agg(*synopsis.fm_fuse()).select("user_id", synopsis.rle_bits().alias("bits")).withColumn("fits", F.col("bits") <= 384)


# --- gradients -----------------------------------------------------------------------------------------------------

#: The gradients of the tree in the tables by height ``i``: least total load, which needs a factor over 1, and equal steps.
_TRADE = TRADE.format(factor=FACTOR.format("profile")) + """, t AS (SELECT h, d, unnest(range(1, h + 1))::INT AS i FROM shape),
g AS (SELECT i, d, CASE WHEN d > 1 THEN 0.05 * (1 - pow(d, -i / 2.0)) ELSE 0.05 * i / h END AS total, 0.05 * i / h AS maxlink FROM t)
"""


def trade(spark, d):
    """Nodes by height of the tree in the tables, its domination factor, and its gradients by kind."""
    line = settle(networks.trade_profile(spark, d), "profile")
    profile, f = {r.height: r.n for r in line.collect()}, topology.domination_factor(line).first()[0]  # a row a height
    link = g.grad_maxlink(EPS, max(profile))
    total = g.grad_total(EPS, f, max(profile)) if f > 1 else link
    return profile, f, {"total": total, "maxlink": link, "blend": g.grad_blend(total, link)}


for _name, _sql in (("total", "total"), ("maxlink", "maxlink"), ("blend", "(total + maxlink) / 2")):

    def _trade_grad(spark, d, name=_name):
        return spark.createDataFrame([(i, round(v, 9)) for i, v in enumerate(trade(spark, d)[2][name], 1)], "height int, eps double")

    query(f"grad_{_name}", _TRADE + f"SELECT i AS height, round(({_sql})::DOUBLE, 9) AS eps FROM g")(_trade_grad)


#: Steps of the gradients at each height, and its nodes.
_STEPS = _TRADE + ", s AS (SELECT i, d, n, total - lag(total, 1, 0) OVER (ORDER BY i) AS a, maxlink - lag(maxlink, 1, 0) OVER (ORDER BY i) AS b FROM g JOIN profile ON height = i) "


@query("grad_bounds", _STEPS + """SELECT 'lemma' AS name, CASE WHEN any_value(d) > 1 THEN sum(n / a) <= (1 + 2 / (sqrt(any_value(d)) - 1)) * sum(n) / 0.05 ELSE TRUE END AS holds FROM s
UNION ALL SELECT 'blend_total', sum(2 * n / (a + b)) <= 2 * sum(n / a) FROM s UNION ALL SELECT 'blend_link', max(2 / (a + b)) <= 2 * max(1 / b) FROM s""")
def grad_bounds(spark, d):
    """On the tree in the tables the total stays below its bound, and the blend is within twice each optimum."""
    profile, f, grads = trade(spark, d)
    total, link, mix = grads["total"], grads["maxlink"], grads["blend"]
    rows = [("lemma", f <= 1 or g.bound_total(profile, total) <= g.lemma_constant(f) * sum(profile.values()) / EPS), ("blend_total", g.bound_total(profile, mix) <= 2 * g.bound_total(profile, total)), ("blend_link", g.bound_maxlink(profile, mix) <= 2 * g.bound_maxlink(profile, link))]
    return spark.createDataFrame(rows, "name string, holds boolean")


@query("grad_observations", _STEPS + """SELECT 'scaling' AS name, abs(sum(n / (a / 2)) - 2 * sum(n / a)) <= 1e-9 * sum(n / a) AS holds FROM s
UNION ALL SELECT 'late_raise', sum(n / (a + CASE WHEN i = 4 THEN 0.01 ELSE 0 END)) <= sum(n / a) FROM s""")
def grad_observations(spark, d):
    """On the tree in the tables, half of a gradient costs twice as much, and raising it from height 4 on costs nothing."""
    profile, _, grads = trade(spark, d)
    base = grads["total"]
    cost = g.bound_total(profile, base)
    rows = [("scaling", abs(g.bound_total(profile, g.scale_gradient(base, 2.0)) - 2 * cost) <= 1e-9 * cost), ("late_raise", g.bound_total(profile, g.raise_from(base, 4, 0.01)) <= g.bound_total(profile, base))]
    return spark.createDataFrame(rows, "name string, holds boolean")


# --- frequent items ------------------------------------------------------------------------------------------------


@query("heavy_exact", f"SELECT item, sum(cnt)::BIGINT AS cnt FROM {_BUCKETS} GROUP BY item HAVING sum(cnt) >= {SUPPORT} * (SELECT count(*) FROM events)")
def heavy_exact(spark, d):
    return heavy.exact_heavy(buckets(spark, d), SUPPORT).select("item", "cnt")


_WITHIN = f"SELECT item, sum(cnt)::BIGINT AS cnt, TRUE AS within FROM {_BUCKETS} GROUP BY item"
_TALLEST = 12  # heights that the replay goes through; the network of 54 nodes has fewer


def tree_sql(kind: str, eps: float = EPS) -> str:
    """The tree algorithm height by height: ``g(i, e)``, the gradient, and ``kept(node, height, item, est)``, what each node's summary holds."""
    total, link = f"{eps} * (1 - pow(f, -i / 2.0))", f"{eps} * i / h"
    grad = {"total": total, "maxlink": link, "blend": f"(({total}) + {link}) / 2"}[kind]
    sql = network("lab54") + f""", loc AS {_BUCKETS},
shape AS (SELECT (SELECT factor::DOUBLE FROM ({FACTOR.format("profile")})) AS f, (SELECT max(height) FROM heights) AS h),
g AS (SELECT i, CASE WHEN i = 0 THEN 0.0 ELSE {grad} END AS e FROM shape, range(0, {_TALLEST + 1}) r(i)),
high AS MATERIALIZED (SELECT h.node, h.height, t.parent, p.height AS above FROM heights h LEFT JOIN tree t ON t.node = h.node LEFT JOIN heights p ON p.node = t.parent),
own AS MATERIALIZED (SELECT h.node, h.height, l.item, l.cnt::DOUBLE AS est FROM high h JOIN loc l ON l.node = h.node),
head0 AS (SELECT h.node, h.height, coalesce(sum(l.cnt), 0)::DOUBLE AS n, 0.0::DOUBLE AS spent FROM high h LEFT JOIN loc l ON l.node = h.node GROUP BY 1, 2)"""
    for k in range(1, _TALLEST + 1):
        heads = "".join(f" UNION ALL SELECT parent, n, spent FROM head{j} WHERE above = {k}" for j in range(1, k))
        kept = "".join(f" UNION ALL SELECT parent, item, est FROM kept{j} WHERE above = {k}" for j in range(1, k))
        sql += f""", sum{k} AS (SELECT node, sum(n) AS n, sum(spent) AS spent FROM (SELECT node, n, spent FROM head0 WHERE height = {k}{heads}) GROUP BY node),
head{k} AS MATERIALIZED (SELECT s.node, n, (SELECT e FROM g WHERE i = {k}) * n AS spent, (SELECT e FROM g WHERE i = {k}) * n - spent AS cut, parent, above FROM sum{k} s JOIN high h ON h.node = s.node),
kept{k} AS MATERIALIZED (SELECT x.node, item, sum(est) - any_value(d.cut) AS est, any_value(d.parent) AS parent, any_value(d.above) AS above FROM (SELECT node, item, est FROM own WHERE height = {k}{kept}) x JOIN head{k} d ON d.node = x.node GROUP BY x.node, item HAVING sum(est) - any_value(d.cut) > 1e-9)"""
    return sql + ", kept AS (" + " UNION ALL ".join(f"SELECT node, {k} AS height, item, est FROM kept{k}" for k in range(1, _TALLEST + 1)) + ") "


_CHECKED = f", c AS (SELECT item, sum(cnt)::BIGINT AS cnt FROM loc GROUP BY item), r AS (SELECT item, est FROM kept WHERE node = 0) SELECT c.item, c.cnt, round(coalesce(r.est, 0), 4) AS est, coalesce(r.est, 0) <= cnt + 1e-6 AND coalesce(r.est, 0) >= greatest(0, cnt - {EPS} * (SELECT sum(cnt) FROM loc)) - 1e-6 AS within FROM c LEFT JOIN r ON r.item = c.item"
for _kind in ("total", "maxlink", "blend"):

    def _tree(spark, d, kind=_kind):
        """Exact counts of all items, the root's estimates, and whether they keep to the tolerance."""
        net, local = networks.lab54(spark, d), buckets(spark, d)
        est, _, _ = heavy.tree_heavy(local, net.tree, net.heights, gradient(spark, d, kind))
        return heavy.check_deficient(est, local, EPS)

    query(f"heavy_tree_{_kind}", tree_sql(_kind) + _CHECKED)(_tree)


@query("heavy_quantile", _WITHIN)
def heavy_quantile(spark, d):
    """Counts from rank gaps of a quantile summary; off by the tolerance to either side."""
    net, local = networks.lab54(spark, d), buckets(spark, d)
    est, _, _ = heavy.quantile_heavy(local, net, EPS)
    exact = local.groupBy("item").agg(F.sum("cnt").alias("cnt"))
    n = exact.agg(F.sum("cnt").alias("n"))
    return exact.join(est, "item", "left").join(F.broadcast(n)).select("item", "cnt", (F.abs(F.coalesce("est", F.lit(0.0)) - F.col("cnt")) <= EPS * F.col("n") + 1e-6).alias("within"))


def _multipath(spark, d, local, eps=0.01, eps_c=0.0, k=0):
    """The class-based algorithm over the tree's links, where nothing arrives twice, so counts may be added exactly."""
    net = networks.lab54(spark, d)
    log_n = math.log2(max(2, local.agg(F.sum("cnt")).first()[0]))
    source = heavy.mp_generate(local, eps, log_n, k).withColumn("run", F.lit("a")).select("run", "node", "cls", "item", "est", "slots")
    links = net.ring_links if k else net.tree.select(F.col("node").alias("src"), F.col("parent").alias("dst"), "level")
    return heavy.multipath_heavy(source, links.select(F.lit("a").alias("run"), "src", "dst", "level"), net.depth, eps, log_n, eps_c, k)


@query("heavy_multipath", _WITHIN)
def heavy_multipath(spark, d):
    local = buckets(spark, d)
    est, _, _ = _multipath(spark, d, local)
    return heavy.check_deficient(est.select("item", "est"), local, 0.01).drop("est")


@query("heavy_multipath_rings")
def heavy_multipath_rings(spark, d):
    """The same over rings, where every message is heard by several: slot minima, 100 slots an item."""
    local = buckets(spark, d)
    est, n, _ = _multipath(spark, d, local, 0.01, 0.1, 100)
    return heavy.report_frequent(est.select("item", "est"), n.select("n"), SUPPORT, 0.001, 0.1)


_COUNTED = f"WITH l AS {_BUCKETS}, b AS (SELECT item, {', '.join(synopsis.fm_sum_sql('cnt', repr('ct'), 'item', 'node'))} FROM l), f AS (SELECT item, {_FUSED} FROM b GROUP BY item), m AS (SELECT *, least(40, greatest(1, 1000 // (SELECT count(*) FROM f) - 1)) AS maps FROM f) "


@query("heavy_counting", _COUNTED + f"SELECT item, round({synopsis.fm_estimate_of_sql('maps')}, 4) AS est FROM m")
def heavy_counting(spark, d):
    return heavy.counting_heavy(buckets(spark, d)).select("item", F.round("est", 4).alias("est"))


_SAMPLED = f"""WITH l AS {_BUCKETS}, u AS (SELECT node, item, cnt, unnest(range(1, least(cnt, 1000) + 1)) AS nth FROM l),
x AS (SELECT node, item, nth, sum(-ln(1 - {draw_sql(repr('bs'), 'node', 'item', 'nth')}) / (cnt - nth + 1)) OVER (PARTITION BY node, item ORDER BY nth ROWS UNBOUNDED PRECEDING) AS dr FROM u),
t AS (SELECT item FROM x ORDER BY dr, node, item, nth LIMIT 1000), e AS (SELECT item, count(*)::DOUBLE AS est FROM t GROUP BY item), told AS (SELECT item, est FROM e WHERE est > {SUPPORT} * (SELECT count(*) FROM t)) """


@query("heavy_sampling", _SAMPLED + "SELECT item, est FROM told")
def heavy_sampling(spark, d):
    est, n = heavy.sampling_heavy(buckets(spark, d))
    return heavy.report_frequent(est, n, SUPPORT, 0.0)


def _hybrid(lossy):
    def run(spark, d):
        """Tree summaries below the zone, synopses inside, half the tolerance each; with loss, of one epoch."""
        net, local = networks.lab54(spark, d), buckets(spark, d)
        m = net.rings.where("node <> 0").select(F.lit("a").alias("run"), "node", F.when(F.col("level") <= 1, "M").otherwise("T").alias("mode"))
        heard = net.ring_links.select(F.lit("a").alias("run"), "src", "dst")
        if lossy:
            heard = heard.where(draw("d", F.col("src"), F.col("dst"), F.lit(0), 0) >= LOSS)
        log_n = math.log2(max(2, local.agg(F.sum("cnt")).first()[0]))
        est, n = heavy.hybrid_heavy(local, net, m, heard, heard, 0.005, 0.005, gradient(spark, d, "total", 0.005), log_n, 0.1, 100)
        return heavy.report_frequent(est.select("item", "est"), n.select("n"), SUPPORT, 0.01, 0.1)

    return run


query("heavy_hybrid")(_hybrid(False))
query("heavy_hybrid_lossy")(_hybrid(True))


@query("heavy_words", "WITH w AS (SELECT unnest(regexp_split_to_array(lower(text), '[ \\t\\n\\x0B\\f\\r]+')) AS item FROM documents), c AS (SELECT item, count(*) AS cnt FROM w WHERE item <> '' GROUP BY item) SELECT item, cnt FROM c WHERE cnt >= 0.01 * (SELECT sum(cnt) FROM c)")
def heavy_words(spark, d):
    return heavy.exact_heavy(words(spark, d), SUPPORT).select("item", "cnt")


def _stream(name, sql, make):
    query(name, f"WITH c AS (SELECT item, count(*) AS cnt FROM ({sql}) GROUP BY item) SELECT item, cnt FROM c WHERE cnt >= {SUPPORT} * (SELECT sum(cnt) FROM c)")(lambda spark, d: heavy.exact_heavy(make(spark, d), SUPPORT).select("item", "cnt"))


_stream("heavy_types", "SELECT event_type AS item FROM events", lambda s, d: table(s, d, "events").select(F.col("event_type").alias("item")))
_stream("heavy_parts_empty", "SELECT l_partkey AS item FROM lineitem", lambda s, d: table(s, d, "lineitem").select(F.col("l_partkey").alias("item")))
_stream("heavy_url_hosts", "SELECT regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS item FROM pages", lambda s, d: table(s, d, "pages").select(F.regexp_extract("url", "^[a-z]+://([^/:?#]+)", 1).alias("item")))
_stream("heavy_props", "SELECT json_extract_string(props, '$.k')::BIGINT AS item FROM events", lambda s, d: table(s, d, "events").select(F.get_json_object("props", "$.k").cast("long").alias("item")))
_stream("heavy_roles", "SELECT role AS item FROM conversations", lambda s, d: table(s, d, "conversations").select(F.col("role").alias("item")))


@query("heavy_builtin_topk")
def heavy_builtin_topk(spark, d):
    e = table(spark, d, "events").select(F.floor(F.col("value") / 5).alias("item"))
    return e.agg(F.expr("approx_top_k(item, 20)").alias("top")).select(F.explode("top").alias("t")).select("t.item", "t.count")


# --- quantiles -----------------------------------------------------------------------------------------------------

_SHARES = (0.1, 0.5, 0.9)
for _kind in ("total", "maxlink", "blend"):

    def _quant(spark, d, kind=_kind):
        """Whether the ranks of three quantiles are within the tolerance."""
        net = networks.lab54(spark, d)
        local = table(spark, d, "events").groupBy((F.col("event_id") % 54 + 1).alias("node"), "value").agg(F.count("*").alias("cnt"))
        root, n, _ = quantiles.quantile_tree(local, net.tree, net.heights, quantiles.prune_sizes(gradient(spark, d, kind)))
        return quantiles.check_rank(root, local, n.first()[0], EPS, _SHARES)

    query(f"quant_tree_{_kind}", "SELECT share::DOUBLE AS share, TRUE AS within FROM (VALUES (0.1), (0.5), (0.9)) v(share)")(_quant)


@query("quant_exact", "SELECT round(quantile_cont(value, 0.1), 6) AS p10, round(quantile_cont(value, 0.5), 6) AS p50, round(quantile_cont(value, 0.9), 6) AS p90 FROM events")
def quant_exact(spark, d):
    return table(spark, d, "events").agg(*[F.round(F.percentile("value", F.lit(s)), 6).alias(f"p{int(100 * s)}") for s in _SHARES])


@query("quant_kll")
def quant_kll(spark, d):
    sketches = table(spark, d, "events").groupBy("event_type").agg(F.expr("kll_sketch_agg_double(value)").alias("s"))
    return sketches.agg(F.expr("kll_merge_agg_double(s)").alias("s")).select(*[F.expr(f"kll_sketch_get_quantile_double(s, {s}D)").alias(f"p{int(100 * s)}") for s in _SHARES])


# --- measures ------------------------------------------------------------------------------------------------------


@query("metric_messages", _TRADE + "SELECT (sum(n) - 1)::BIGINT AS once, (sum(n) - 1)::BIGINT * 3 AS retransmitted FROM profile")
def metric_messages(spark, d):
    """Messages an epoch in the tree in the tables, whose rows each send one."""
    m = networks.trade_profile(spark, d).agg(F.sum("n")).first()[0] - 1
    return spark.createDataFrame([(metrics.message_count(m), metrics.message_count(m, 3))], "once long, retransmitted long")


def _load(spark, d, kind="total"):
    net, local = networks.lab54(spark, d), buckets(spark, d)
    return heavy.tree_heavy(local, net.tree, net.heights, gradient(spark, d, kind))[2]


@query("metric_words", tree_sql("total") + "SELECT h.height, (2 * count(k.item) + count(DISTINCT h.node))::BIGINT AS words, max(k.entries) AS entries, round(any_value(1 / (a.e - b.e)), 6) AS most FROM (SELECT node, height FROM high WHERE node <> 0) h JOIN g a ON a.i = h.height JOIN g b ON b.i = h.height - 1 LEFT JOIN (SELECT node, item, count(*) OVER (PARTITION BY node) AS entries FROM kept) k ON k.node = h.node GROUP BY h.height")
def metric_words(spark, d):
    """Entries sent by height beside the worst case 1 / step."""
    worst = spark.createDataFrame([(i, 1 / s) for i, s in enumerate(g.steps(gradient(spark, d, "total")), 1)], "height int, most double")
    return _load(spark, d).groupBy("height").agg(F.sum("words").alias("words"), F.max("entries").alias("entries")).join(F.broadcast(worst), "height").withColumn("most", F.round("most", 6))


@query("metric_load", tree_sql("total") + ", w AS (SELECT h.node, 2 * count(k.item) + 1 AS words FROM high h LEFT JOIN kept k ON k.node = h.node WHERE h.node <> 0 GROUP BY h.node) SELECT sum(words)::BIGINT AS total, round(avg(words), 6) AS average, max(words) AS largest FROM w")
def metric_load(spark, d):
    return metrics.load_stats(_load(spark, d))


@query("metric_latency", _TRADE + "SELECT (h - 1)::BIGINT AS slots, (h - 1)::BIGINT * 3 AS retransmitted FROM shape")
def metric_latency(spark, d):
    """Slots until the root of the tree in the tables has heard the rows farthest below it."""
    k = networks.trade_profile(spark, d).agg(F.max("height")).first()[0] - 1
    return spark.createDataFrame([(metrics.latency_slots(k), metrics.latency_slots(k, 3))], "slots long, retransmitted long")


_BASE = network("lab54") + zone() + edges("tree") + heard(str(LOSS), EPOCHS)


def _answers(spark, d):
    rows = contributors(spark, networks.lab54(spark, d), "tree").groupBy("epoch").agg(F.count("*").cast("double").alias("answer"))
    return rows.withColumn("truth", F.lit(54.0))


@query("metric_rms", _BASE + "SELECT round(sqrt(avg((n - 54.0) * (n - 54.0))) / 54.0, 6) AS rms FROM (SELECT count(*) AS n FROM alive WHERE node <> 0 GROUP BY epoch)")
def metric_rms(spark, d):
    return metrics.rms_error(_answers(spark, d), ()).select(F.round("rms", 6).alias("rms"))


@query("metric_accuracy", _BASE + "SELECT round(1 - sqrt(avg((n - 54.0) * (n - 54.0))) / 54.0, 6) AS accuracy FROM (SELECT count(*) AS n FROM alive WHERE node <> 0 GROUP BY epoch)")
def metric_accuracy(spark, d):
    """One less the relative root mean square error."""
    return metrics.rms_error(_answers(spark, d), ()).select(F.round(1 - F.col("rms"), 6).alias("accuracy"))


@query("metric_relative", _BASE + "SELECT epoch, round((54 - count(*)) / 54, 6) AS error FROM alive WHERE node <> 0 GROUP BY epoch")
def metric_relative(spark, d):
    return metrics.relative_error(_answers(spark, d)).select("epoch", F.round("error", 6).alias("error"))


@query("metric_lost_share", network("lab54") + edges("tree") + heard(str(LOSS), STREAM) + f"SELECT round(1 - (SELECT sum(r.cnt) FROM alive a JOIN {READINGS} r ON r.epoch = a.epoch AND r.node = a.node) / (SELECT sum(cnt) FROM {READINGS}), 6) AS lost")
def metric_lost_share(spark, d):
    r = readings(spark, d)
    got = r.join(on_stream(spark, d, "tree"), ["epoch", "node"]).agg(F.sum("cnt").alias("got"))
    return r.agg(F.sum("cnt").alias("all")).join(F.broadcast(got)).select(F.round(1 - F.col("got") / F.col("all"), 6).alias("lost"))


@query("metric_fp_fn", _SAMPLED + f", truth AS (SELECT item FROM l GROUP BY item HAVING sum(cnt) >= {SUPPORT} * (SELECT sum(cnt) FROM l)), j AS (SELECT count(told.item) AS reported, count(truth.item) AS truth, count(*) FILTER (truth.item IS NULL) AS wrong, count(*) FILTER (told.item IS NULL) AS missed FROM told FULL JOIN truth ON told.item = truth.item) SELECT reported, truth, wrong, missed, round(wrong / reported, 6) AS fp, round(missed / truth, 6) AS fn FROM j")
def metric_fp_fn(spark, d):
    est, n = heavy.sampling_heavy(buckets(spark, d))
    return metrics.fp_fn(heavy.report_frequent(est, n, SUPPORT, 0.0), heavy.exact_heavy(buckets(spark, d), SUPPORT)).withColumn("fp", F.round("fp", 6)).withColumn("fn", F.round("fn", 6))


@query("metric_error_split", network("lab54") + zone() + edges("hybrid") + heard(str(LOSS), EPOCHS) + roles("hybrid") + answer("one", "(SELECT DISTINCT epoch, node FROM alive WHERE node <> 0)", "1", synopsis.fm_count_sql("epoch", "node")) + " SELECT epoch, round((held - 54) / 54, 6) AS communication, round((exact + estimate - held) / held, 6) AS approximation FROM one")
def metric_error_split(spark, d):
    """Count in the hybrid: error of the contributing set, and of its sketch."""
    net = networks.lab54(spark, d)
    got = contributors(spark, net, "hybrid").withColumn("run", F.lit("a"))
    nodes = got.select("epoch", "node").distinct()
    res = sweep.gather(got, nodes.withColumn("value", F.lit(1).cast("long")), sweep.unit_synopses(nodes, "epoch", "node"))
    return metrics.error_split(res.withColumn("truth", F.lit(net.m))).select("epoch", F.round("communication", 6).alias("communication"), F.round("approximation", 6).alias("approximation"))
