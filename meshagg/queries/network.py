"""Placements, links, rings, trees, modes, and simple aggregates in each scheme, beside a replay in SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from meshagg import networks
from meshagg.functions import synopsis
from meshagg.functions.draws import draw, draw_sql
from meshagg.operators import deploy, topology
from meshagg.operators import modes as zones
from meshagg.plans import adaptive, sweep
from meshagg.queries.netsql import READINGS, STREAM, TRADE, answer, edges, heard, network, roles, zone
from meshagg.registry import query
from meshagg.store import once, settle, table

EPOCHS, LOSS, ZONE = 20, 0.2, 2


@query("draw_uniform", f"SELECT event_id, {draw_sql(repr('q'), 'event_id', '7')} AS u FROM events")
def draw_uniform(spark, d):
    return table(spark, d, "events").select("event_id", draw("q", F.col("event_id"), 7).alias("u"))


@query("topo_place", network() + "SELECT node, round(x, 9) AS x, round(y, 9) AS y FROM nodes")
def topo_place(spark, d):
    return networks.grid600(spark, d).nodes.select("node", F.round("x", 9).alias("x"), F.round("y", 9).alias("y"))


@query("topo_place_vectors", "WITH v AS (SELECT vec_id + 1 AS node, embedding[1]::DOUBLE AS a, embedding[2]::DOUBLE AS b FROM embeddings) SELECT node, round((a - min(a) OVER ()) / (max(a) OVER () - min(a) OVER ()) * 20, 6) AS x, round((b - min(b) OVER ()) / (max(b) OVER () - min(b) OVER ()) * 20, 6) AS y FROM v UNION ALL SELECT 0, 10, 10")
def topo_place_vectors(spark, d):
    return deploy.place_from_vectors(table(spark, d, "embeddings")).select("node", F.round("x", 6).alias("x"), F.round("y", 6).alias("y"))


@query("topo_links", network() + "SELECT src, dst, round(dist, 9) AS dist FROM links")
def topo_links(spark, d):
    return networks.grid600(spark, d).links.select("src", "dst", F.round("dist", 9).alias("dist"))


def _placed(spark, d):
    net = networks.grid600(spark, d)
    return net.links.join(net.nodes.select(F.col("node").alias("src"), "x", "y"), "src")


@query("loss_global", network() + "SELECT src, dst, 0.3::DOUBLE AS loss FROM links")
def loss_global(spark, d):
    return _placed(spark, d).select("src", "dst", deploy.loss_global(0.3).alias("loss"))


@query("loss_regional", network() + "SELECT src, dst, CASE WHEN x BETWEEN 0 AND 10 AND y BETWEEN 0 AND 10 THEN 0.3 ELSE 0.05 END::DOUBLE AS loss FROM links JOIN nodes ON node = src")
def loss_regional(spark, d):
    return _placed(spark, d).select("src", "dst", deploy.loss_regional(0.3, 0.05).alias("loss"))


_GIVEN = f"SELECT src, dst, least(0.6, round({draw_sql(repr('lt'), 'src', 'dst')}, 3)) AS loss FROM links WHERE src < dst"


@query("loss_given", network() + f"SELECT l.src, l.dst, coalesce(g.loss, 0.1)::DOUBLE AS loss FROM links l LEFT JOIN ({_GIVEN}) g ON g.src = l.src AND g.dst = l.dst")
def loss_given(spark, d):
    """Losses measured per link, here in one direction only; links without a measurement have a default."""
    net = networks.grid600(spark, d)
    given = net.links.where("src < dst").select("src", "dst", F.least(F.lit(0.6), F.round(draw("lt", F.col("src"), F.col("dst")), 3)).alias("loss"))
    return deploy.loss_table(net.links.select("src", "dst"), given, 0.1)


SCHEDULE = [(0, 100, 0.0, 0.0), (100, 200, 0.3, 0.0), (200, 300, 0.3, 0.3), (300, 400, 0.0, 0.0)]


@query("loss_timeline", network() + "SELECT src, dst, f AS from_epoch, t AS to_epoch, CASE WHEN x BETWEEN 0 AND 10 AND y BETWEEN 0 AND 10 THEN i ELSE o END::DOUBLE AS loss FROM links JOIN nodes ON node = src, (VALUES (0, 100, 0.0, 0.0), (100, 200, 0.3, 0.0), (200, 300, 0.3, 0.3), (300, 400, 0.0, 0.0)) s(f, t, i, o)")
def loss_timeline(spark, d):
    net = networks.grid600(spark, d)
    return deploy.loss_timeline(net.links, net.nodes, spark.createDataFrame(SCHEDULE, "from_epoch int, to_epoch int, p_in double, p_out double"))


@query("topo_rings", network() + "SELECT node, level FROM rings")
def topo_rings(spark, d):
    return networks.grid600(spark, d).rings


@query("topo_tree_ring", network() + "SELECT node, parent, level FROM tree")
def topo_tree_ring(spark, d):
    return networks.grid600(spark, d).tree


_JOINED = f"{draw_sql(repr('j'), 'node')}"


@query("topo_tree_standard", network() + f""", turn AS (SELECT node, level, row_number() OVER (ORDER BY level, {_JOINED}, node) AS t FROM rings)
SELECT src AS node, dst AS parent, a.level FROM links JOIN turn a ON a.node = src JOIN turn b ON b.node = dst WHERE b.t < a.t AND b.level >= a.level - 1 QUALIFY row_number() OVER (PARTITION BY src ORDER BY {draw_sql(repr('p'), 'src', 'dst')}, dst) = 1""")
def topo_tree_standard(spark, d):
    net = networks.grid600(spark, d)
    return topology.build_tree(net.links, net.rings, "standard")


@query("topo_tree_improved", network() + "SELECT count(*) AS nodes, 0::BIGINT AS off_level FROM rings WHERE node <> 0")
def topo_tree_improved(spark, d):
    """Still a spanning tree whose parents are one level nearer."""
    net = networks.grid600(spark, d)
    tree = topology.improve_tree(net.tree, net.rings, net.links, rounds=3)
    up = net.rings.select(F.col("node").alias("parent"), F.col("level").alias("above"))
    return tree.join(up, "parent").agg(F.count("*").alias("nodes"), F.count_if(F.col("above") != F.col("level") - 1).alias("off_level"))


@query("topo_heights", network() + "SELECT node, height FROM heights")
def topo_heights(spark, d):
    return networks.grid600(spark, d).heights.select("node", "height")


@query("topo_subtree_sizes", network() + "SELECT node, size FROM heights")
def topo_subtree_sizes(spark, d):
    return networks.grid600(spark, d).heights.select("node", "size")


@query("topo_profile", network("lab54") + "SELECT height, n, round(share, 9) AS share FROM profile")
def topo_profile(spark, d):
    return topology.height_profile(networks.lab54(spark, d).heights).select("height", "n", F.round("share", 9).alias("share"))


FACTOR = "SELECT max(d) AS factor FROM (SELECT k * 0.05 AS d, min(CASE WHEN k <= 20 OR share >= 1 - pow(k * 0.05, -height) - 1e-12 THEN 1 ELSE 0 END) AS ok FROM {0}, range(20, 1201) r(k) GROUP BY k) WHERE ok = 1"


@query("topo_domination", TRADE.format(factor=FACTOR.format("profile")) + "SELECT round(d, 6) AS factor FROM shape")
def topo_domination(spark, d):
    """How bushy the tree of order lines, orders, customers, nations and regions is."""
    return topology.domination_factor(networks.trade_profile(spark, d))


@query("topo_table2", "SELECT 2.75::DOUBLE AS series, 2.55::DOUBLE AS finite, 2.0::DOUBLE AS whole, TRUE AS two, FALSE AS three")
def topo_table2(spark, d):
    """A tree of 54 nodes with 37, 10, 6 and 1 of heights 1 to 4: its factor in each form, and whether 2 and 3 dominate in the finite form."""
    rows = spark.createDataFrame([(1, 37), (2, 10), (3, 6), (4, 1)], "height int, n long")
    p = rows.withColumn("share", F.sum("n").over(Window.orderBy("height")) / 54)
    out = None
    for name, form in (("series", "series"), ("finite", "finite"), ("whole", "integer")):
        one = topology.domination_factor(p, form=form).select(F.col("factor").alias(name))
        out = one if out is None else out.join(F.broadcast(one))
    for name, k in (("two", 2.0), ("three", 3.0)):
        out = out.join(F.broadcast(topology.is_dominating(p, k, "finite").select(F.col("dominating").alias(name))))
    return out


@query("topo_connectivity", network() + "SELECT (SELECT count(*) FROM nodes) AS nodes, (SELECT count(*) FROM rings) AS reached, (SELECT count(*) FROM nodes) - (SELECT count(*) FROM rings) AS unreached, (SELECT max(level) FROM rings) AS depth, round((SELECT count(*) FROM links) / (SELECT count(*) FROM nodes), 6) AS mean_degree")
def topo_connectivity(spark, d):
    net = networks.grid600(spark, d)
    return topology.connectivity(net.nodes, net.rings, net.links)


# --- modes ---------------------------------------------------------------------------------------------------------


def _zone(spark, d, kind=networks.grid600):
    net = kind(spark, d)
    return net, zones.initial_modes(net, ZONE, spark.createDataFrame([("a",)], "run string"))


def _action(spark, what):
    return spark.createDataFrame([("a", what)], "run string, action string")


@query("mode_initial", network() + zone() + "SELECT node, mode FROM modes")
def mode_initial(spark, d):
    return _zone(spark, d)[1].select("node", "mode")


@query("mode_switchable", network() + zone() + "SELECT node, mode FROM able")
def mode_switchable(spark, d):
    return zones.switchable(*_zone(spark, d)).select("node", "mode")


@query("mode_edge_check", "SELECT 0::BIGINT AS violations")
def mode_edge_check(spark, d):
    return zones.edge_violations(*_zone(spark, d)).agg(F.count("*").alias("violations"))


@query("mode_path_check", "SELECT 0::BIGINT AS violations")
def mode_path_check(spark, d):
    return zones.path_violations(*_zone(spark, d)).agg(F.count("*").alias("violations"))


for _what, _from in (("expand", "T"), ("shrink", "M")):

    def _uniform(spark, d, what=_what):
        net, m = _zone(spark, d)
        return zones.adapt_uniform(net, m, _action(spark, {"expand": "grow", "shrink": "shrink"}[what])).select("node", "mode")

    query(f"mode_uniform_{_what}", network() + zone() + f"SELECT m.node, CASE WHEN a.node IS NULL THEN m.mode WHEN m.mode = 'T' THEN 'M' ELSE 'T' END AS mode FROM modes m LEFT JOIN able a ON a.node = m.node AND a.mode = '{_from}'")(_uniform)

_LOST_OF = f""", links_t AS (SELECT u.node, u.dist, t.parent, a.anc FROM (SELECT node, anc, dist FROM up) u JOIN modes m ON m.node = u.anc AND m.mode = 'T' JOIN tree t ON t.node = u.anc, LATERAL (SELECT u.anc AS anc) a),
full_ AS (SELECT l.node, e.epoch, count(*) AS need, count(d.src) AS got FROM links_t l CROSS JOIN (SELECT range::BIGINT AS epoch FROM range({EPOCHS})) e LEFT JOIN delivered d ON d.src = l.anc AND d.dst = l.parent AND d.epoch = e.epoch GROUP BY 1, 2),
top_ AS (SELECT node, arg_max(parent, dist) AS reporter FROM links_t GROUP BY node),
missing AS (SELECT reporter AS node, sum(CASE WHEN got < need THEN 1 ELSE 0 END) / {EPOCHS}.0 AS missing FROM full_ JOIN top_ USING (node) GROUP BY reporter)
"""
_LOST = network() + zone() + edges("tree") + heard(str(LOSS), EPOCHS) + _LOST_OF


def _missing(spark, d, reporters="frontier"):
    net, m = _zone(spark, d)
    masks = adaptive.link_masks(net, spark.createDataFrame([("a",)], "run string"), lambda e: F.lit(LOSS), 0, EPOCHS)
    return net, m, zones.missing_counts(net, m, masks, EPOCHS, reporters)


@query("mode_missing", _LOST + "SELECT node, round(missing, 6) AS missing FROM missing")
def mode_missing(spark, d):
    return _missing(spark, d)[2].select("node", F.round("missing", 6).alias("missing"))


@query("mode_extremes", network() + zone() + edges("hybrid") + heard(str(LOSS), EPOCHS) + _LOST_OF + "SELECT epoch, round(max(missing), 6) AS most, round(min(missing), 6) AS least FROM alive JOIN missing USING (node) GROUP BY epoch")
def mode_extremes(spark, d):
    """Largest and smallest missing count as reports carried up the zone tell the root, each epoch."""
    net, m = _zone(spark, d)
    masks = settle(adaptive.link_masks(net, spark.createDataFrame([("a",)], "run string"), lambda e: F.lit(LOSS), 0, EPOCHS), "masks")
    told = zones.missing_extremes(net, m, masks, settle(zones.missing_counts(net, m, masks, EPOCHS), "missing"), 0, EPOCHS)
    return told.select("epoch", F.round("most", 6).alias("most"), F.round("least", 6).alias("least"))


@query("mode_switch_invariants", network() + zone() + "SELECT count(*) FILTER (mode = 'M') AS multipath, count(*) FILTER (mode = 'T') AS tree, (SELECT count(*) FROM tree t JOIN able a ON a.node = t.parent AND a.mode = 'M' WHERE t.node NOT IN (SELECT node FROM able WHERE mode = 'T')) AS strangers FROM able")
def mode_switch_invariants(spark, d):
    """Nodes that may switch, and children of a switchable multipath node that may not (none)."""
    return zones.switch_invariants(*_zone(spark, d)).drop("run")


def _targeted(what, target):
    def run(spark, d):
        net, m, lost = _missing(spark, d)
        return zones.adapt_targeted(net, m, _action(spark, what), lost, target, k=5).select("node", "mode")

    return run


_GROW = "SELECT m.node, CASE WHEN m.mode = 'T' AND t.parent IN ({0}) THEN 'M' ELSE m.mode END AS mode FROM modes m JOIN tree t ON t.node = m.node"
query("mode_targeted_expand", _LOST + _GROW.format("SELECT node FROM missing WHERE missing = (SELECT max(missing) FROM missing)"))(_targeted("grow", "max"))
query("mode_targeted_half_max", _LOST + _GROW.format("SELECT node FROM missing WHERE missing >= (SELECT max(missing) / 2 FROM missing)"))(_targeted("grow", "half_max"))
query("mode_targeted_top_k", _LOST + _GROW.format("SELECT node FROM missing WHERE missing > 0 QUALIFY dense_rank() OVER (ORDER BY missing DESC) <= 5"))(_targeted("grow", "top_k"))
query("mode_targeted_shrink", _LOST + ", s AS (SELECT a.node, coalesce(missing, 0) AS missing FROM able a LEFT JOIN missing USING (node) WHERE a.mode = 'M') SELECT m.node, CASE WHEN m.node IN (SELECT node FROM s WHERE missing = (SELECT min(missing) FROM s)) THEN 'T' ELSE m.mode END AS mode FROM modes m")(_targeted("shrink", "max"))


@query("mode_resync", "SELECT 0::BIGINT AS resync")
def mode_resync(spark, d):
    net = networks.grid600(spark, d)
    return zones.resync_cost(net, net.tree)


@query("mode_leader_exits", network() + zone() + "SELECT count(*) AS exits FROM ring_links JOIN modes a ON a.node = src AND a.mode = 'M' LEFT JOIN modes b ON b.node = dst WHERE dst = 0")
def mode_leader_exits(spark, d):
    """Exits of the multipath component that contains the inner ring; a single leader would need one, which is why that rule isn't used."""
    net, m = _zone(spark, d)
    return net.ring_links.where("dst = 0").join(m.where("mode = 'M'").select(F.col("node").alias("src")), "src").agg(F.count("*").alias("exits"))


# --- simple aggregates ---------------------------------------------------------------------------------------------


def contributors(spark, net, scheme: str, loss: float = LOSS, epochs: int = EPOCHS, attempts: int = 1, modes=None, first: int = 0):
    """``(epoch, node, sketched, border)`` of one run under GLOBAL(loss), in blocks of as many epochs as a mask holds."""
    runs = spark.createDataFrame([("a",)], "run string")
    out = None
    for at in range(first, first + epochs, sweep.MOST):
        n = min(sweep.MOST, first + epochs - at)
        masks = adaptive.link_masks(net, runs, lambda e: F.lit(loss), at, n, attempts)
        if scheme == "hybrid":
            got = adaptive.hybrid_block(net, modes if modes is not None else zones.initial_modes(net, ZONE, runs), masks, at, n)
            rows = sweep.by_epoch(got, at, n, ("sketched", "border"))
        elif scheme == "tree":
            own = masks.join(sweep.scheme_edges(net, "tree").select("src", "dst"), ["src", "dst"])
            rows = sweep.by_epoch(sweep.tree_reach(own, net.up), at, n, ())
        else:
            rows = sweep.by_epoch(sweep.reach(masks, net.depth, n), at, n, ())
        if scheme != "hybrid":
            rows = rows.withColumn("sketched", F.lit(scheme == "multipath")).withColumn("border", F.lit(None).cast("long"))
        rows = rows.select("epoch", "node", "sketched", "border")
        out = rows if out is None else out.union(rows)
    return out


def _epoch():
    return F.floor(F.unix_timestamp("ts") / 21600) - 78888


def readings(spark, d):
    """``(epoch, node, cnt, total, lo, hi)`` of the event stream on 54 nodes: the one pass over raw rows."""
    v = F.round("value").cast("long")
    e = table(spark, d, "events").select(_epoch().alias("epoch"), (F.col("event_id") % 54 + 1).alias("node"), v.alias("v"))
    return once(spark, (d, "readings"), lambda: e.groupBy("epoch", "node").agg(F.count("*").alias("cnt"), F.sum("v").alias("total"), F.min("v").alias("lo"), F.max("v").alias("hi")))


def on_stream(spark, d, scheme: str, attempts: int = 1):
    """The contributors of every epoch of the event stream."""
    lo, hi = readings(spark, d).agg(F.min("epoch"), F.max("epoch")).first()
    return once(spark, (d, "heard", scheme, attempts), lambda: contributors(spark, networks.lab54(spark, d), scheme, epochs=int(hi - lo + 1), attempts=attempts, first=int(lo)))


def stream_answer(spark, d, scheme: str, value):
    """``(epoch, contributing, exact, estimate, answer, held)`` of a column of the readings, or of 1 for each node that has some."""
    vals = readings(spark, d).select("epoch", "node", F.lit(1).cast("long").alias("value") if value is None else F.col(value).alias("value"))
    if scheme == "tree":
        return sweep.gather(on_stream(spark, d, scheme), vals, None, ())
    own = sweep.unit_synopses(vals.select("epoch", "node"), "epoch", "node") if value is None else synopsis.sum_synopses(vals, "value", ("epoch", "node"), "sv", F.col("epoch"), F.col("node"))
    return sweep.gather(on_stream(spark, d, scheme), vals, own, ())


_ANSWER = {"count": ("1", synopsis.fm_count_sql("epoch", "node")), "n": ("q.cnt", synopsis.fm_sum_sql("v", "'sv'", "epoch", "node")), "sum": ("q.total", synopsis.fm_sum_sql("v", "'sv'", "epoch", "node"))}


def answer_sql(scheme: str, *kinds: str) -> str:
    """The network, who is heard in each epoch of the stream, and a table of answers for each kind."""
    return network("lab54") + zone() + edges(scheme) + heard(str(LOSS), STREAM) + roles(scheme) + "".join(answer(k, READINGS, *_ANSWER[k]) for k in kinds) + " "


for _scheme in ("tree", "multipath", "hybrid"):
    _base = network("lab54") + zone() + edges(_scheme) + heard(str(LOSS), STREAM)

    for _name, _value in (("count", None), ("sum", "total")):

        def _simple(spark, d, scheme=_scheme, value=_value):
            """What contributing nodes hold, the part of it that is added exactly, and the number that the fused synopses give for the rest."""
            return stream_answer(spark, d, scheme, value).select("epoch", "contributing", "exact", F.round("estimate", 4).alias("estimate"), "held")

        query(f"agg_{_name}_{_scheme}", answer_sql(_scheme, _name) + f'SELECT epoch, contributing, exact, round(estimate, 4) AS estimate, held FROM "{_name}"')(_simple)

    def _avg(spark, d, scheme=_scheme):
        """Sum over Count of the readings, each from its own exact part and synopsis."""
        total, n = stream_answer(spark, d, scheme, "total"), stream_answer(spark, d, scheme, "cnt")
        return total.select("epoch", F.col("answer").alias("t")).join(n.select("epoch", F.col("answer").alias("n")), "epoch").select("epoch", F.round(F.col("t") / F.col("n"), 4).alias("answer"))

    query(f"agg_avg_{_scheme}", answer_sql(_scheme, "sum", "n") + 'SELECT epoch, round((s.exact + s.estimate) / (n.exact + n.estimate), 4) AS answer FROM "sum" s JOIN n USING (epoch)')(_avg)

    for _agg, _expr, _sql in (("min", "min(lo)", "min(r.lo)"), ("max", "max(hi)", "max(r.hi)")):

        def _one(spark, d, scheme=_scheme, expr=_expr):
            return on_stream(spark, d, scheme).join(readings(spark, d), ["epoch", "node"]).groupBy("epoch").agg(F.expr(expr).alias("answer"))

        query(f"agg_{_agg}_{_scheme}", _base + f" SELECT a.epoch, {_sql} AS answer FROM alive a JOIN {READINGS} r ON r.epoch = a.epoch AND r.node = a.node GROUP BY a.epoch")(_one)

    def _sample(spark, d, scheme=_scheme):
        """Uniform sample of ten readings an epoch: those with the least draws, which merging and duplicates leave as they are."""
        e = table(spark, d, "events").select("event_id", _epoch().alias("epoch"), (F.col("event_id") % 54 + 1).alias("node"))
        rows = e.join(on_stream(spark, d, scheme), ["epoch", "node"])
        w = Window.partitionBy("epoch").orderBy(draw("bk", F.col("event_id")), "event_id")
        return rows.withColumn("rn", F.row_number().over(w)).where("rn <= 10").select("epoch", "event_id")

    query(f"agg_sample_{_scheme}", _base + f" SELECT a.epoch, e.event_id FROM alive a JOIN (SELECT event_id, floor(epoch(ts))::BIGINT // 21600 - 78888 AS epoch, event_id % 54 + 1 AS node FROM events) e ON e.epoch = a.epoch AND e.node = a.node QUALIFY row_number() OVER (PARTITION BY a.epoch ORDER BY {draw_sql(repr('bk'), 'e.event_id')}, e.event_id) <= 10")(_sample)

    def _distinct(spark, d, scheme=_scheme):
        """Different users heard: by sets up the tree; else by synopses of their ids, one a node and epoch, which sets of tree nodes join as synopses too."""
        users = table(spark, d, "events").select(_epoch().alias("epoch"), (F.col("event_id") % 54 + 1).alias("node"), "user_id").distinct()
        if scheme == "tree":
            return users.join(on_stream(spark, d, scheme), ["epoch", "node"]).groupBy("epoch").agg(F.countDistinct("user_id").cast("double").alias("users"))
        bits = users.select("epoch", "node", *synopsis.fm_count(F.lit("du"), F.col("user_id"))).groupBy("epoch", "node").agg(*synopsis.fm_fuse())
        fused = bits.join(on_stream(spark, d, scheme), ["epoch", "node"]).groupBy("epoch").agg(*synopsis.fm_fuse())
        return fused.select("epoch", F.round(synopsis.fm_estimate(), 4).alias("users"))

    _users = f"JOIN (SELECT user_id, floor(epoch(ts))::BIGINT // 21600 - 78888 AS epoch, event_id % 54 + 1 AS node FROM events) e ON e.epoch = a.epoch AND e.node = a.node"
    if _scheme == "tree":
        _ask = f" SELECT a.epoch, count(DISTINCT e.user_id)::DOUBLE AS users FROM alive a {_users} GROUP BY a.epoch"
    else:
        _ask = f", g AS (SELECT DISTINCT a.epoch, e.user_id FROM alive a {_users}), b AS (SELECT epoch, {', '.join(synopsis.fm_count_sql(repr('du'), 'user_id'))} FROM g), f AS (SELECT epoch, {', '.join(f'bit_or({c}) AS {c}' for c in synopsis.COLUMNS)} FROM b GROUP BY epoch) SELECT epoch, round({synopsis.fm_estimate_sql()}, 4) AS users FROM f"
    query(f"agg_distinct_{_scheme}", _base + _ask)(_distinct)


def _adaptive(strategy):
    def run(spark, d):
        """Count in the hybrid under control: the zone follows the share that a riding Count estimates."""
        net = networks.lab54(spark, d)
        runs = spark.createDataFrame([("a", strategy)], "run string, strategy string")
        heard, _ = adaptive.run_adaptive(net, runs, lambda e: F.lit(LOSS), 60, signal="estimate", damper=True)
        heard = settle(heard, "heard")
        nodes = heard.select("epoch", "node").distinct()
        res = sweep.gather(heard, nodes.withColumn("value", F.lit(1).cast("long")), sweep.unit_synopses(nodes, "epoch", "node"))
        return res.select("epoch", "contributing", "exact", F.round("estimate", 4).alias("estimate"))

    return run


query("agg_count_adaptive_uniform")(_adaptive("uniform"))
query("agg_count_adaptive_targeted")(_adaptive("targeted"))


@query("agg_sum_retransmit", network("lab54") + edges("tree") + heard(str(LOSS), STREAM, 3) + f" SELECT a.epoch, sum(r.total)::BIGINT AS held FROM alive a JOIN {READINGS} r ON r.epoch = a.epoch AND r.node = a.node GROUP BY a.epoch")
def agg_sum_retransmit(spark, d):
    """The tree with two retransmissions."""
    rows = on_stream(spark, d, "tree", 3).join(readings(spark, d), ["epoch", "node"])
    return rows.groupBy("epoch").agg(F.sum("total").alias("held"))


@query("agg_route_all", network("lab54") + f"SELECT sum(level * cnt)::BIGINT AS messages FROM rings JOIN {READINGS} r USING (node)")
def agg_route_all(spark, d):
    """Messages if every reading were forwarded hop by hop."""
    return networks.lab54(spark, d).rings.join(readings(spark, d), "node").agg(F.sum(F.col("level") * F.col("cnt")).alias("messages"))


@query("mode_contribution", network() + zone() + edges("hybrid") + heard(str(LOSS), EPOCHS) + "SELECT epoch, round(count(*) / (SELECT count(*) FROM modes), 6) AS pct FROM alive WHERE node <> 0 GROUP BY epoch")
def mode_contribution(spark, d):
    net = networks.grid600(spark, d)
    return contributors(spark, net, "hybrid").groupBy("epoch").agg(F.round(F.count("*") / net.m, 6).alias("pct"))
