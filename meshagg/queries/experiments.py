"""The experiments: every scheme over every loss rate, all runs in the same jobs; results are measures, not oracles."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshagg import networks
from meshagg.functions import gradients as g
from meshagg.functions import synopsis
from meshagg.functions.draws import draw
from meshagg.operators import deploy, heavy, metrics, topology
from meshagg.operators import modes as zones
from meshagg.plans import adaptive, sweep
from meshagg.queries.items import buckets
from meshagg.queries.netsql import network, zone
from meshagg.queries.network import SCHEDULE, readings
from meshagg.registry import query
from meshagg.store import once, settle, table

RATES = (0.0, 0.05, 0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.8)
SCHEMES = ("tree", "multipath", "uniform", "targeted")


def four_schemes(spark, net, losses, loss, epochs=100, first=0, period=10, **options):
    """``(run, scheme, p, epoch, node, sketched)`` of every contribution in the four schemes; zones of the adaptive ones come second."""
    runs = spark.createDataFrame([(f"{s} {p}", s if s in ("uniform", "targeted") else "fixed", s, float(p)) for s in SCHEMES for p in losses], "run string, strategy string, scheme string, p double")
    plain, parts = runs.where("strategy = 'fixed'"), None
    for at in range(first, first + epochs, 50):
        n = min(50, first + epochs - at)
        masks = settle(adaptive.link_masks(net, plain.where("scheme = 'tree'"), loss, at, n), "masks")
        own = masks.join(sweep.scheme_edges(net, "tree").select("src", "dst"), ["src", "dst"])
        got = sweep.by_epoch(sweep.tree_reach(own, net.up), at, n).withColumn("sketched", F.lit(False))
        wide = sweep.by_epoch(sweep.reach(masks, net.depth, n), at, n).withColumn("sketched", F.lit(True)).withColumn("run", F.regexp_replace("run", "^tree", "multipath"))
        both = got.select("run", "epoch", "node", "sketched").union(wide.select("run", "epoch", "node", "sketched")).withColumn("border", F.lit(None).cast("long"))
        parts = both if parts is None else parts.union(both)
    heard, labels = adaptive.run_adaptive(net, runs.where("strategy <> 'fixed'"), loss, epochs, period, first=first, **options)
    return runs.select("run", "scheme", "p"), settle(parts.unionByName(heard.select("run", "epoch", "node", "sketched", "border")), "contributions"), settle(labels, "labels")


def count_answers(spark, net, runs, heard):
    """Count per run and epoch, joined to the runs."""
    nodes = heard.select("epoch", "node").distinct()
    syn = settle(sweep.unit_synopses(nodes, "epoch", "node"), "units")
    res = sweep.gather(heard, nodes.withColumn("value", F.lit(1).cast("long")), syn, replay=False)
    return settle(res.join(F.broadcast(runs), "run").withColumn("truth", F.lit(float(net.m))), "answers")


#: Epochs that the adaptive schemes get to settle before answers are judged.
SETTLED = 60


def _errors(spark, answers, m):
    """Error of the settled epochs and share of contributing nodes by scheme and loss rate, beside the better one of tree and multipath; ``rms_all`` counts the epochs before, too."""
    rms_all = F.sqrt(F.avg(F.pow(F.col("answer") - F.col("truth"), F.lit(2)))) / F.avg("truth")
    whole = answers.groupBy("scheme", "p").agg(rms_all.alias("rms_all"))
    own = answers.where(F.col("epoch") >= SETTLED).groupBy("scheme", "p").agg((F.sqrt(F.avg(F.pow(F.col("answer") - F.col("truth"), F.lit(2)))) / F.avg("truth")).alias("rms"), F.avg(F.col("contributing") / m).alias("contributing"))
    return own.join(whole, ["scheme", "p"]).join(metrics.best_of_two(own, ("p",)).select("p", F.col("rms").alias("best_of_two")), "p")


_RUNS: dict[tuple, tuple] = {}


def _schemes(spark, d, name, loss, rates=RATES):
    """The four schemes under one failure model on the large network, once a session: (net, runs, contributions, zones)."""
    key = (spark.sparkContext.applicationId, d, name)
    if key not in _RUNS:
        net = networks.grid600(spark, d)
        _RUNS[key] = (net, *four_schemes(spark, net, rates, loss))
    return _RUNS[key]


def _shared(spark, d, name, loss):
    net, runs, heard, _ = _schemes(spark, d, name, loss)
    return once(spark, (d, name), lambda: count_answers(spark, net, runs, heard)), net


GLOBAL = lambda e: F.col("p")
REGIONAL = lambda e: deploy.loss_regional(F.col("p"), 0.05)


@query("exp_count_global")
def exp_count_global(spark, d):
    answers, net = _shared(spark, d, "count_global", GLOBAL)
    return _errors(spark, answers, net.m)


@query("exp_count_regional")
def exp_count_regional(spark, d):
    answers, net = _shared(spark, d, "count_regional", REGIONAL)
    return _errors(spark, answers, net.m)


@query("agg_best_of_two")
def agg_best_of_two(spark, d):
    return metrics.best_of_two(exp_count_global(spark, d).drop("best_of_two"), ("p",))


@query("metric_improvement")
def metric_improvement(spark, d):
    return metrics.improvement(exp_count_regional(spark, d).drop("best_of_two"), ("p",)).select("p", "scheme", "factor")


@query("exp_sum_lab")
def exp_sum_lab(spark, d):
    """Sum of the readings with losses that grow with distance."""
    net = networks.lab54(spark, d)
    runs, heard, _ = four_schemes(spark, net, (0.0,), lambda e: deploy.loss_by_distance("dist", net.radius), 100)
    vals = settle(readings(spark, d).select("epoch", "node", F.col("total").alias("value")), "values")
    syn = settle(synopsis.sum_synopses(vals, "value", ("epoch", "node"), "sv", F.col("epoch"), F.col("node"), replay=False), "sums")
    truth = vals.groupBy("epoch").agg(F.sum("value").cast("double").alias("truth"))
    res = sweep.gather(heard, vals, syn, replay=False).join(truth, "epoch").join(F.broadcast(runs), "run")
    return metrics.rms_error(res, ("scheme",), constant_truth=False)


@query("exp_zone_snapshot")
def exp_zone_snapshot(spark, d):
    """Size of the multipath zone and its share in the failure box after 100 epochs."""
    net = networks.grid600(spark, d)
    panels = [("uniform", 0.2, 0.2), ("uniform", 0.3, 0.3), ("targeted", 0.3, 0.05), ("targeted", 0.8, 0.05)]
    runs = spark.createDataFrame([(f"{s} {a} {b}", s, a, b) for s, a, b in panels], "run string, strategy string, p_in double, p_out double")
    _, labels = adaptive.run_adaptive(net, runs, lambda e: deploy.loss_regional(F.col("p_in"), F.col("p_out")), 100)
    last = settle(labels, "labels").where("block = 9").select("run", "node", "mode")
    return zones.zone_shape(net, last)


@query("metric_zone_shape", network() + zone() + "SELECT 'a' AS run, round(avg(CASE WHEN mode = 'M' THEN 1 ELSE 0 END), 6) AS share, round(avg(CASE WHEN mode <> 'M' THEN NULL WHEN x BETWEEN 0 AND 10 AND y BETWEEN 0 AND 10 THEN 1 ELSE 0 END), 6) AS inside FROM modes JOIN nodes USING (node)")
def metric_zone_shape(spark, d):
    net = networks.grid600(spark, d)
    shape = zones.zone_shape(net, zones.initial_modes(net, 2, spark.createDataFrame([("a",)], "run string")))
    return shape.select("run", F.round("share", 6).alias("share"), F.round("inside", 6).alias("inside"))


def balances(spark, d):
    """``(node, value)``: a constant reading for each node of the large network, the size of its customer's balance."""
    c = table(spark, d, "customer").where("c_custkey < 600")
    return once(spark, (d, "balances"), lambda: c.select((F.col("c_custkey") + 1).alias("node"), F.round(F.abs("c_acctbal")).cast("long").alias("value")))


def sum_answers(spark, net, runs, heard, own):
    """Sum per run and epoch of constant readings ``own(node, value)``, joined to the runs."""
    vals = settle(heard.select("epoch", "node").distinct().join(own, "node"), "values")
    syn = settle(synopsis.sum_synopses(vals, "value", ("epoch", "node"), "sv", F.col("epoch"), F.col("node"), replay=False), "sums")
    truth = net.rings.where("node <> 0").join(own, "node").agg(F.sum("value").cast("double").alias("truth"))
    res = sweep.gather(heard, vals, syn, replay=False)
    return settle(res.join(F.broadcast(runs), "run").join(F.broadcast(truth)), "answers")


def _timeline(spark, d):
    net = networks.grid600(spark, d)

    def loss(first):
        _, _, p_in, p_out = next(s for s in SCHEDULE if s[0] <= first < s[1])
        return deploy.loss_regional(p_in, p_out)

    return once(spark, (d, "timeline"), lambda: sum_answers(spark, net, *four_schemes(spark, net, (0.0,), loss, 400, damper=True)[:2], balances(spark, d))), net


@query("exp_timeline")
def exp_timeline(spark, d):
    """Sum over 400 epochs whose losses change every 100, the zone adapted every 10: mean relative error by scheme and phase, and in the second half of it, where zones have settled."""
    answers, net = _timeline(spark, d)
    late = F.avg(F.when(F.col("epoch") % 100 >= 50, F.col("error")))
    return metrics.relative_error(answers).groupBy("scheme", F.floor(F.col("epoch") / 100).alias("phase")).agg(F.avg("error").alias("error"), late.alias("settled"), F.avg(F.col("contributing") / net.m).alias("contributing"))


@query("metric_convergence")
def metric_convergence(spark, d):
    """Epochs after the second change until the relative error stays within 0.3."""
    answers, net = _timeline(spark, d)
    return metrics.convergence_epochs(metrics.relative_error(answers).where("epoch < 300").withColumn("m", F.lit(net.m)), 200, 0.3, ("scheme",))


@query("metric_control")
def metric_control(spark, d):
    """Nodes that switch at each adaptation."""
    net = networks.grid600(spark, d)
    runs = spark.createDataFrame([(s, s, 0.2) for s in ("uniform", "targeted")], "run string, strategy string, p double")
    _, labels = adaptive.run_adaptive(net, runs, GLOBAL, 50)
    labels = settle(labels, "labels")
    before = labels.select("run", "node", (F.col("block") + 1).alias("block"), F.col("mode").alias("old"))
    return labels.join(before, ["run", "node", "block"]).groupBy("run", "block").agg(F.count_if(F.col("mode") != F.col("old")).alias("switched"), F.lit(1).alias("broadcasts"))


@query("exp_height_profile", network("lab54") + "SELECT height, n, round(share, 9) AS share, round(1 - pow(2.25, -height), 9) AS regular FROM profile")
def exp_height_profile(spark, d):
    """Cumulative share of nodes by height beside a regular tree of degree 2.25."""
    p = topology.height_profile(networks.lab54(spark, d).heights)
    return p.select("height", "n", F.round("share", 9).alias("share"), F.round(1 - F.pow(F.lit(2.25), -F.col("height")), 9).alias("regular"))


def _sweep(spark, cases):
    """Domination factor of ring, standard and improved trees of several placements at once."""
    out = None
    for name, m, width, height in cases:
        nodes = once(spark, ("sweep", name), lambda m=m, w=width, h=height, n=name: deploy.place_nodes(spark.range(1, m + 1).select(F.col("id").alias("node")), w, h, n))
        links = once(spark, ("sweep", name, "links"), lambda nodes=nodes: deploy.radio_links(nodes, 3.0))
        rings = once(spark, ("sweep", name, "rings"), lambda links=links: topology.build_rings(links))
        for rule in ("standard", "ring", "improved"):
            tree = topology.build_tree(links, rings, "standard" if rule == "standard" else "ring")
            tree = topology.improve_tree(settle(tree, "tree"), rings, links, rounds=3) if rule == "improved" else settle(tree, "tree")
            f = topology.domination_factor(topology.height_profile(topology.node_heights(topology.ancestors(tree))))
            row = settle(f.select(F.lit(name).alias("case"), F.lit(rule).alias("rule"), "factor"), "factor")
            out = row if out is None else out.union(row)
    return out


@query("exp_domination_density")
def exp_domination_density(spark, d):
    return _sweep(spark, [(f"m{m}", m, 20.0, 20.0) for m in (100, 200, 400, 800, 1600)])


@query("exp_domination_width")
def exp_domination_width(spark, d):
    return _sweep(spark, [(f"w{w}", 20 * w, float(w), 20.0) for w in (5, 10, 20, 50, 100)])


def _loads(spark, local, net, eps):
    h, f = net.heights.agg(F.max("height")).first()[0], topology.domination_factor(topology.height_profile(net.heights)).first()[0]
    total, link = g.grad_total(eps, f, h), g.grad_maxlink(eps, h)
    out = None
    for name, grad in (("total", total), ("maxlink", link), ("blend", g.grad_blend(total, link)), ("quantile", None)):
        load = heavy.tree_heavy(local, net.tree, net.heights, grad)[2] if grad else heavy.quantile_heavy(local, net, eps)[2]
        row = metrics.load_stats(load).select(F.lit(name).alias("method"), F.lit(eps).alias("eps"), "total", "average", "largest")
        out = row if out is None else out.union(row)
    return out


@query("exp_load_lab")
def exp_load_lab(spark, d):
    local, net = buckets(spark, d), networks.lab54(spark, d)
    return reduce(DataFrame.union, (_loads(spark, local, net, eps) for eps in (0.05, 0.01, 0.001)))


@query("exp_load_disjoint")
def exp_load_disjoint(spark, d):
    """Items that no two nodes share."""
    net = networks.supply(spark, d)
    x = table(spark, d, "lineitem").select((F.col("l_suppkey") + 1).alias("node"), (F.col("l_suppkey") * 100 + F.col("l_quantity").cast("long")).alias("item"))
    return _loads(spark, once(spark, (d, "disjoint"), lambda: heavy.local_items(x)), net, 0.05)


#: Slots of a count in one byte each, which makes the average message about 1000 words at sf0.01; their grid.
SLOTS, GRAIN = 56, 0.1
PLACEMENTS = 10


def placements(spark, d, seeds: int):
    """Random placements of the large network as runs: (nodes that are reached, ring links, depth), all built in the same jobs."""
    m, side = networks.grid_size(spark, d)
    keys = table(spark, d, "customer").where("c_custkey < 600").select((F.col("c_custkey") + 1).alias("node"))
    seeded = spark.range(seeds).select(F.concat(F.lit("s"), F.col("id").cast("string")).alias("run"))
    place = keys.join(F.broadcast(seeded)).select("run", "node", (draw("x", F.col("run"), F.col("node")) * side).alias("x"), (draw("y", F.col("run"), F.col("node")) * side).alias("y"))
    nodes = once(spark, (d, "placed", seeds), lambda: place.union(seeded.select("run", F.lit(0).cast("long"), F.lit(side / 2), F.lit(side / 2))))
    links = once(spark, (d, "placed links", seeds), lambda: deploy.radio_links(nodes, 3.0, ("run",)))
    rings = once(spark, (d, "placed rings", seeds), lambda: topology.build_rings(links, ("run",)))
    edges = once(spark, (d, "placed edges", seeds), lambda: topology.ring_links(links.select("run", "src", "dst"), rings, ("run",)))
    return rings.where("node <> 0").select("run", "node"), edges, rings.agg(F.max("level")).first()[0], m


def spread_items(spark, d, m):
    """Value buckets of the event stream, dealt evenly to ``m`` nodes."""
    e = table(spark, d, "events").select((F.col("event_id") % m + 1).alias("node"), F.floor(F.col("value") / 5).alias("item"))
    return once(spark, (d, "spread", m), lambda: heavy.local_items(e))


def table3(spark, d, seeds: int = PLACEMENTS, k: int = SLOTS):
    """(rates by method and placement, words of an average message): multipath, counting and sampling with messages of one size."""
    reached, edges, depth, m = placements(spark, d, seeds)
    local = spread_items(spark, d, m)
    n = local.agg(F.sum("cnt").cast("double").alias("n"))
    log_n = math.log2(max(2, n.first()[0]))
    held = settle(local.join(reached, "node").select("run", "node", "item", "cnt"), "held")
    source = heavy.mp_generate(held, 0.001, log_n, k, GRAIN, ("run",)).select("run", "node", "cls", "item", "est", "slots")
    est, _, load = heavy.multipath_heavy(settle(source, "source"), edges, depth, 0.001, log_n, 1 / math.sqrt(k), k, 0.25)
    est, words = settle(est, "est"), int(load.agg(F.avg("words")).first()[0])
    truth = heavy.exact_heavy(local, 0.01).select("item").join(F.broadcast(reached.select("run").distinct()))
    over = lambda told, line: told.join(F.broadcast(n)).where(F.col("est") > line * F.col("n")).select("run", "item")
    counted = heavy.counting_heavy(held, words, ("run",), replay=False)
    sample, size = heavy.sampling_heavy(held, words // 2, ("run",))  # an item and its draw
    sampled = sample.join(size, "run").where("est > 0.01 * n").select("run", "item")
    out = None
    for name, told in (("multipath", over(est, 0.009)), ("multipath_cautious", over(est, (1 - 1 / math.sqrt(k)) * 0.009)), ("counting", over(counted, 0.01)), ("sampling", sampled)):
        row = metrics.fp_fn(told, truth, ("run",)).select(F.lit(name).alias("method"), "run", "reported", "wrong", "missed", "fp", "fn")
        out = row if out is None else out.union(row)
    return settle(out, "rates"), words


@query("exp_table3")
def exp_table3(spark, d):
    """False positives and negatives of three multipath methods for frequent items, averaged over random placements, without loss.

    All methods get messages of the size that the multipath algorithm needs on average: a sample of half as many items with
    their draws, and a count sketch whose items share the words. Multipath reports by its own tolerance, ``cautious`` lowers
    the line by the error of the slots.
    """
    rates, words = table3(spark, d)
    return rates.groupBy("method").agg(F.count("*").alias("placements"), F.lit(words).alias("words"), F.avg("reported").alias("reported"), F.avg("fp").alias("fp"), F.avg("fn").alias("fn"))


def heavy_schemes(spark, d, regional: bool, attempts: int = 1, k: int = 64):
    """``(scheme, p, fp, fn)`` of frequent items in the four schemes, by the hybrid algorithm in the zones that they have after 100 epochs.

    Trees are hybrids without a zone and multipath is one with all nodes. The adaptive schemes keep the zones to which Count
    steered them; the epoch after is judged. ``attempts`` is how often tree nodes send. A line is lowered by the slots' error
    where there is a zone.
    """
    loss, name = (REGIONAL, "count_regional") if regional else (GLOBAL, "count_global")
    net, runs, _, labels = _schemes(spark, d, name, loss)
    local = spread_items(spark, d, networks.grid_size(spark, d)[0])
    last = labels.join(F.broadcast(labels.agg(F.max("block").alias("block"))), "block").select("run", "node", "mode")
    fixed = runs.where("scheme in ('tree', 'multipath')").join(net.rings.where("node <> 0").select("node")).select("run", "node", F.when(F.col("scheme") == "tree", "T").otherwise("M").alias("mode"))
    modes = settle(last.union(fixed), "modes")
    wide = settle(adaptive.link_masks(net, runs, loss, 100, 1), "masks").where("mask = 1").select("run", "src", "dst")
    low = wide if attempts == 1 else settle(adaptive.link_masks(net, runs, loss, 100, 1, attempts), "masks").where("mask = 1").select("run", "src", "dst")
    n = local.agg(F.sum("cnt").cast("double").alias("n"))
    log_n, h = math.log2(max(2, n.first()[0])), net.heights.agg(F.max("height")).first()[0]
    factor = topology.domination_factor(topology.height_profile(net.heights)).first()[0]
    grad = g.grad_total(0.0005, factor, h) if factor > 1 else g.grad_maxlink(0.0005, h)
    est, _ = heavy.hybrid_heavy(local, net, modes, wide, low, 0.0005, 0.0005, grad, log_n, 1 / math.sqrt(k), k, GRAIN)
    line = F.when(F.col("scheme") == "tree", 0.009).otherwise(0.009 * (1 - 1 / math.sqrt(k)))
    told = est.join(F.broadcast(runs), "run").join(F.broadcast(n)).where(F.col("est") > line * F.col("n")).select("scheme", "p", "item")
    truth = heavy.exact_heavy(local, 0.01).select("item").join(F.broadcast(runs.select("scheme", "p")))
    return settle(metrics.fp_fn(told, truth, ("scheme", "p")).select("scheme", "p", "fp", "fn"), "rates")


@query("exp_fn_global")
def exp_fn_global(spark, d):
    """False negatives of frequent items by scheme and loss rate."""
    return heavy_schemes(spark, d, False)


@query("exp_fn_regional")
def exp_fn_regional(spark, d):
    """The same where losses are high in one region only."""
    return heavy_schemes(spark, d, True)


@query("exp_fn_retransmit")
def exp_fn_retransmit(spark, d):
    """The same with tree nodes that send three times."""
    return heavy_schemes(spark, d, False, 3)


@query("metric_link_load")
def metric_link_load(spark, d):
    """Words on the busiest link of the multipath algorithm beside its bound log^2 N / eps / eps_c^2 * log(m log N / (eps delta)), without its constant."""
    net, local, eps, eps_c, delta, k = networks.lab54(spark, d), buckets(spark, d), 0.01, 0.25, 0.05, 16
    log_n = math.log2(max(2, local.agg(F.sum("cnt")).first()[0]))
    source = heavy.mp_generate(local, eps, log_n, k).withColumn("run", F.lit("a")).select("run", "node", "cls", "item", "est", "slots")
    _, _, load = heavy.multipath_heavy(source, net.ring_links.select(F.lit("a").alias("run"), "src", "dst", "level"), net.depth, eps, log_n, eps_c, k)
    bound = log_n**2 / eps / eps_c**2 * math.log2(net.m * log_n / (eps * delta))
    return load.agg(F.max("words").alias("largest"), F.avg("words").alias("average"), F.lit(bound).alias("bound")).withColumn("within", F.col("largest") <= F.col("bound"))


@query("metric_total_bound")
def metric_total_bound(spark, d):
    """Entries sent in all by the tree algorithm under each gradient beside the bound of least total load, (1 + 2 / (sqrt(d) - 1)) m / eps, and the worst case of the gradient on this tree."""
    net, local = networks.lab54(spark, d), buckets(spark, d)
    h, f = net.heights.agg(F.max("height")).first()[0], topology.domination_factor(topology.height_profile(net.heights)).first()[0]
    profile = {r.height: r.n for r in topology.height_profile(net.heights).collect()}  # a row a height
    total, link, out = g.grad_total(0.05, f, h), g.grad_maxlink(0.05, h), None
    for name, grad in (("total", total), ("maxlink", link), ("blend", g.grad_blend(total, link))):
        load = heavy.tree_heavy(local, net.tree, net.heights, grad)[2]
        row = load.agg(F.sum("entries").alias("entries")).select(F.lit(name).alias("gradient"), "entries", F.lit(g.bound_total(profile, grad)).alias("worst"), F.lit(g.lemma_constant(f) * net.m / 0.05).alias("bound"))
        out = row if out is None else out.union(row)
    return out


@query("exp_cost_matrix")
def exp_cost_matrix(spark, d):
    """Messages, words, packets, latency and errors of Count and of frequent items in tree, multipath and the targeted hybrid, at a loss of 0.2.

    Messages are those sent, one a node; words of frequent items are measured without loss, as are those of Count's maps
    after run-length encoding. Errors of frequent items are the false negatives with and without loss.
    """
    answers, net = _shared(spark, d, "count_global", GLOBAL)
    rows = metrics.error_split(answers.where("p = 0.2 and scheme <> 'uniform'")).groupBy("scheme").agg(F.avg(F.abs("communication")).alias("communication_error"), F.avg(F.abs("approximation")).alias("approximation_error"))
    unit = spark.range(1, net.m + 1).select((F.col("id") % 20).alias("g"), *synopsis.fm_count(F.col("id"))).groupBy("g").agg(*synopsis.fm_fuse())
    bits = unit.agg(F.ceil(F.avg(synopsis.rle_bits()) / 32)).first()[0]
    local = spread_items(spark, d, networks.grid_size(spark, d)[0])
    log_n = math.log2(max(2, local.agg(F.sum("cnt")).first()[0]))
    low = heavy.tree_heavy(local, net.tree, net.heights, g.grad_maxlink(0.001, net.heights.agg(F.max("height")).first()[0]))[2].agg(F.avg("words")).first()[0]
    source = heavy.mp_generate(local, 0.001, log_n, 64, GRAIN).withColumn("run", F.lit("a")).select("run", "node", "cls", "item", "est", "slots")
    high = heavy.multipath_heavy(source, net.ring_links.select(F.lit("a").alias("run"), "src", "dst", "level"), net.depth, 0.001, log_n, 0.125, 64, 0.25)[2].agg(F.avg("words")).first()[0]
    zone = zones.zone_shape(net, _schemes(spark, d, "count_global", GLOBAL)[3].where("run = 'targeted 0.2' and block = 9").select("run", "node", "mode")).first()["share"]
    words = spark.createDataFrame([("tree", 1.0, low), ("multipath", float(bits), high), ("targeted", zone * bits + 1 - zone, zone * high + (1 - zone) * low)], "scheme string, count_words double, items_words double")
    rates = exp_fn_global(spark, d)
    lost = rates.where("p = 0.2").select("scheme", F.col("fn").alias("items_lost")).join(rates.where("p = 0").select("scheme", F.col("fn").alias("items_missed"), F.col("fp").alias("items_wrong")), "scheme")
    packets = lambda c: F.ceil(F.col(c) * 4 / 48)
    out = rows.join(F.broadcast(words), "scheme").join(F.broadcast(lost), "scheme")
    return out.select("scheme", F.lit(metrics.message_count(net.m)).alias("messages"), "count_words", "items_words", packets("count_words").alias("count_packets"), packets("items_words").alias("items_packets"), F.lit(metrics.latency_slots(net.depth)).alias("latency"), "communication_error", "approximation_error", "items_lost", "items_missed", "items_wrong")


def _event_blocks(spark, d):
    """Synopses of all events, in blocks of a hundred ids, beside how many events a block has."""
    e = table(spark, d, "events").where("event_id is not null").select(F.expr("event_id div 100").alias("block"), *synopsis.fm_count(F.col("event_id")))
    return e.groupBy("block").agg(F.count("*").alias("truth"), *synopsis.fm_fuse())


@query("abl_combine")
def abl_combine(spark, d):
    """Relative error of a count of about 100 events by the two ways to combine 40 maps: averaged exponents, and averaged estimates."""
    rows = _event_blocks(spark, d).select(*[F.pow(synopsis.fm_estimate(c) / F.col("truth") - 1, F.lit(2)).alias(c) for c in ("mean_exponent", "mean_estimate")])
    return rows.agg(*[F.sqrt(F.avg(c)).alias(c) for c in ("mean_exponent", "mean_estimate")])


@query("abl_target")
def abl_target(spark, d):
    """Contributing share after 50 epochs by the heuristic of the targeted strategy and by who reports."""
    net = networks.grid600(spark, d)
    out = None
    for target, reporters in (("max", "switchable"), ("max", "frontier"), ("half_max", "frontier"), ("top_k", "frontier")):
        runs = spark.createDataFrame([("a", "targeted", 0.2)], "run string, strategy string, p double")
        heard, _ = adaptive.run_adaptive(net, runs, GLOBAL, 60, target=target, reporters=reporters)
        row = settle(heard.where("epoch >= 50").agg((F.count("*") / (10 * net.m)).alias("contributing")).select(F.lit(target).alias("target"), F.lit(reporters).alias("reporters"), "contributing"), "share")
        out = row if out is None else out.union(row)
    return out


@query("abl_maps")
def abl_maps(spark, d):
    """Relative error of a count of about 100 events by how many of the 40 maps are used."""
    tried = _event_blocks(spark, d).withColumn("maps", F.explode(F.array(*[F.lit(x) for x in (5, 10, 20, 40)])))
    return tried.groupBy("maps").agg(F.sqrt(F.avg(F.pow(synopsis.fm_estimate_of(F.col("maps")) / F.col("truth") - 1, F.lit(2)))).alias("rms"))


@query("abl_eta")
def abl_eta(spark, d):
    """Average and largest message of the multipath algorithm, and items it loses, by the slack of the pruning rule."""
    net, local = networks.lab54(spark, d), buckets(spark, d)
    log_n = math.log2(max(2, local.agg(F.sum("cnt")).first()[0]))
    source = settle(heavy.mp_generate(local, 0.02, log_n, 64, GRAIN).withColumn("run", F.lit("a")).select("run", "node", "cls", "item", "est", "slots"), "source")
    truth, n, out = heavy.exact_heavy(local, 0.03), local.agg(F.sum("cnt").cast("double").alias("n")), None
    for eps_c in (0.01, 0.125, 0.5, 0.8):
        est, _, load = heavy.multipath_heavy(source, net.ring_links.select(F.lit("a").alias("run"), "src", "dst", "level"), net.depth, 0.02, log_n, eps_c, 64, 0.25)
        rates = metrics.fp_fn(heavy.report_frequent(est.select("item", "est"), n, 0.03, 0.02), truth).select("fp", "fn")
        row = settle(load.agg(F.lit(heavy.eta_for(eps_c)).alias("eta"), F.avg("words").alias("average"), F.max("words").alias("largest")).join(F.broadcast(rates)), "row")
        out = row if out is None else out.union(row)
    return out


@query("abl_gradient")
def abl_gradient(spark, d):
    """Loads under the three gradients by tolerance."""
    net, local, out = networks.lab54(spark, d), buckets(spark, d), None
    for eps in (0.1, 0.05, 0.02, 0.01):
        row = _loads(spark, local, net, eps).where("method <> 'quantile'")
        out = row if out is None else out.union(row)
    return out


@query("abl_period")
def abl_period(spark, d):
    """Contributing share over 60 epochs by how often the uniform strategy adapts, with and without the damper."""
    net, out = networks.grid600(spark, d), None
    for period, damper in ((5, False), (10, False), (10, True), (20, False)):
        runs = spark.createDataFrame([("a", "uniform", 0.1)], "run string, strategy string, p double")
        heard, _ = adaptive.run_adaptive(net, runs, GLOBAL, 60, period, damper=damper)
        row = settle(heard.agg((F.count("*") / (60 * net.m)).alias("contributing")).select(F.lit(period).alias("period"), F.lit(damper).alias("damper"), "contributing"), "share")
        out = row if out is None else out.union(row)
    return out


@query("abl_split")
def abl_split(spark, d):
    """Frequent items that the hybrid finds by how the tolerance is split between tree and zone, without loss."""
    net, local, out = networks.lab54(spark, d), buckets(spark, d), None
    log_n = math.log2(max(2, local.agg(F.sum("cnt")).first()[0]))
    m = net.rings.where("node <> 0").select(F.lit("a").alias("run"), "node", F.when(F.col("level") <= 1, "M").otherwise("T").alias("mode"))
    heard, n, truth = net.ring_links.select(F.lit("a").alias("run"), "src", "dst"), local.agg(F.sum("cnt").cast("double").alias("n")), heavy.exact_heavy(local, 0.02)
    h = net.heights.agg(F.max("height")).first()[0]
    for share in (0.25, 0.5, 0.75):
        est, _ = heavy.hybrid_heavy(local, net, m, heard, heard, 0.01 * share, 0.01 * (1 - share), g.grad_maxlink(0.01 * share, h), log_n, 0.125, 64, GRAIN)
        row = settle(metrics.fp_fn(heavy.report_frequent(est.select("item", "est"), n, 0.02, 0.01), truth).select(F.lit(share).alias("tree_share"), "fp", "fn"), "row")
        out = row if out is None else out.union(row)
    return out
