from pyspark.sql import functions as F

from meshagg import networks
from meshagg.functions import synopsis
from meshagg.functions.draws import draw
from meshagg.networks import Net
from meshagg.operators import deploy, heavy, topology
from meshagg.operators import modes as zones
from meshagg.plans import adaptive, sweep
from meshagg.queries import experiments
from meshagg.store import folder, settle


SF = "/root/testdata/sf0.001"


def small(spark, m=40, side=6.0, radius=2.0):
    nodes = settle(deploy.place_nodes(spark.range(1, m + 1).select(F.col("id").alias("node")), side, side), "n")
    links = settle(deploy.radio_links(nodes, radius), "l")
    rings = topology.build_rings(links)
    ring = settle(topology.ring_links(links.select("src", "dst"), rings), "r")
    tree = settle(topology.build_tree(links, rings), "t")
    up = settle(topology.ancestors(tree), "u")
    depth, reached = rings.agg(F.max("level"), F.count("*") - 1).first()
    return Net(nodes, links, rings, ring, tree, up, settle(topology.node_heights(up), "h"), reached, depth, radius)


def python_levels(links):
    near, level, front = {}, {0: 0}, [0]
    for a, b in links:
        near.setdefault(a, set()).add(b)
    while front:
        front = [b for a in front for b in near.get(a, ()) if b not in level and not level.update({b: level[a] + 1})]
    return level


def test_rings_trees_and_heights(spark):
    net = small(spark)
    links = {(r.src, r.dst) for r in net.links.collect()}
    at = {r.node: (r.x, r.y) for r in net.nodes.collect()}
    assert links == {(a, b) for a in at for b in at if a != b and (at[a][0] - at[b][0]) ** 2 + (at[a][1] - at[b][1]) ** 2 <= 4.0}
    level = python_levels(links)
    assert {r.node: r.level for r in net.rings.collect()} == level
    parent = {r.node: r.parent for r in net.tree.collect()}
    assert set(parent) == set(level) - {0}
    assert all(level[p] == level[n] - 1 and (n, p) in links for n, p in parent.items())
    size, height = dict.fromkeys(level, 1), dict.fromkeys(level, 1)
    for n in sorted(parent, key=lambda n: -level[n]):
        size[parent[n]] += size[n]
        height[parent[n]] = max(height[parent[n]], height[n] + 1)
    assert {r.node: (r.height, r["size"]) for r in net.heights.collect()} == {n: (height[n], size[n]) for n in level}


def test_standard_and_improved_trees_span(spark):
    net = small(spark)
    for tree in (topology.build_tree(net.links, net.rings, "standard"), topology.improve_tree(net.tree, net.rings, net.links, rounds=2)):
        parent = {r.node: r.parent for r in tree.collect()}
        assert len(parent) == net.m
        for n in parent:
            seen = set()
            while n:
                assert n not in seen
                seen.add(n)
                n = parent[n]


def test_schemes_at_no_loss_and_total_loss(spark):
    net = small(spark)
    runs = spark.createDataFrame([("none", 0.0), ("all", 1.0)], "run string, p double")
    masks = settle(adaptive.link_masks(net, runs, lambda e: F.col("p"), 0, 5), "m")
    for level in (0, 1, net.depth):
        modes = zones.initial_modes(net, level, runs.select("run"))
        got = {(r.run): r.n for r in sweep.by_epoch(adaptive.hybrid_block(net, modes, masks, 0, 5), 0, 5).groupBy("run").agg(F.count("*").alias("n")).collect()}
        assert got == {"none": 5 * net.m}
        assert zones.edge_violations(net, modes).count() == zones.path_violations(net, modes).count() == 0


def test_hybrid_matches_a_replay_and_grows_monotonically(spark):
    net = small(spark)
    runs = spark.createDataFrame([("a", 0.3)], "run string, p double")
    masks = settle(adaptive.link_masks(net, runs, lambda e: F.col("p"), 0, 4), "m")
    ok = {(r.src, r.dst): r.mask for r in masks.collect()}
    parent = {r.node: r.parent for r in net.tree.collect()}
    level = {r.node: r.level for r in net.rings.collect()}
    last = None
    for zone in range(net.depth + 1):
        modes = zones.initial_modes(net, zone, runs.select("run"))
        got = {(r.epoch, r.node) for r in sweep.by_epoch(adaptive.hybrid_block(net, modes, masks, 0, 4), 0, 4).collect()}
        want = set()
        for e in range(4):
            alive = {0}
            for n in sorted(level, key=level.get):
                to = [] if n == 0 else [parent[n]] if level[n] > zone else [d for s, d in ok if s == n and (d == 0 or level[d] <= zone)]
                if any(d in alive and ok[n, d] >> e & 1 for d in to):
                    alive.add(n)
            want |= {(e, n) for n in alive - {0}}
        assert got == want
        assert last is None or last <= got  # with the same draws a larger zone never loses a contributor
        last = got


def test_switching_keeps_the_zone_correct(spark):
    net = small(spark)
    runs = spark.createDataFrame([("a",)], "run string")
    grow, shrink = (spark.createDataFrame([("a", x)], "run string, action string") for x in ("grow", "shrink"))
    masks = settle(adaptive.link_masks(net, runs, lambda e: F.lit(0.3), 0, 10), "m")
    modes = settle(zones.initial_modes(net, 1, runs), "z")
    lost = zones.missing_counts(net, modes, masks, 10)
    steps = [zones.adapt_uniform(net, modes, grow), zones.adapt_uniform(net, modes, shrink), zones.adapt_targeted(net, modes, grow, lost, "max"), zones.adapt_targeted(net, modes, grow, lost, "half_max"), zones.adapt_targeted(net, modes, shrink, lost)]
    for after in steps:
        after = settle(after, "z")
        assert zones.edge_violations(net, after).count() == zones.path_violations(net, after).count() == 0
        assert after.count() == net.m
    assert steps[0].where("mode = 'M'").count() == net.rings.where("level between 1 and 2").count()


def test_profile_of_the_worked_example(spark):
    p = spark.createDataFrame([(1, 37), (2, 10), (3, 6), (4, 1)], "height int, n long").withColumn("share", F.expr("sum(n) over (order by height) / 54"))
    assert [topology.domination_factor(p, form=f).first()[0] for f in ("series", "finite", "integer")] == [2.75, 2.55, 2.0]
    for d in (2, 3):
        q = spark.createDataFrame([(i, d ** (4 - i)) for i in range(1, 5)], "height int, n long").withColumn("share", F.expr("sum(n) over (order by height) / sum(n) over ()"))
        assert topology.domination_factor(q, form="finite").first()[0] == d


def test_synopses(spark):
    rows = spark.range(200).select(F.col("id").alias("k")).withColumn("n", F.explode(F.sequence(F.lit(1), F.lit(100))))
    bits = rows.select("k", *synopsis.fm_count(F.col("k"), F.col("n"))).groupBy("k").agg(*synopsis.fm_fuse())
    rms = bits.select(F.sqrt(F.avg(F.pow(synopsis.fm_estimate() / 100 - 1, F.lit(2)))), F.sqrt(F.avg(F.pow(synopsis.fm_estimate("mean_estimate") / 100 - 1, F.lit(2)))).alias("b")).first()
    assert rms[0] < 0.18 < rms[1]
    sums = spark.range(100).select(F.col("id").alias("k"), *synopsis.fm_sum(F.lit(1000), F.col("id"))).select(F.avg(synopsis.fm_estimate())).first()[0]
    assert abs(sums / 1000 - 1) < 0.1
    k = synopsis.slots_for(0.1)
    parts = spark.range(60).select((F.col("id") % 20).alias("g"), *synopsis.weighted_min(F.lit(10.0), k, F.col("id")))
    est = parts.union(parts).groupBy("g").agg(*[F.min(f"w{i}").alias(f"w{i}") for i in range(k)]).select(F.avg(synopsis.weighted_min_estimate(k))).first()[0]
    assert abs(est / 30 - 1) < 0.1


def test_summary_step_by_hand(spark):
    local = spark.createDataFrame([(1, "a", 6), (1, "b", 3), (1, "c", 1), (2, "a", 2), (2, "d", 8), (0, "b", 5)], "node long, item string, cnt long")
    tree = spark.createDataFrame([(1, 0), (2, 0)], "node long, parent long")
    heights = spark.createDataFrame([(0, 2), (1, 1), (2, 1)], "node long, height int")
    est, n, load = heavy.tree_heavy(local, tree, heights, [0.1, 0.2])
    assert {r.item: round(r.est, 6) for r in est.collect()} == {"a": 3, "b": 4, "d": 4}
    assert n.first()[0] == 25 and {r.node: r.entries for r in load.collect()} == {1: 2, 2: 2}
    assert heavy.check_deficient(est, local, 0.2).where("not within").count() == 0


def test_class_boundary():
    import pandas as pd

    def fuse(a, b):
        rows = pd.DataFrame([(2, None, a, [], 1), (2, None, b, [], 2)], columns=["cls", "item", "est", "slots", "origin"])
        return list(heavy.fuse_node(rows, 0.1, 10, 1.0, 0)["cls"])

    assert fuse(4.0, 4.0) == [2] and fuse(4.0, 5.0) == [3]


def test_draws_ignore_partitioning(spark):
    a, b = (spark.range(0, 50, 1, k).select("id", draw("z", F.col("id")).alias("u")).collect() for k in (1, 7))
    assert sorted(a) == sorted(b) and all(0 <= r.u < 1 for r in a)


def test_every_supplier_is_a_node(spark, tmp_path):
    spark.range(650).select(F.col("id").alias("s_suppkey")).write.parquet(str(tmp_path / "supplier.parquet"))
    nodes = networks.supply(spark, str(tmp_path)).nodes
    assert sorted(r.node for r in nodes.collect()) == list(range(651))


def test_workloads_are_whole(monkeypatch):
    assert experiments.RATES == (0.0, 0.05, 0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.8)
    monkeypatch.setattr(experiments, "_sweep", lambda spark, cases: cases)
    assert [c[1] for c in experiments.exp_domination_density(None, "")][::4] == [100, 1600]
    assert [c[2] for c in experiments.exp_domination_width(None, "")][::4] == [5.0, 100.0]


def test_partials_convert_once_at_the_border(spark):
    net = small(spark)
    runs = spark.createDataFrame([("a",)], "run string")
    modes = settle(zones.initial_modes(net, 1, runs), "z")
    parent, mode = {r.node: r.parent for r in net.tree.collect()}, {r.node: r.mode for r in modes.collect()}
    want = {}
    for n in parent:
        if mode[n] == "T":
            at = n
            while parent[at] and mode[parent[at]] == "T":
                at = parent[at]
            if parent[at]:
                want[n] = at
    assert {r.node: r.border for r in sweep.border_nodes(net, modes).collect()} == want
    masks = settle(adaptive.link_masks(net, runs, lambda e: F.lit(0.0), 0, 3), "m")
    heard = sweep.by_epoch(adaptive.hybrid_block(net, modes, masks, 0, 3), 0, 3, ("run", "sketched", "border"))
    vals = heard.select("epoch", "node", (F.col("node") * 10).alias("value"))
    own = synopsis.sum_synopses(vals, "value", ("epoch", "node"), "sv", F.col("epoch"), F.col("node"))
    got = sweep.gather(heard, vals, own).collect()
    total = sum(10 * n for n in parent)
    assert all(r.held == total and r.contributing == net.m and r.exact == sum(10 * n for n in parent if mode[n] == "T" and n not in want) for r in got)
    assert all(abs(r.answer / total - 1) < 0.5 for r in got)


def test_sum_synopses_do_not_saturate(spark):
    big = spark.range(20).select(F.col("id").alias("k"), F.lit(10**9).alias("v"))
    rows = synopsis.sum_synopses(big, "v", ("k",), F.col("k"))
    assert abs(rows.select(F.avg(synopsis.fm_estimate())).first()[0] / 1e9 - 1) < 0.15
    assert sorted(map(tuple, rows.collect())) == sorted(map(tuple, big.select("k", *synopsis.fm_sum(F.col("v"), F.col("k"))).collect()))


def test_adaptive_errors_come_down_to_the_better_baseline(spark):
    """Settled, on a small network: exact without loss, and near the better one of tree and multipath with loss."""
    net = small(spark)
    runs, heard, _ = experiments.four_schemes(spark, net, (0.0, 0.3), lambda e: F.col("p"), 100)
    errors = {(r.scheme, r.p): r for r in experiments._errors(spark, experiments.count_answers(spark, net, runs, heard), net.m).collect()}
    assert errors["uniform", 0.0].rms == errors["targeted", 0.0].rms == errors["tree", 0.0].rms == 0 < errors["multipath", 0.0].rms
    assert errors["uniform", 0.3].rms <= errors["uniform", 0.3].best_of_two + 0.1 and errors["uniform", 0.3].rms < 0.6 * errors["tree", 0.3].rms
    assert errors["targeted", 0.3].rms < errors["tree", 0.3].rms


def test_multipath_finds_every_frequent_item_where_baselines_of_its_size_do_not(spark):
    rates, words = experiments.table3(spark, "/root/testdata/sf0.01", 3)
    got = {r.method: r for r in rates.groupBy("method").agg(F.avg("fp").alias("fp"), F.avg("fn").alias("fn")).collect()}
    assert 500 < words < 2000 and got["multipath"].fn == got["multipath_cautious"].fn == 0 and got["multipath"].fp < 0.05
    assert got["counting"].fn > 0 and got["sampling"].fn > 0 and got["sampling"].fp > 0.5 * got["multipath"].fp


def test_hybrid_frequent_items_keep_what_the_tree_loses(spark):
    net = small(spark)
    runs = spark.createDataFrame([(f"{s} {p}", s, p) for s in ("tree", "multipath") for p in (0.0, 0.3)], "run string, scheme string, p double")
    items = settle(spark.range(4000).select((F.col("id") % net.m + 1).alias("node"), F.least(F.col("id") % 97, F.lit(20)).alias("item")), "i")
    local = heavy.local_items(items.join(net.rings.where("node <> 0").select("node"), "node"))
    modes = runs.join(net.rings.where("node <> 0").select("node")).select("run", "node", F.when(F.col("scheme") == "tree", "T").otherwise("M").alias("mode"))
    sent = settle(adaptive.link_masks(net, runs, lambda e: F.col("p"), 0, 1), "m").where("mask = 1").select("run", "src", "dst")
    est, n = heavy.hybrid_heavy(local, net, modes, sent, sent, 0.0005, 0.0005, [0.0005] * 20, 12.0, 0.125, 64, 0.1)
    got = {(r.run, r.item): r.est for r in est.collect()}
    truth = {r.item: r.n for r in local.groupBy("item").agg(F.sum("cnt").alias("n")).collect()}
    assert all(0 <= truth[i] - got.get(("tree 0.0", i), 0) <= 0.0005 * sum(truth.values()) + 1e-6 for i in truth)
    assert abs(got["multipath 0.0", 20] / truth[20] - 1) < 0.4
    assert got.get(("tree 0.3", 20), 0) < got["multipath 0.3", 20]


def test_walks_in_one_task_equal_those_by_joins(spark, monkeypatch):
    net = small(spark)
    placed = settle(net.links.withColumn("run", F.explode(F.array(F.lit("a"), F.lit("b")))).where("run = 'a' or src % 3 > 0 and dst % 3 > 0 or src = 0 or dst = 0"), "l")
    both = []
    for most in (topology.SMALL, 0):
        monkeypatch.setattr(topology, "SMALL", most)
        both.append([sorted(map(tuple, x.collect())) for x in (topology.build_rings(net.links), topology.build_rings(placed, ("run",)).select("run", "node", "level"), topology.ancestors(net.tree).select("node", "anc", "dist"))])
    assert both[0] == both[1]


def test_the_stream_controller_writes_a_version_of_the_modes_for_each_block(spark):
    from meshagg.streaming import streams

    net, place = networks.lab54(spark, SF), f"{folder(spark)}/controlled"
    told, modes = streams.controller(spark, streams.event_stream(spark, SF), net, 0.3, place=place)
    told, rows = {r.block: r for r in told.collect()}, modes.collect()
    zone = {}
    for r in rows:
        zone.setdefault(r.block, {})[r.node] = r.mode
    assert len(told) >= 10 and all(len(z) == net.m for z in zone.values())
    size = {b: sum(k == "M" for k in z.values()) for b, z in zone.items()}
    for b, r in told.items():
        assert r.action == ("grow" if r.pct < 0.9 else "shrink" if r.pct > 0.95 else "hold")
        assert {"grow": size[b + 1] >= size[b], "shrink": size[b + 1] <= size[b], "hold": zone[b + 1] == zone[b]}[r.action]
    first = min(told)
    assert size[first + 3] > size[first] and told[first].pct < told[max(told)].pct
    # a stream restarted on the same place has nothing left to do and keeps every version
    again, kept = streams.controller(spark, streams.event_stream(spark, SF), net, 0.3, place=place)
    assert again.count() == len(told) and kept.count() == len(rows)


def test_targeted_steps_on_the_extremes_that_reach_the_root(spark):
    net = networks.grid600(spark, SF)
    runs = spark.createDataFrame([("a", "targeted")], "run string, strategy string")
    modes = zones.initial_modes(net, 1, runs.select("run"))
    masks = settle(adaptive.link_masks(net, runs.select("run"), lambda e: F.lit(0.2), 0, 10), "masks")
    lost = settle(zones.missing_counts(net, modes, masks, 10), "lost")
    told = {r.epoch: (r.most, r.least) for r in zones.missing_extremes(net, modes, masks, lost, 0, 10).collect()}
    counts = [r.missing for r in lost.collect()]
    assert all(min(counts) <= least <= most <= max(counts) for most, least in told.values())
    whole = zones.missing_extremes(net, modes, settle(adaptive.link_masks(net, runs.select("run"), lambda e: F.lit(0.0), 0, 10), "masks"), lost, 0, 10)
    assert {(r.most, r.least) for r in whole.collect()} == {(max(counts), min(counts))}
    _, labels = adaptive.run_adaptive(net, runs, lambda e: F.lit(0.2), 40, carried=True)
    size = {r.block: r.n for r in labels.where("mode = 'M'").groupBy("block").agg(F.count("*").alias("n")).collect()}
    assert size[3] > size[0]


def test_average_loads_of_the_gradients_are_those_surveyed(spark):
    local, net = experiments.buckets(spark, "/root/testdata/sf0.01"), networks.lab54(spark, "/root/testdata/sf0.01")
    got = {r.method: (round(r.average, 1), r.largest) for r in experiments._loads(spark, local, net, 0.05).where("method <> 'quantile'").collect()}
    assert got == {"total": (30.4, 41), "blend": (36.1, 49), "maxlink": (42.7, 59)}
