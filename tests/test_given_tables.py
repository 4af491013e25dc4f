import hashlib
import math

import pytest

from meshagg import networks
from meshagg.catalogue import QUERIES
from meshagg.functions import gradients as g

#: Queries that once made their rows up.
MOVED = [
    "abl_combine",
    "abl_maps",
    "grad_total",
    "grad_maxlink",
    "grad_blend",
    "grad_bounds",
    "grad_observations",
    "src_sensors",
    "metric_latency",
    "metric_messages",
    "topo_domination",
]


@pytest.mark.parametrize("name", MOVED)
def test_reads_a_given_table(spark, tmp_path, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        QUERIES[name](spark, str(tmp_path)).collect()


@pytest.fixture
def events(spark, tmp_path):
    """Two blocks of events and a shorter one, six hours in all."""
    rows = spark.range(250).selectExpr("id AS event_id", "timestamp'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, 0, 0, id * 100) AS ts", "id % 7 AS user_id", "id / 4 AS value")
    rows.write.parquet(str(tmp_path / "events.parquet"))
    return str(tmp_path)


def replayed(maps, combine):
    """Error of the estimate of each block of 100 events from 250, in plain Python."""
    errors = []
    for lo, hi in ((0, 100), (100, 200), (200, 250)):
        bits = [0] * 40
        for event in range(lo, hi):
            for m in range(40):
                x = int(hashlib.md5(f"fm|{m // 4}|{event}".encode()).hexdigest()[8 * (m % 4) :][:8], 16)
                bits[m] |= 1 << (32 - x.bit_length() if x else 31)
        runs = [next(i for i in range(33) if not b >> i & 1) for b in bits[:maps]]
        est = 2 ** (sum(runs) / maps) if combine == "mean_exponent" else sum(2**r for r in runs) / maps
        errors.append(est / 0.77351 / (hi - lo) - 1)
    return math.sqrt(sum(e * e for e in errors) / 3)


def test_combined_maps_of_event_blocks(spark, events):
    got = QUERIES["abl_combine"](spark, events).first()
    assert tuple(got) == pytest.approx((replayed(40, "mean_exponent"), replayed(40, "mean_estimate")))


def test_fewer_maps_of_event_blocks(spark, events):
    got = {r.maps: r.rms for r in QUERIES["abl_maps"](spark, events).collect()}
    assert got == pytest.approx({m: replayed(m, "mean_exponent") for m in (5, 10, 20, 40)})


@pytest.fixture
def trade(spark, tmp_path):
    """Two regions, one without nations; a nation without customers, a customer without orders, an order without lines, and rows whose key above is not there."""
    tables = {
        "region": ("r_regionkey int", [(0,), (1,)]),
        "nation": ("n_nationkey int, n_regionkey int", [(0, 0), (1, 0), (2, 9)]),
        "customer": ("c_custkey long, c_nationkey int", [(0, 0), (1, 0), (2, 2), (3, None)]),
        "orders": ("o_orderkey long, o_custkey long", [(0, 0), (1, 0), (2, 2), (3, 8)]),
        "lineitem": ("l_orderkey long", [(0,)] * 12 + [(2,), (3,), (7,), (None,)]),
    }
    for name, (kind, rows) in tables.items():
        spark.createDataFrame(rows, kind).write.parquet(str(tmp_path / f"{name}.parquet"))
    return str(tmp_path)


#: 12 lines and a region, a nation, a customer and an order without anything below; then one of each height.
PROFILE = {1: 16, 2: 1, 3: 1, 4: 1, 5: 1, 6: 1}


def test_profile_of_the_tree_in_the_tables(spark, trade):
    rows = networks.trade_profile(spark, trade).collect()
    assert {r.height: r.n for r in rows} == PROFILE
    assert {r.height: r.share for r in rows} == pytest.approx({h: sum(PROFILE[i] for i in range(1, h + 1)) / 21 for h in PROFILE})


def factor():
    return max(k / 20 for k in range(21, 1201) if all(sum(PROFILE[i] for i in range(1, h + 1)) / 21 >= 1 - (k / 20) ** -h for h in PROFILE))


@pytest.mark.parametrize("name", [n for n in ("grad_total", "grad_maxlink", "grad_blend") if n in MOVED])
def test_gradients_of_the_tree_in_the_tables(spark, trade, name):
    total, link = g.grad_total(0.05, factor(), 6), g.grad_maxlink(0.05, 6)
    want = {"grad_total": total, "grad_maxlink": link, "grad_blend": g.grad_blend(total, link)}[name]
    assert {r.height: r.eps for r in QUERIES[name](spark, trade).collect()} == pytest.approx(dict(enumerate(want, 1)), abs=1e-9)


def test_bounds_are_those_of_the_tree_in_the_tables(spark, trade, monkeypatch):
    seen = []
    monkeypatch.setattr(g, "bound_total", lambda profile, gradient, f=g.bound_total: seen.append(profile) or f(profile, gradient))
    assert {tuple(r) for r in QUERIES["grad_bounds"](spark, trade).collect()} == {("lemma", True), ("blend_total", True), ("blend_link", True)}
    assert seen == [PROFILE] * 3


def test_observations_are_those_of_the_tree_in_the_tables(spark, trade, monkeypatch):
    seen = []
    monkeypatch.setattr(g, "bound_total", lambda profile, gradient, f=g.bound_total: seen.append(profile) or f(profile, gradient))
    assert {tuple(r) for r in QUERIES["grad_observations"](spark, trade).collect()} == {("scaling", True), ("late_raise", True)}
    assert seen and all(p == PROFILE for p in seen)


def test_readings_of_all_events(spark, events):
    got = sorted(map(tuple, QUERIES["src_sensors"](spark, events).collect()))
    assert got == sorted((i % 54 + 1, 19723 * 4 + i // 216 - 78888, i / 4) for i in range(250))


def test_latency_of_the_tree_in_the_tables(spark, trade):
    assert tuple(QUERIES["metric_latency"](spark, trade).first()) == (5, 15)


def test_messages_of_the_tree_in_the_tables(spark, trade):
    assert tuple(QUERIES["metric_messages"](spark, trade).first()) == (20, 60)


def test_domination_of_the_tree_in_the_tables(spark, trade):
    assert QUERIES["topo_domination"](spark, trade).first().factor == pytest.approx(factor())
