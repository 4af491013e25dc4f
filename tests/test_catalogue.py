import glob
import os

import duckdb
import pytest

from meshagg.catalogue import QUERIES, SQL

SF = "/root/testdata/sf0.001"
FAST = [n for n in SQL if n.startswith(("rel_", "fn_", "draw_", "grad_", "smp_", "quant_exact", "heavy_exact", "heavy_types", "heavy_parts", "agg_sample_", "topo_", "mode_initial", "mode_switchable", "agg_sum_", "agg_count_", "str_", "src_"))]


def plain(v):
    if isinstance(v, float):
        return round(v, 6)
    return float(v) if type(v).__name__ == "Decimal" else tuple(map(plain, v)) if isinstance(v, (list, tuple)) else v


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for f in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return con


@pytest.mark.parametrize("name", FAST)
def test_rows_equal_those_of_sql(spark, duck, name):
    got = QUERIES[name](spark, SF)
    want = duck.execute(SQL[name])
    columns = [c[0] for c in want.description]
    assert sorted(columns) == sorted(got.columns)
    rows = [tuple(plain(r[c]) for c in columns) for r in got.collect()]
    assert sorted(map(repr, rows)) == sorted(repr(tuple(map(plain, r))) for r in want.fetchall())


def test_every_sql_has_its_query():
    assert set(SQL) <= set(QUERIES)
