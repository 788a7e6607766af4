"""Every registered query beside its SQL, at the smallest size."""
import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry
from geotwin import catalog

SF = "/root/testdata/sf0.001"
SQL = catalog.oracle_sql()
#: Experiments run each method many times; they are checked at sf0.01 by the driver and left out here but for two.
LEFT_OUT = [n for n in SQL if n.startswith("w_") and n not in ("w_dist_eps_sp", "w_two_networks")]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        con.sql(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return con


def norm(v):
    return f"{v + 0.0:.9g}" if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", [n for n in SQL if n not in LEFT_OUT])
def test_equals_sql(spark, duck, name):
    df = entry.queries()[name](spark, SF)
    want = duck.sql(SQL[name])
    cols = sorted(want.columns)
    assert sorted(df.columns) == cols
    got = sorted(tuple(map(norm, r)) for r in df.select(*cols).collect())
    assert got == sorted(tuple(map(norm, r)) for r in want.select(",".join(f'"{c}"' for c in cols)).fetchall())


def test_entry(spark):
    assert entry.entry(spark).count() == 32


def test_queries_without_sql_run(spark):
    for name in ("descent_profile", "shipping_saving", "tree_statistics", "quad_cells", "bound_tightness", "agg_kll", "mbr_as_json", "stream_ring"):
        assert catalog.queries()[name](spark, SF).count() > 0, name
