"""Registered queries against DuckDB on the smallest tables."""

import math
import os

import duckdb
import pytest

from fragmentgraph import catalog

DIR = "/root/testdata/sf0.001"
SLOW = ("bc_", "vg_", "vm_", "df_", "recompute_", "stream_", "als_", "invariance", "vertexcut", "sssp_road", "sssp_multi", "audit_fixpoint", "sim_batch", "measure_speedup", "measure_scaleup")
NAMES = [n for n in catalog.oracle_sql() if not n.startswith(SLOW)]
pytestmark = pytest.mark.skipif(not os.path.isdir(DIR), reason="no tables")


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for f in os.listdir(DIR):
        c.sql(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{DIR}/{f}'")
    return c


def plain(x):
    if x is None or str(x) in ("NaT", "<NA>", "None") or (isinstance(x, float) and math.isnan(x)):
        return None
    x = x.item() if hasattr(x, "item") else x
    return round(float(x), 6) if isinstance(x, int | float) and not isinstance(x, bool) else str(x)


def rows(df):
    return sorted((tuple(map(plain, r)) for r in df[sorted(df.columns)].itertuples(index=False)), key=repr)


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, duck, name):
    got, want = catalog.queries()[name](spark, DIR).toPandas(), duck.sql(catalog.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).select("cid").distinct().count() == 24


def test_pattern_edges_read_the_given_tables(spark, duck):
    df = catalog.queries()["udtf_pattern_edges"](spark, DIR)
    assert {f.rpartition("/")[2] for f in df.inputFiles()} == {"customer.parquet", "supplier.parquet"}
    assert rows(df.toPandas()) == rows(duck.sql(catalog.oracle_sql()["udtf_pattern_edges"]).df())
