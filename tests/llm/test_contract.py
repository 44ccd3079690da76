"""Registered queries against their SQL, on the smallest tables."""

import os

import duckdb
import pytest

from profilespark.llm import registry

SF = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="tables are missing")


def plain(v):
    return round(v, 5) + 0.0 if isinstance(v, float) else v


def test_ten_queries():
    assert [n.split("_")[0] for n in registry.QUERIES] == [f"op{k}" for k in range(1, 11)]


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_query_equals_sql(spark, name):
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    df = registry.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    want = con.sql(registry.ORACLES[name])
    assert sorted(want.columns) == cols
    got = sorted(repr([plain(r[c]) for c in cols]) for r in df.collect())
    assert got == sorted(repr([plain(dict(zip(want.columns, r))[c]) for c in cols]) for r in want.fetchall())


def test_native_operators_run_no_python(spark):
    for name in ("op4_line_dedup", "op6_url_filter", "op8_exact_dedup"):
        plan = registry.QUERIES[name](spark, SF)._jdf.queryExecution().toString()
        assert not any(w in plan for w in ("MapInArrow", "MapInPandas", "ArrowEvalPython", "BatchEvalPython")), name
