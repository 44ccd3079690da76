"""Every query with SQL gives the rows that DuckDB gives, on the smallest tables; and what plans must hold."""

import math
import os

import duckdb
import pytest

from profilespark import experiments, queries
from profilespark.operators import relational
from profilespark.plans import inspect
from profilespark.streaming import queries as streams

SF = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")
ALL = queries.QUERIES | relational.QUERIES | streams.QUERIES | experiments.QUERIES
SQL = queries.SQL | relational.SQL | streams.SQL | experiments.SQL
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="tables are missing")


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for f in os.listdir(SF):
        c.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    return c


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 5) + 0.0
    return round(float(v), 5) if type(v).__name__ == "Decimal" else v


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_sql(spark, con, name):
    df = ALL[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(repr([plain(r[c]) for c in cols]) for r in df.collect())
    want = con.sql(SQL[name])
    assert sorted(want.columns) == cols
    assert got == sorted(repr([plain(dict(zip(want.columns, r))[c]) for c in cols]) for r in want.fetchall())


def test_filters_and_columns_reach_the_scan(spark):
    plan = relational.flt_range(spark, SF)
    assert any("GreaterThanOrEqual(value,40.0)" in f for f in inspect.pushed_filters(plan))
    assert set(inspect.read_columns(plan)) == {"event_id", "value"}
    assert set(inspect.read_columns(relational.flt_in(spark, SF))) == {"event_id", "event_type"}


def test_no_cartesian_products(spark):
    for name in ("self_profile_grid", "cross_profile_grid", "motifs_predict_hourly", "catalogue_passages", "join_range", "join_theta"):
        assert not inspect.cartesian(ALL[name](spark, SF)), name


def test_prediction_shuffles_only_for_tiles(spark):
    from profilespark.operators import motifs
    from profilespark.sources import series

    model = spark.createDataFrame([(0, "s", 0, [1.0, 2.0, 3.0], 1.0)], "rank int, series_id string, start long, w array<double>, score double")
    assert inspect.exchanges(motifs.predict_motifs(series.ticks(spark, SF), model, 3)) == 1


def test_asof_takes_errors_of_the_same_time(spark, tmp_path):
    """Events at one time, as in a table repeated with shifted keys, before and after the error in the order of ids; and events without a time."""
    at = lambda h, m: f"TIMESTAMP '2024-01-01 {h:02d}:{m:02d}:00'"
    events = [(1, at(0, 5), "view"), (2, at(0, 5), "error"), (3, at(0, 5), "view"), (4, at(0, 1), "error"), (5, at(3, 0), "view"), (6, at(3, 0), "error"), (7, at(5, 9), "view"), (8, at(0, 0), "view"), (9, "NULL::TIMESTAMP", "error"), (10, "NULL::TIMESTAMP", "view")]
    c = duckdb.connect()
    c.sql("CREATE TABLE events AS SELECT * FROM (VALUES " + ", ".join(f"({i}::BIGINT, {t}, '{k}')" for i, t, k in events) + ") v(event_id, ts, event_type)")
    c.sql(f"COPY events TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    want = dict(c.sql(SQL["join_asof"]).fetchall())
    assert dict(map(tuple, relational.join_asof(spark, str(tmp_path)).collect())) == want
    assert want[1] == want[3] == 2 and want[7] == 6 and want[10] is None


@pytest.mark.parametrize("name", ["capacity_plan", "flop_budget", "motifs_empty_model", "real_time_horizon"])
def test_reads_events(spark, name):
    assert any(f.endswith("/events.parquet") for f in ALL[name](spark, SF).inputFiles())


def test_filled_places_are_not_broadcast(spark):
    from profilespark.sources import series

    for df in (series.stations(spark, SF).filter("value >= 60"), queries.coincidence_regions(spark, SF)):
        df.collect()
        plan = df._jdf.queryExecution().executedPlan().toString()
        for part in plan.split("BroadcastExchange")[1:]:
            depth = part.split("\n")[1].index("+-")
            below = [x for x in part.split("\n")[1:]]
            end = next((i for i, x in enumerate(below[1:], 1) if x.find("+-") != -1 and x.find("+-") < depth), len(below))
            assert "explode(sequence" not in "\n".join(below[:end])
