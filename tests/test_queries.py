"""Every query outside the pipeline operators that has SQL gives DuckDB's rows."""

import datetime
import math

import pytest

from flatspark import method_queries, relational, sql_surface, stream_queries

QUERIES = method_queries.queries() | relational.queries() | sql_surface.QUERIES | stream_queries.QUERIES
SQL = method_queries.oracle_sql() | relational.oracle_sql() | sql_surface.sql() | stream_queries.SQL


def plain(v):
    if isinstance(v, bool):
        return int(v)
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 6) + 0.0
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None)
    if isinstance(v, (list, tuple)):
        return tuple(map(plain, v))
    return v


@pytest.mark.parametrize("name", sorted(SQL))
def test_same_rows(name, spark, duck, sf):
    df = QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    mine = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=repr)
    found = duck.execute(SQL[name])
    names = [d[0] for d in found.description]
    assert sorted(names) == cols
    theirs = sorted((tuple(plain(r[names.index(c)]) for c in cols) for r in found.fetchall()), key=repr)
    assert mine == theirs


def test_entry_without_the_pipeline(spark):
    import __spark_entry__ as e

    assert set(QUERIES) <= set(e.queries()) and set(SQL) <= set(e.oracle_sql())
    assert e.entry(spark).count() == 3


@pytest.fixture(scope="module")
def zero_values(tmp_path_factory):
    """The tables with a few events of value 0, whose logarithm is -Infinity."""
    import os

    import duckdb

    out = tmp_path_factory.mktemp("zero")
    for f in os.listdir("/root/testdata/sf0.001"):
        os.symlink(f"/root/testdata/sf0.001/{f}", out / f)
    os.unlink(out / "events.parquet")
    con = duckdb.connect()
    con.execute(f"COPY (SELECT * REPLACE (CASE WHEN event_id % 301 = 0 THEN 0.0 ELSE value END AS value) FROM '/root/testdata/sf0.001/events.parquet') TO '{out}/events.parquet' (FORMAT parquet)")
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{out}/events.parquet'")
    return str(out), con


OF_EVENTS = ["agg_covar", "assign", "base_kmeans", "convergence", "error_curve_plane", "farthest_points", "flat_drift", "flat_kmeans_fixed", "flat_kmeans_q0", "kmedian_cost", "merge_clusters", "merge_cost", "mono_check", "objective", "outlier_core", "peel_round", "point_flat_dist", "project_onto_flat", "rms_value", "score_stream", "sse_centres", "udf_flat_dist"]


@pytest.mark.parametrize("name", OF_EVENTS)
def test_same_rows_with_points_at_infinity(name, spark, zero_values):
    test_same_rows(name, spark, zero_values[1], zero_values[0])


def test_library_kmeans_with_points_at_infinity(spark, zero_values):
    assert QUERIES["base_kmeans_library"](spark, zero_values[0]).first().same


def test_ranks_with_nan_and_infinity(spark):
    from flatspark.operators.costs import kth_largest

    v = spark.createDataFrame([(x,) for x in (float("nan"), float("inf"), 3.0, 1.0, 2.0, float("-inf"))], "v double")
    got = [kth_largest(v, "v", k) for k in range(1, 7)]
    assert math.isnan(got[0]) and got[1:] == [math.inf, 3.0, 2.0, 1.0, -math.inf]
