"""Registered queries against their independent SQL, on the smallest tables."""

import duckdb
import pytest

from pyspark.sql import DataFrameReader

from outsum import queries

SF = "/root/testdata/sf0.001"
PARQUET = DataFrameReader.parquet
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = ["cells_star", "cube_event", "gain_round1_turn", "sample_order", "sample_cube_global_by_mask_r1", "meet_bitmask_r1", "meet_local_r1", "fit_event_planted", "belief_event_planted", "rank_per_mask", "drill_rollup", "nested_r1_event_planted", "stream_cells_session"]


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def rows(df):
    d = df[sorted(df.columns)].copy()
    for c in d.columns:
        if d[c].dtype.kind == "f":
            d[c] = d[c].round(6) + 0.0
        d[c] = d[c].astype(str)
    return d.sort_values(list(d.columns)).reset_index(drop=True)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, con, name):
    got, want = queries.queries()[name](spark, SF).toPandas(), con.execute(queries.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got).equals(rows(want))


def test_every_sql_has_a_query():
    assert set(queries.oracle_sql()) <= set(queries.queries())


@pytest.mark.parametrize("name", ["exercise_summary", "exercise_summary_k3", "relations", "sql_ancestors"])
def test_query_reads_a_given_table(spark, con, name):
    """The plans of its jobs read the table, and its rows equal the SQL over it."""
    seen = []
    read = spark.read.parquet
    spark_read = type(spark.read)
    try:
        spark_read.parquet = lambda self, *paths, **more: (seen.extend(paths), read(*paths, **more))[1]
        df = queries.queries()[name](spark, SF)
    finally:
        spark_read.parquet = PARQUET
    got, want = df.toPandas(), con.execute(queries.oracle_sql()[name]).df()
    assert any(p.endswith("/events.parquet") for p in seen)
    assert sorted(got.columns) == sorted(want.columns) and rows(got).equals(rows(want))
