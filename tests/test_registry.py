"""Registered queries against their SQL on the smallest tables, and the plans they should have."""

import os

import pytest

import verify
from kwgraph.plans import QUERIES, SQL

QUICK = ["m01_graph_edges", "m03_node_content", "m10_distance_field", "m13_all_paths_meet", "m14_parked_paths", "m40_dtd_roles", "m53_attribute_connectors", "m58_connections", "m59_back_implicit", "m60_back_explicit", "m64_connector_law", "m93_language_model", "m97_edge_strength", "m109_average_precision", "m132_full_disjunction", "m135_lowest_common_ancestor", "x_join_asof", "x_win_frame", "s_tumbling", "s_session"]


@pytest.fixture(scope="module")
def duck(sf):
    import duckdb

    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for name in os.listdir(sf):
        con.execute(f"CREATE VIEW {name.removesuffix('.parquet')} AS SELECT * FROM '{sf}/{name}'")
    return con


@pytest.mark.parametrize("name", QUICK)
def test_equal_to_sql(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    cur = duck.execute(SQL[name])
    assert verify.rows_of(df.columns, [tuple(r) for r in df.collect()]) == verify.rows_of([c[0] for c in cur.description], cur.fetchall())


def test_scan_is_pruned(spark, sf):
    plan = QUERIES["x_scan_parquet"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,45.0)]" in plan and "l_comment" not in plan and "l_shipdate" not in plan


def test_entry_and_keys(spark):
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).columns == ["root", "height", "canon"]
