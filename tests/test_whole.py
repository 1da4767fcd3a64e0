"""Queries over all rows of their tables, next to their SQL on the smallest tables."""

import os

import pytest

import verify
from kwgraph.graph import stored
from kwgraph.ids import type_of
from kwgraph.plans import QUERIES, SQL

TYPES = {"region", "nation", "customer", "supplier", "part", "orders", "lineitem"}


@pytest.fixture(scope="module")
def duck(sf):
    import duckdb

    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for name in os.listdir(sf):
        con.execute(f"CREATE VIEW {name.removesuffix('.parquet')} AS SELECT * FROM '{sf}/{name}'")
    return con


def equal_rows(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    cur = duck.execute(SQL[name])
    got = verify.rows_of(df.columns, [tuple(r) for r in df.collect()])
    assert got == verify.rows_of([c[0] for c in cur.description], cur.fetchall())
    return df


def test_absent_pairs_of_every_customer(spark, sf, duck):
    df = equal_rows(spark, sf, duck, "m136_proved_absent")
    asked = duck.execute("SELECT count(DISTINCT o_custkey) FROM orders JOIN lineitem ON l_orderkey = o_orderkey").fetchone()[0]
    assert df.select("o_custkey").distinct().count() == asked and df.filter("o_custkey >= 3 and l_partkey >= 50").count() > 0


def test_lateral_of_every_order(spark, sf, duck):
    assert equal_rows(spark, sf, duck, "x_lateral").count() == duck.execute("SELECT count(*) FROM orders").fetchone()[0]


@pytest.mark.parametrize("name", ["m91_postings", "m54_fat_nodes", "m03_node_content", "m85_skeleton"])
def test_nodes_of_every_type(spark, sf, duck, name):
    df = equal_rows(spark, sf, duck, name)
    ids = df.select(type_of(df["src" if "src" in df.columns else "node_id"]).alias("type")).distinct()
    assert {r["type"] for r in ids.collect()} >= (TYPES - {"region"} if "src" in df.columns else TYPES)


def test_postings_of_every_field(spark, sf):
    assert {r["field"] for r in QUERIES["m91_postings"](spark, sf).select("field").distinct().collect()} == {"title", "content", "structure"}


def test_fragments_of_every_node(spark, sf):
    from xml.etree import ElementTree

    nodes = {r["node_id"]: r for r in stored(spark, sf).nodes.collect()}
    rows = QUERIES["m55_fragments"](spark, sf).collect()
    assert {r["node_id"] for r in rows} == set(nodes) and len(rows) == len(nodes)
    for r in rows:
        n, e = nodes[r["node_id"]], ElementTree.fromstring(r["fragment"])
        assert e.findtext("type") == n["type"] and [(p.findtext("path"), p.findtext("value")) for p in e.findall("property")] == [tuple(p) for p in n["props"]]
