import pytest

from kwgraph.answers import post
from kwgraph.build.triples import build_graph
from kwgraph.evaluation import metrics
from kwgraph.ocp import back
from kwgraph.ocp.classify import classify, nesting
from kwgraph.ocp.decisions import Decisions
from kwgraph.ocp.dtd import parse as parse_dtd
from kwgraph.ocp.symmetry import detect
from kwgraph import redundancy
from kwgraph.text.query import Group, parse

DTD = """<!ELEMENT shop (item*, note?)> <!ATTLIST shop id ID #REQUIRED owner IDREF #IMPLIED>
<!ELEMENT item (#PCDATA)> <!ATTLIST item parts IDREFS #IMPLIED size CDATA #REQUIRED>
<!ELEMENT note (#PCDATA)> <!ATTLIST note lang CDATA #IMPLIED>"""


def test_roles():
    assert set(classify(parse_dtd(DTD))) == {
        ("shop", "", "object"), ("id", "shop", "property"), ("owner", "shop", "connector"), ("item", "", "connector"),
        ("parts", "item", "connector"), ("size", "item", "property"), ("note", "", "property"), ("lang", "note", "property"),
    }
    assert ("item", "shop") in nesting(parse_dtd(DTD))["connector in object"]
    assert parse_dtd(DTD).parents()["note"] == {"shop"}


def test_queries():
    assert parse("Red widget?").groups == (Group(("red",)), Group(("widget",), True))
    assert parse("{a b} c").groups == (Group(("a", "b")), Group(("c",)))
    assert parse("{a b}").groups == (Group(("a", "b")),)
    assert parse("a a b").groups == (Group(("a",)), Group(("b",)))
    for bad in ("", "one", "a a"):
        with pytest.raises(ValueError):
            parse(bad)


def test_average_precision(spark):
    ranked = spark.createDataFrame([("q", c, i + 1) for i, c in enumerate("abcdef")], "qid string, canon string, rank int")
    rel = spark.createDataFrame([("q", c, 1) for c in "acf"] + [("none", "z", 0)], "qid string, canon string, rel int")
    got = {r["qid"]: r["ap"] for r in metrics.average_precision(ranked, rel).collect()}
    assert got == {"q": round((1 + 2 / 3 + 3 / 6) / 3, 6)}
    assert metrics.precision_recall(ranked, rel, 3).first().asDict() == {"qid": "q", "precision": round(2 / 3, 6), "recall": round(2 / 3, 6)}


def test_back_edges_with_negatives(spark):
    rows = [(1, 2, "ref", None), (2, 1, "via", 9), (3, 4, "ref", None), (5, 6, "via", 8), (7, 6, "nest", None)]
    conn = spark.createDataFrame(rows, "o1 long, o2 long, kind string, via long")
    assert {tuple(r) for r in back.implicit(conn).collect()} == {(4, 3)}
    assert {tuple(r) for r in back.explicit(conn).collect()} == {(6, 8), (8, 5)}  # 2 -> 9 -> 1 has the reference back
    assert {tuple(r) for r in back.asymmetric(conn.filter("o1 = 3")).collect()} == {(4, 3)}


def test_redundancy(spark):
    one = spark.createDataFrame([(i, i + 100, "has") for i in range(40)], "a long, b long, name string")
    two = spark.createDataFrame([(i + 100, i, "of") for i in range(39)] + [(999, 998, "of")], "a long, b long, name string")
    assert redundancy.inverse_types(one, two).first()["inverse"]
    assert not redundancy.inverse_types(one, two.filter("b < 20")).first()["inverse"]
    pairs = spark.createDataFrame([(1, 2), (2, 1), (3, 4)], "a long, b long")
    assert [tuple(r) for r in redundancy.mutual(pairs).collect()] == [(1, 2)]
    assert not detect(pairs, "x").first()["symmetric"] and detect(pairs, "x", declared={"x": True}).first()["symmetric"]
    assert redundancy.apply(one.unionByName(two), {"of": "has"}).count() == 41


def test_triples(spark):
    t = spark.createDataFrame([("a", "knows", "b"), ("a", "age", "7"), ("b", "name", "Bo")], "s string, p string, o string")
    nodes, edges = build_graph(t)
    assert [tuple(r) for r in edges.collect()] == [("a", "b", "knows")]
    assert {r["node"]: [tuple(p) for p in r["props"]] for r in nodes.collect()} == {"a": [("age", "7")], "b": [("name", "Bo")]}


def test_duplicates_count_once(spark):
    schema = "root long, height long, nodes array<long>, edges array<struct<src:long,dst:long>>"
    rows = [(1, 1, [1, 2], [(1, 2)]), (2, 1, [1, 2], [(2, 1)]), (1, 2, [1, 3], [(1, 3)])]
    once = post.dedup_undirected(spark.createDataFrame(rows, schema))
    assert {(r["root"], r["canon"]) for r in once.collect()} == {(1, "1-2"), (1, "1-3")}
    assert post.dedup_undirected(once).count() == 2  # idempotent


def test_decisions_know_their_questions():
    assert Decisions.of({"symmetric": {"border": True}}).symmetric == {"border": True}
    with pytest.raises(ValueError):
        Decisions.of({"colour": 1})
