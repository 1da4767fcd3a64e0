"""Nothing is lost below a fixed depth."""

from kwgraph.build.xml import build_graph
from kwgraph.ids import node
from kwgraph.ocp.dtd import parse
from kwgraph.patterns import trees
from kwgraph.relational import paradigms


def test_properties_and_objects_eleven_levels_down(spark):
    dtd = """<!ELEMENT town (d?)> <!ATTLIST town key ID #REQUIRED> <!ELEMENT d (d?, u?, shop?)> <!ELEMENT u (#PCDATA)> <!ELEMENT shop EMPTY> <!ATTLIST shop key ID #REQUIRED>"""
    xml = '<town key="T">' + "<d>" * 11 + '<u>low</u><shop key="S"/>' + "</d>" * 11 + "</town>"
    nodes, edges, _ = build_graph(spark.createDataFrame([(1, xml)], "doc long, xml string"), parse(dtd))
    rows = {r["id"]: r for r in nodes.collect()}
    assert ("d." * 11 + "u", "low") in [tuple(p) for p in rows["T"]["props"]]
    assert [(r["src"], r["dst"]) for r in edges.collect()] == [(rows["T"]["key"], rows["S"]["key"])]


def test_common_ancestor_twelve_levels_up(spark):
    # Two chains of twelve nodes meet in node 0, which hangs under 1000; 500 holds both words itself.
    up = [(100 + i, 100 + i - 1 if i else 0) for i in range(12)] + [(200 + i, 200 + i - 1 if i else 0) for i in range(12)] + [(0, 1000), (500, 1000)]
    nest = spark.createDataFrame(up, "child long, parent long")
    hits = spark.createDataFrame([(0, 111), (1, 211), (0, 500), (1, 500)], "k int, node long")
    assert sorted(r["node"] for r in paradigms.lowest_common_ancestors(nest, hits, 2).collect()) == [0, 500]


def test_patterns_that_differ_nine_levels_down(spark):
    def chain(last):
        ids = [node("turn", i) for i in range(9)] + [node(last, 1)]
        return (last, ids[0], ids, list(zip(ids, ids[1:], strict=False)))

    answers = spark.createDataFrame([chain("part"), chain("supplier"), ("one", node("part", 3), [node("part", 3)], [])], "canon string, root long, nodes array<long>, edges array<struct<src:long,dst:long>>")
    got = {r["canon"]: r["pattern"] for r in trees.of(answers).collect()}
    assert got == {"part": "turn(" * 9 + "part" + ")" * 9, "supplier": "turn(" * 9 + "supplier" + ")" * 9, "one": "part"}
