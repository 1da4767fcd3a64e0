"""Queries of graph construction: roles, back edges, structural laws, redundancy, duplicates, augmentation, text, ranking."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.answers import post
from kwgraph.build import validate
from kwgraph.build.relational import commerce, lines, solid_edges
from kwgraph.graph import UNIT, stored
from kwgraph.ids import node_id, type_of
from kwgraph.ocp import back, connections
from kwgraph.ocp.catalog import COMMERCE_DTD, catalog_of, roles_frame
from kwgraph.ocp.dtd import parse
from kwgraph import redundancy
from kwgraph.plans import sql
from kwgraph.plans.registry import query
from kwgraph.plans.search_queries import H, PAIR_SQL, PEERS_SQL, lanes, pair, peers
from kwgraph.plans.sql import nid
from kwgraph.search import answers as A
from kwgraph.search import assemble
from kwgraph.sources.tables import page_links, table
from kwgraph.storage import materialize

_SOLID = f"WITH {sql.LINES},{sql.SOLID}"
#: Connections of the commerce graph in SQL: implicit references, nesting, explicit through a line.
_CONN = f"""{_SOLID},
conn AS (SELECT src AS o1, dst AS o2, link AS kind, CAST(NULL AS BIGINT) AS via FROM solid WHERE link IN ('ref', 'nest')
  UNION ALL SELECT a.src, b.dst, 'via', a.dst FROM solid a JOIN solid b ON a.dst = b.src AND a.link = 'in' AND b.link = 'out')"""


@query("m03_node_content", f"WITH {sql.LINES}, {sql.NODES} SELECT node_id, array_to_string(list_transform(props, lambda p: p.path || ' ' || p.value), ' ') AS content FROM nodes")
def m03(spark, sf_dir):
    from kwgraph.text.index import node_content

    return node_content(stored(spark, sf_dir).nodes)


#: Expected roles of the declared commerce catalog (component, owner, role).
_ROLES_SQL = """SELECT * FROM (VALUES ('nation', '', 'object'), ('customer', '', 'object'), ('orders', '', 'object'), ('lineitem', '', 'connector'), ('part', '', 'object'), ('supplier', '', 'object'),
 ('region', '', 'object'), ('key', 'region', 'property'), ('name', 'region', 'property'), ('key', 'nation', 'property'), ('name', 'nation', 'property'), ('key', 'customer', 'property'), ('name', 'customer', 'property'),
 ('segment', 'customer', 'property'), ('nation', 'customer', 'connector'), ('key', 'orders', 'property'), ('status', 'orders', 'property'), ('customer', 'orders', 'connector'),
 ('quantity', 'lineitem', 'property'), ('part', 'lineitem', 'connector'), ('supplier', 'lineitem', 'connector'), ('key', 'part', 'property'), ('name', 'part', 'property'),
 ('key', 'supplier', 'property'), ('name', 'supplier', 'property'), ('nation', 'supplier', 'connector')) t(component, owner, role)"""


@query("m40_dtd_roles", _ROLES_SQL)
def m40(spark, sf_dir):
    """Rules for objects, connector elements, connector attributes and properties, on the catalog that the tables bear out."""
    return roles_frame(spark, catalog_of(spark, sf_dir))


def _roles(name: str, element: bool, role: str) -> None:
    """One rule of the catalog: elements or attributes of one role."""
    test = f"role = '{role}' and owner {'=' if element else '<>'} ''"

    def run(spark, sf_dir):
        return roles_frame(spark, catalog_of(spark, sf_dir)).filter(test)

    query(name, f"SELECT * FROM ({_ROLES_SQL}) WHERE {test}")(run)


_roles("m41_object_elements", True, "object")
_roles("m42_connector_elements", True, "connector")
_roles("m43_connector_attributes", False, "connector")
_roles("m44_properties", False, "property")


@query("m45_types", f"WITH {sql.LINES}, {sql.NODES} SELECT type, count(*) AS n FROM nodes GROUP BY type")
def m45(spark, sf_dir):
    return stored(spark, sf_dir).nodes.groupBy("type").agg(F.count(F.lit(1)).alias("n"))


@query("m47_nesting", "SELECT * FROM (VALUES ('nation', 'region', 'object in object'), ('lineitem', 'orders', 'connector in object'), ('@nation', 'customer', 'connector in object'), ('@nation', 'supplier', 'connector in object'), ('@customer', 'orders', 'connector in object'), ('@part', 'lineitem', 'connector in connector'), ('@supplier', 'lineitem', 'connector in connector')) t(inner_name, outer_name, what)")
def m47(spark, sf_dir):
    """What nests in what, properties left out."""
    from kwgraph.ocp.classify import nesting

    rows = [(i, o, what) for what, pairs in nesting(catalog_of(spark, sf_dir)).items() for i, o in pairs if not what.startswith("property")]
    return spark.createDataFrame(rows, "inner_name string, outer_name string, what string")


@query("m46_titles", f"WITH {sql.LINES}, {sql.NODES} SELECT node_id, props[1].value AS title FROM nodes WHERE type IN ('region', 'nation', 'customer', 'supplier', 'part')")
def m46(spark, sf_dir):
    from kwgraph.ocp.title import pick_title

    nodes = stored(spark, sf_dir).nodes.filter(F.col("type").isin("region", "nation", "customer", "supplier", "part"))
    return nodes.select("node_id", pick_title(F.col("props")).alias("title"))


@query("m49_assumptions", "SELECT 0::BIGINT AS parentless_connectors, 0::BIGINT AS connector_in_connector, 0::BIGINT AS dangling")
def m49(spark, sf_dir):
    return validate.assumptions(stored(spark, sf_dir))


@query("m50_nesting_edges", f"{_SOLID} SELECT src, dst FROM solid WHERE link = 'nest'")
def m50(spark, sf_dir):
    return stored(spark, sf_dir).edges.filter("link = 'nest'").select("src", "dst")


@query("m51_connector_edges", f"{_SOLID} SELECT src, dst FROM solid WHERE link = 'in'")
def m51(spark, sf_dir):
    return stored(spark, sf_dir).edges.filter("link = 'in'").select("src", "dst")


@query("m52_direct_links", f"{_SOLID} SELECT src, dst FROM solid WHERE link = 'ref'")
def m52(spark, sf_dir):
    return stored(spark, sf_dir).edges.filter("link = 'ref'").select("src", "dst")


@query("m53_attribute_connectors", f"""SELECT {nid('supplier', 's')} AS src, {nid('supplies', 's')} AS via, {nid('part', 'p')} AS dst FROM (SELECT DISTINCT l_suppkey AS s, l_partkey AS p FROM lineitem)""")
def m53(spark, sf_dir):
    """Derived list attribute ``supplies`` whose name differs from its targets' type: one connector per supplier, fan-out to parts."""
    from kwgraph.build.common import attribute_links

    pairs = table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.collect_set("l_partkey").alias("refs"))
    owners = pairs.select(node_id("supplier", F.col("l_suppkey")).alias("owner"), F.col("l_suppkey").alias("key"), F.transform("refs", lambda p: node_id("part", p)).alias("targets"))
    return attribute_links(owners, "supplies", "part")


@query("m54_fat_nodes", f"WITH {sql.LINES}, {sql.NODES} SELECT node_id, array_to_string(list_transform(props, lambda p: p.path || '=' || p.value), ';') AS props FROM nodes")
def m54(spark, sf_dir):
    return stored(spark, sf_dir).nodes.select("node_id", F.concat_ws(";", F.transform("props", lambda p: F.concat_ws("=", p["path"], p["value"]))).alias("props"))


@query("m55_fragments")
def m55(spark, sf_dir):
    n = stored(spark, sf_dir).nodes
    return n.select("node_id", F.to_xml(F.struct("type", "title", F.col("props").alias("property"))).alias("fragment"))


@query("m56_dangling_links", r"SELECT page_id, CAST(count(*) AS BIGINT) AS n_dangling FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages) WHERE href NOT IN (SELECT url FROM pages) GROUP BY page_id")
def m56(spark, sf_dir):
    return page_links(table(spark, sf_dir, "pages")).filter("not resolved").groupBy("page_id").agg(F.count(F.lit(1)).alias("n_dangling"))


@query("m58_connections", f"{_CONN} SELECT o1, o2, kind, via FROM conn")
def m58(spark, sf_dir):
    return connections.of(stored(spark, sf_dir).edges.filter("solid"))


@query("m59_back_implicit", f"{_CONN} SELECT o2 AS src, o1 AS dst FROM conn c WHERE kind = 'ref' AND NOT EXISTS (SELECT 1 FROM conn r WHERE r.o1 = c.o2 AND r.o2 = c.o1)")
def m59(spark, sf_dir):
    return back.implicit(connections.of(stored(spark, sf_dir).edges.filter("solid")))


@query("m60_back_explicit", f"""{_CONN}, need AS (SELECT * FROM conn c WHERE kind = 'via' AND NOT EXISTS (SELECT 1 FROM conn r WHERE r.o1 = c.o2 AND r.o2 = c.o1))
SELECT DISTINCT o2 AS src, via AS dst FROM need UNION SELECT DISTINCT via, o1 FROM need""")
def m60(spark, sf_dir):
    return back.explicit(connections.of(stored(spark, sf_dir).edges.filter("solid")))


@query("m61_symmetric_same_type", "SELECT 0::BIGINT AS back_edges")
def m61(spark, sf_dir):
    """A symmetric relation stored in both directions needs no back edge."""
    both = _same_text(spark, sf_dir)
    one = F.concat_ws("-", F.least("a", "b"), F.greatest("a", "b"))
    conn = both.select(F.col("a").alias("o1"), F.col("b").alias("o2"), F.lit("via").alias("kind"), F.xxhash64(one, "a").alias("via"))
    return back.explicit(conn).agg(F.count(F.lit(1)).alias("back_edges"))


@query("m62_asymmetric_replies", f"SELECT {nid('turn', 'conv_id * 256 + turn - 1')} AS src, {nid('turn', 'conv_id * 256 + turn')} AS dst, 'replied_by' AS shown FROM conversations WHERE turn > 0")
def m62(spark, sf_dir):
    t = table(spark, sf_dir, "conversations").filter("turn > 0").withColumn("turn_id", node_id("turn", F.col("conv_id") * 256 + F.col("turn")))
    conn = t.select(F.col("turn_id").alias("o1"), (F.col("turn_id") - 1).alias("o2"), F.lit("ref").alias("kind"), F.lit(None).cast("long").alias("via"))
    return back.asymmetric(conn).withColumn("shown", F.lit(post.inverse_name("reply_to", False, {"reply_to": "replied_by"})))


_TEXTS = "p AS (SELECT a.doc_id AS a, b.doc_id AS b FROM documents a JOIN documents b ON a.text = b.text AND a.doc_id <> b.doc_id)"


@query("m63_symmetry", f"WITH {_TEXTS} SELECT 'same_text' AS name, CAST(count(*) AS BIGINT) AS pairs, CAST(sum(CASE WHEN EXISTS (SELECT 1 FROM p q WHERE q.a = p.b AND q.b = p.a) THEN 1 ELSE 0 END) AS BIGINT) AS mirrored, true AS symmetric FROM p")
def m63(spark, sf_dir):
    from kwgraph.ocp.symmetry import detect

    return detect(_same_text(spark, sf_dir), "same_text", 0.95)


def _same_text(spark, sf_dir) -> DataFrame:
    d = table(spark, sf_dir, "documents").select("doc_id", F.sha2("text", 256).alias("key"), "text")
    other = d.select(F.col("doc_id").alias("b"), "key", F.col("text").alias("text_b"))
    return d.join(other, "key").filter("text = text_b and doc_id <> b").select(F.col("doc_id").alias("a"), "b")


@query("m64_connector_law", "SELECT 0::BIGINT AS violations")
def m64(spark, sf_dir):
    return validate.connector_law(stored(spark, sf_dir).edges)


@query("m65_policies", " UNION ALL ".join(f"(WITH {sql.edges(p)} SELECT '{p}' AS policy, count(*) AS n_edges FROM edges)" for p in ("none", "judicious", "all")))
def m65(spark, sf_dir):
    out = None
    for p in ("none", "judicious", "all"):
        one = commerce(spark, sf_dir, p).edges.agg(F.count(F.lit(1)).alias("n_edges")).select(F.lit(p).alias("policy"), "n_edges")
        out = one if out is None else out.unionByName(one)
    return out


@query("m70_mutual", f"WITH {_TEXTS} SELECT least(a, b) AS a, greatest(a, b) AS b FROM p WHERE a < b")
def m70(spark, sf_dir):
    return redundancy.mutual(_same_text(spark, sf_dir))


@query("m71_inverse_types", "WITH s AS (SELECT DISTINCT l_suppkey, l_partkey FROM lineitem) SELECT 'supplies' AS name1, 'supplied_by' AS name2, CAST(count(*) AS BIGINT) AS pairs, 1.0::DOUBLE AS ratio1, 1.0::DOUBLE AS ratio2, true AS inverse FROM s")
def m71(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem")
    supplies = li.select(F.col("l_suppkey").alias("a"), F.col("l_partkey").alias("b"), F.lit("supplies").alias("name"))
    supplied = li.select(F.col("l_partkey").alias("a"), F.col("l_suppkey").alias("b"), F.lit("supplied_by").alias("name"))
    return redundancy.inverse_types(supplies, supplied, 0.95)


@query("m72_implied", "WITH d AS (SELECT DISTINCT o_custkey AS a, l_partkey AS b FROM orders JOIN lineitem ON l_orderkey = o_orderkey) SELECT CAST(count(*) AS BIGINT) AS direct, CAST(count(*) AS BIGINT) AS covered, true AS implied FROM d")
def m72(spark, sf_dir):
    orders, li = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")
    route1 = orders.select(F.col("o_custkey").alias("a"), F.col("o_orderkey").alias("m"))
    route2 = li.select(F.col("l_orderkey").alias("m"), F.col("l_partkey").alias("b"))
    direct = route1.join(route2, "m").select("a", "b").distinct()
    return redundancy.implied(direct, route1, route2, 0.95)


@query("m73_apply", "SELECT CAST(count(*) AS BIGINT) AS kept FROM (SELECT DISTINCT l_suppkey, l_partkey FROM lineitem)")
def m73(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem")
    both = li.select(F.col("l_suppkey").alias("a"), F.col("l_partkey").alias("b"), F.lit("supplies").alias("name")).unionByName(li.select(F.col("l_partkey").alias("a"), F.col("l_suppkey").alias("b"), F.lit("supplied_by").alias("name"))).distinct()
    return redundancy.apply(both, {"supplied_by": "supplies"}).agg(F.count(F.lit(1)).alias("kept"))


# ---------------------------------------------------------------- answers
def _stripped(spark, sf_dir, kw=None, h=H):
    return assemble.strip_keywords(A.by_all_paths(lanes(spark, sf_dir), peers(spark, sf_dir) if kw is None else kw, 2, h * UNIT))


_ROWS = f"{sql.search(PEERS_SQL, H)}"


@query("m74_strip", f"{_ROWS} SELECT root, CAST(len(plain) AS BIGINT) AS n_edges, canon FROM rows")
def m74(spark, sf_dir):
    return post.with_canon(_stripped(spark, sf_dir)).select("root", F.size("edges").cast("long").alias("n_edges"), "canon")


@query("m75_dedup_undirected", f"{_ROWS} SELECT canon, CAST(min(height) * {UNIT} AS BIGINT) AS height, arg_min(root, (height, root)) AS root FROM rows GROUP BY canon")
def m75(spark, sf_dir):
    return post.dedup_undirected(_stripped(spark, sf_dir)).select("canon", "height", "root")


@query("m76_dedup_connectors")
def m76(spark, sf_dir):
    return post.dedup_connectors(_stripped(spark, sf_dir)).select("canon", "height", "root")


@query("m77_dedup_equivalent_types")
def m77(spark, sf_dir):
    return post.dedup_connectors(_stripped(spark, sf_dir), {"supplied_by": "supplies"}).select("canon", "height", "root")


@query("m78_dedup_counts", f"{_ROWS} SELECT CAST(count(*) AS BIGINT) AS directed, CAST(count(DISTINCT canon) AS BIGINT) AS after_dedup FROM rows")
def m78(spark, sf_dir):
    return post.with_canon(_stripped(spark, sf_dir)).agg(F.count(F.lit(1)).alias("directed"), F.count_distinct("canon").alias("after_dedup"))


@query("m79_augment_root", f"{_ROWS}, lined AS (SELECT r.*, o.src AS parent FROM rows r LEFT JOIN edges o ON o.dst = r.root AND o.link = 'in') SELECT coalesce(parent, root) AS root, CAST(len(plain) + CASE WHEN parent IS NULL THEN 0 ELSE 1 END AS BIGINT) AS n_edges FROM lined WHERE parent IS NULL OR NOT list_contains(plain, root || '>' || parent)")
def m79(spark, sf_dir):
    return post.augment_root(_stripped(spark, sf_dir), stored(spark, sf_dir).nodes).select("root", F.size("edges").cast("long").alias("n_edges"))


@query("m80_augment_leaves")
def m80(spark, sf_dir):
    """Leaf connectors get all solid targets (entered solid) or their parent (entered by a back edge)."""
    line = lines(spark, sf_dir).filter("l_orderkey = 7").agg(F.min("line_id")).first()[0]
    from kwgraph.ids import node
    from kwgraph.plans.search_queries import words

    kw = words(spark, node("orders", 7), line) if line else words(spark, node("orders", 7), node("orders", 8))
    g = stored(spark, sf_dir)
    return post.with_canon(post.augment_leaves(_stripped(spark, sf_dir, kw, 2), g.edges)).select("root", "canon", F.size("nodes").cast("long").alias("n_nodes"))


@query("m81_augment_leaf_back")
def m81(spark, sf_dir):
    """A part and a line of it, the line entered by a back edge: the line's order is attached."""
    from kwgraph.ids import node
    from kwgraph.plans.search_queries import words

    line = lines(spark, sf_dir).orderBy("line_id").select("line_id", "l_partkey").first()
    kw = words(spark, node("part", line["l_partkey"]), line["line_id"])
    g = stored(spark, sf_dir)
    return post.with_canon(post.augment_leaves(_stripped(spark, sf_dir, kw, 1), g.edges)).select("root", "canon", F.size("nodes").cast("long").alias("n_nodes"))


@query("m82_augment_again", "SELECT 0::BIGINT AS changed")
def m82(spark, sf_dir):
    """Augmenting augmented answers changes nothing: nodes already there are not attached again."""
    g = stored(spark, sf_dir)
    once = materialize(post.augment(_stripped(spark, sf_dir), g.nodes, g.edges), "augmented")
    twice = post.augment_leaves(once, g.edges)
    rows = lambda df: df.select("root", F.concat_ws("|", F.array_sort(F.transform("edges", lambda e: F.concat_ws(">", e["src"], e["dst"])))).alias("tree"))
    return rows(twice).exceptAll(rows(once)).agg(F.count(F.lit(1)).alias("changed"))


@query("m83_render")
def m83(spark, sf_dir):
    return post.render(_stripped(spark, sf_dir, None, 2), stored(spark, sf_dir).nodes, ["customer#000000007"])


@query("m84_inverse_names", f"SELECT {nid('turn', 'conv_id * 256 + turn - 1')} AS src, 'replied_by' AS shown FROM conversations WHERE turn > 0")
def m84(spark, sf_dir):
    return m62(spark, sf_dir).select("src", "shown")


@query("m85_skeleton", f"WITH {sql.edges()} SELECT src, dst, solid FROM edges")
def m85(spark, sf_dir):
    return stored(spark, sf_dir).skeleton().select("src", "dst", "solid")


@query("m86_fat_vs_thin", f"WITH {sql.LINES}, {sql.NODES} SELECT CAST(count(*) AS BIGINT) AS fat_nodes, CAST(count(*) + sum(len(props)) AS BIGINT) AS thin_nodes FROM nodes")
def m86(spark, sf_dir):
    return stored(spark, sf_dir).nodes.agg(F.count(F.lit(1)).alias("fat_nodes"), (F.count(F.lit(1)) + F.sum(F.size("props"))).cast("long").alias("thin_nodes"))


@query("m48_parents", f"{_SOLID} SELECT dst AS node_id, src AS parent_id FROM solid WHERE link IN ('nest', 'in')")
def m48(spark, sf_dir):
    return stored(spark, sf_dir).nodes.filter("parent_id is not null").select("node_id", "parent_id")


@query("m137_triples", f"SELECT {nid('supplier', 's_suppkey')} AS src, {nid('nation', 's_nationkey')} AS dst, 'nation' AS link FROM supplier")
def m137(spark, sf_dir):
    from kwgraph.build.triples import build_graph

    s = table(spark, sf_dir, "supplier")
    links = s.select(node_id("supplier", F.col("s_suppkey")).cast("string").alias("s"), F.lit("nation").alias("p"), node_id("nation", F.col("s_nationkey")).cast("string").alias("o"))
    names = s.select(node_id("supplier", F.col("s_suppkey")).cast("string").alias("s"), F.lit("name").alias("p"), F.col("s_name").alias("o"))
    targets = table(spark, sf_dir, "nation").select(node_id("nation", F.col("n_nationkey")).cast("string").alias("s"), F.lit("name").alias("p"), F.col("n_name").alias("o"))
    _, edges = build_graph(links.unionByName(names).unionByName(targets))
    return edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), "link")


def _xml_slice(spark, sf_dir):
    """Regions with nested nations, and customers that refer to nations, as one document each."""
    quote = lambda c: F.concat(F.lit('"'), c, F.lit('"'))
    text = lambda *parts: F.concat(*[F.lit(p) if isinstance(p, str) else p for p in parts])
    n = table(spark, sf_dir, "nation")
    inner = n.groupBy("n_regionkey").agg(F.concat_ws("", F.array_sort(F.collect_list(text("<nation key=", quote(text("n", F.col("n_nationkey").cast("string"))), " name=", quote(F.col("n_name")), "/>")))).alias("nations"))
    r = table(spark, sf_dir, "region").join(inner, F.col("r_regionkey") == F.col("n_regionkey"))
    regions = r.select(F.col("r_regionkey").cast("long").alias("doc"), text("<region key=", quote(text("r", F.col("r_regionkey").cast("string"))), " name=", quote(F.col("r_name")), ">", F.col("nations"), "</region>").alias("xml"))
    c = table(spark, sf_dir, "customer")
    key = F.col("c_custkey").cast("string")
    customers = c.select((F.col("c_custkey") + 1000).alias("doc"), text("<customer key=", quote(text("c", key)), " name=", quote(F.col("c_name")), " nation=", quote(text("n", F.col("c_nationkey").cast("string"))), "/>").alias("xml"))
    return regions.unionByName(customers)


_XML_EDGES = "SELECT 'r' || n_regionkey AS src, 'n' || n_nationkey AS dst, 'nest' AS link FROM nation UNION ALL SELECT 'c' || c_custkey, 'n' || c_nationkey, 'ref' FROM customer"


@query("m02_plain_xml", "SELECT 'region' AS type, count(*) AS n FROM region UNION ALL SELECT 'nation', count(*) FROM nation UNION ALL SELECT 'customer', count(*) FROM customer UNION ALL SELECT 'key', (SELECT count(*) FROM region) + (SELECT count(*) FROM nation) + (SELECT count(*) FROM customer) UNION ALL SELECT 'name', (SELECT count(*) FROM region) + (SELECT count(*) FROM nation) + (SELECT count(*) FROM customer)")
def m02(spark, sf_dir):
    from kwgraph.build.xml import build_plain

    nodes, _ = build_plain(_xml_slice(spark, sf_dir), attributes_as_nodes=True)
    return nodes.filter("type <> 'nation' or key not like '%@%'").groupBy("type").agg(F.count(F.lit(1)).alias("n"))


@query("m57_xml_graph", _XML_EDGES)
def m57(spark, sf_dir):
    """The same edges from XML documents as from the tables."""
    from kwgraph.build.xml import build_graph

    nodes, edges, _ = build_graph(_xml_slice(spark, sf_dir), parse(COMMERCE_DTD), per_document=False)
    ids = materialize(nodes.select("key", "id"), "xml_ids")
    named = edges.join(ids.select(F.col("key").alias("src"), F.col("id").alias("src_id")), "src").join(ids.select(F.col("key").alias("dst"), F.col("id").alias("dst_id")), "dst")
    return named.select(F.col("src_id").alias("src"), F.col("dst_id").alias("dst"), "link")


__all__ = ["PAIR_SQL", "materialize", "pair", "solid_edges", "type_of"]
