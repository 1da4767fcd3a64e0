"""Graphs from XML documents: one pass turns documents into element rows, joins resolve references, nothing is held by the driver.

Keys are strings: an element's is its document's number and its path of child positions, an attribute connector's is its owner's
key with ``@`` and the attribute's name. The type definition serves typing only; missing attributes never reject an element.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.ocp.classify import classify
from kwgraph.ocp.dtd import TypeCatalog
from kwgraph.storage import materialize

ELEMENTS = "doc long, key string, parent string, tag string, attrs map<string,string>, text string"


def elements(docs: DataFrame) -> DataFrame:
    """Element rows of docs(doc, xml); a text that isn't well-formed gives one row with tag null."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xml.etree import ElementTree

        for batch in batches:
            rows: list[tuple] = []
            for doc, text in zip(batch.column("doc").to_pylist(), batch.column("xml").to_pylist(), strict=True):
                try:
                    stack = [(ElementTree.fromstring(text or ""), f"{doc}:0", None)]
                except ElementTree.ParseError:
                    rows.append((doc, f"{doc}:0", None, None, [], None))
                    continue
                while stack:
                    e, key, parent = stack.pop()
                    rows.append((doc, key, parent, e.tag, list(e.attrib.items()), (e.text or "").strip()))
                    stack += [(c, f"{key}.{i}", key) for i, c in enumerate(e)]
            kinds = (pa.int64(), pa.string(), pa.string(), pa.string(), pa.map_(pa.string(), pa.string()), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else ((),) * 6, kinds, strict=True)], [x.split()[0] for x in ("doc", "key", "parent", "tag", "attrs", "text")])

    return docs.select("doc", "xml").mapInArrow(run, ELEMENTS)


def build_plain(docs: DataFrame, attributes_as_nodes: bool = False) -> tuple[DataFrame, DataFrame]:
    """nodes(key, type, text) and edges(src, dst): a node per element, or per attribute too."""
    e = materialize(elements(docs).filter("tag is not null"), "elements")
    nodes = e.select("key", F.col("tag").alias("type"), "text")
    edges = e.filter("parent is not null").select(F.col("parent").alias("src"), F.col("key").alias("dst"))
    if attributes_as_nodes:
        each = e.select("key", F.explode("attrs").alias("name", "value"))
        name = F.concat("key", F.lit("@"), "name")
        nodes = nodes.unionByName(each.select(name.alias("key"), F.col("name").alias("type"), F.col("value").alias("text")))
        edges = edges.unionByName(each.select(F.col("key").alias("src"), name.alias("dst")))
    return nodes, edges


def build_graph(docs: DataFrame, catalog: TypeCatalog, per_document: bool = True) -> tuple[DataFrame, DataFrame, DataFrame]:
    """nodes(key, type, kind, id, props), solid edges(src, dst, link, src_kind, dst_kind) and dangling(owner, role, ref).

    ``per_document``: identifiers are unique in a document, else in the whole collection. Property elements, however deep, are
    folded into their owner under dotted paths. A connector inside a connector is chained to it."""
    roles = classify(catalog)
    role_of = {c: r for c, owner, r in roles if not owner}
    refs_of = {(owner, c) for c, owner, r in roles if owner and r == "connector"}
    id_of = {e.name: next((a.name for a in e.attributes if a.kind == "ID"), None) for e in catalog.elements.values()}
    spark = docs.sparkSession
    kinds = F.broadcast(spark.createDataFrame([(t, r, id_of.get(t)) for t, r in role_of.items()], "tag string, kind string, id_name string"))  # one row per declared type
    e = elements(docs).filter("tag is not null").join(kinds, "tag", "left").withColumn("kind", F.coalesce("kind", F.lit("property")))
    e = materialize(e.withColumn("id", F.when(F.col("id_name").isNotNull(), F.col("attrs")[F.col("id_name")])), "typed")
    # Nearest ancestor that is a node: property elements pass their parent on, level by level.
    node = e.filter("kind <> 'property'").select(F.col("key").alias("parent"), F.col("key").alias("owner"), F.lit("").alias("prefix"), F.col("kind").alias("owner_kind"))
    owner, level = node, node
    while True:  # ends at the deepest element
        level = e.filter("kind = 'property'").join(level, "parent").select(F.col("key").alias("parent"), "owner", F.concat("prefix", "tag", F.lit(".")).alias("prefix"), "owner_kind")
        level = materialize(level, "owners")
        if level.isEmpty():
            break
        owner = owner.unionByName(level)
    placed = e.join(owner, "parent", "left")
    nest = placed.filter("kind <> 'property' and owner is not null").select(F.col("owner").alias("src"), F.col("key").alias("dst"), F.when(F.col("kind") == "object", "nest").otherwise("in").alias("link"), F.col("owner_kind").alias("src_kind"), F.col("kind").alias("dst_kind"))
    texts = placed.filter("kind = 'property' and text <> ''").select("owner", F.concat("prefix", "tag").alias("path"), F.col("text").alias("value"))
    own = e.join(owner.select(F.col("parent").alias("key"), "owner", "prefix"), "key").select("tag", "owner", "prefix", F.explode("attrs").alias("name", "value"))
    is_ref = F.concat_ws("@", "tag", "name").isin([f"{o}@{a}" for o, a in refs_of]) if refs_of else F.lit(False)
    props = texts.unionByName(own.filter(~is_ref).select("owner", F.concat("prefix", "name").alias("path"), "value")).filter("owner is not null")
    folded = props.groupBy(F.col("owner").alias("key")).agg(F.array_sort(F.collect_list(F.struct("path", "value"))).alias("props"))

    holders = e.filter("kind <> 'property'").select("doc", "key", "tag", "kind", F.explode("attrs").alias("role", "value")).filter(F.concat_ws("@", "tag", "role").isin([f"{o}@{a}" for o, a in refs_of]) if refs_of else F.lit(False))
    each = holders.select("doc", F.col("key").alias("owner"), F.col("kind").alias("owner_kind"), "role", F.explode(F.array_distinct(F.split(F.trim("value"), r"\s+"))).alias("id"))
    index = e.filter("id is not null").select("doc", "id", F.col("key").alias("target"), F.col("tag").alias("target_type"))
    keys = ["doc", "id"] if per_document else ["id"]
    joined = materialize(each.join(index if per_document else index.drop("doc"), keys, "left"), "resolved")
    dangling = joined.filter("target is null").select("owner", "role", F.col("id").alias("ref"))
    met = joined.filter("target is not null")
    direct = met.filter("target_type = role").select(F.col("owner").alias("src"), F.col("target").alias("dst"), F.when(F.col("owner_kind") == "object", "ref").otherwise("out").alias("link"), F.col("owner_kind").alias("src_kind"), F.lit("object").alias("dst_kind"))
    via = met.filter("target_type <> role").withColumn("via", F.concat("owner", F.lit("@"), "role"))
    into = via.select(F.col("owner").alias("src"), F.col("via").alias("dst"), F.lit("in").alias("link"), F.col("owner_kind").alias("src_kind"), F.lit("connector").alias("dst_kind")).distinct()
    out = via.select(F.col("via").alias("src"), F.col("target").alias("dst"), F.lit("out").alias("link"), F.lit("connector").alias("src_kind"), F.lit("object").alias("dst_kind"))
    edges = nest.unionByName(direct).unionByName(into).unionByName(out)
    nodes = e.filter("kind <> 'property'").select("key", F.col("tag").alias("type"), "kind", "id").join(folded, "key", "left")
    made = via.select(F.col("via").alias("key"), F.col("role").alias("type"), F.lit("connector").alias("kind")).distinct()
    return nodes.unionByName(made, allowMissingColumns=True), edges, dangling


def back_edges(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """src, dst of all back edges the rules ask for."""
    from kwgraph.ocp import back, connections

    conn = materialize(connections.of(edges, lambda end: F.col(f"{end}_kind") == "connector"), "connections")
    types = nodes.filter("kind = 'connector'").select(F.col("key").alias("via"), "type")
    return back.implicit(conn).unionByName(back.explicit(conn, types))
