"""Graphs from relational tables. A foreign key value is its target's id, so edges need no join at all."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kwgraph.graph import UNIT, Graph
from kwgraph.ids import node_id
from kwgraph.sources.tables import table

#: Total order that numbers the rows of an order, as they have no key of their own.
LINE_ORDER = ("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus")


def lines(spark: SparkSession, sf_dir: str, only: tuple[str, ...] | None = None) -> DataFrame:
    """lineitem with ``line_id``; at most 255 rows to an order. ``only``: these columns of it, the first of LINE_ORDER; rows that agree in them
    share out their numbers in some way, which leaves the set of rows as it is."""
    if only is not None and set(only) != set(LINE_ORDER[: len(only)]):
        raise ValueError(only)
    order = LINE_ORDER if only is None else LINE_ORDER[: len(only)]
    nth = F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*order))
    rows = table(spark, sf_dir, "lineitem")
    rows = (rows if only is None else rows.select("l_orderkey", *order)).withColumn("_nth", nth)
    checked = F.when(F.col("_nth") < 256, F.col("_nth")).otherwise(F.raise_error(F.lit("an order has over 255 lines")).cast("int"))
    return rows.withColumn("line_id", node_id("lineitem", F.col("l_orderkey") * 256 + checked)).drop("_nth")


def edge(src: Column, dst: Column, link: str, solid: bool = True) -> list[Column]:
    return [src.alias("src"), dst.alias("dst"), F.lit(solid).alias("solid"), F.lit(link).alias("link"), F.lit(UNIT).cast("long").alias("w")]


def _prop(path: str, value: Column) -> Column:
    return F.struct(F.lit(path).alias("path"), value.cast("string").alias("value"))


def money(name: str) -> Column:
    return F.col(name).cast("decimal(18,2)")


def day(name: str) -> Column:
    return F.date_format(name, "yyyy-MM-dd")


def object_nodes(rows: DataFrame, type_: str, key: Column, title: Column | None, props: list[Column], parent: Column | None = None, kind: str = "object") -> DataFrame:
    """Fat nodes: properties are nested in the row."""
    return rows.select(
        key.alias("node_id"), F.lit(type_).alias("type"), F.lit(kind).alias("kind"), (F.lit(None) if title is None else title).cast("string").alias("title"),
        F.array(*props).alias("props"), (F.lit(None) if parent is None else parent).cast("long").alias("parent_id"),
    )


def solid_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges of the given direction: nesting of nations and lines, references of the others."""
    get = lambda name: table(spark, sf_dir, name)
    line = lines(spark, sf_dir, LINE_ORDER[:3])  # edges hold no more of a line, and a third of its bytes is shuffled
    of_line = [
        edge(node_id("orders", F.col("l_orderkey")), F.col("line_id"), "in"),
        edge(F.col("line_id"), node_id("part", F.col("l_partkey")), "out"),
        edge(F.col("line_id"), node_id("supplier", F.col("l_suppkey")), "out"),
    ]
    parts = [
        get("nation").select(*edge(node_id("region", F.col("n_regionkey")), node_id("nation", F.col("n_nationkey")), "nest")),
        get("customer").select(*edge(node_id("customer", F.col("c_custkey")), node_id("nation", F.col("c_nationkey")), "ref")),
        get("supplier").select(*edge(node_id("supplier", F.col("s_suppkey")), node_id("nation", F.col("s_nationkey")), "ref")),
        get("orders").select(*edge(node_id("orders", F.col("o_orderkey")), node_id("customer", F.col("o_custkey")), "ref")),
        line.select(F.explode(F.array(*[F.struct(*e) for e in of_line])).alias("e")).select("e.*"),  # one sort of the lines for all three
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def reversed_edges(solid: DataFrame, links: tuple[str, ...] = ("ref", "in", "out")) -> DataFrame:
    """Back edges of the named links. Nesting is never reversed; in this schema no reverse connection exists, so the
    general rules of kwgraph.ocp.back come to the same, which a test holds."""
    return solid.filter(F.col("link").isin(*links)).select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(False).alias("solid"), F.lit("back").alias("link"), "w")


#: Links that have back edges, by policy.
BACK_LINKS = {"none": (), "judicious": ("ref", "in", "out"), "all": ("ref", "in", "out", "nest")}


def with_back_edges(solid: DataFrame, policy: str = "judicious") -> DataFrame:
    links = BACK_LINKS[policy]
    return solid.unionByName(reversed_edges(solid, links)) if links else solid


def commerce_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    get = lambda name: table(spark, sf_dir, name)
    c = F.col
    frames = [
        object_nodes(get("region"), "region", node_id("region", c("r_regionkey")), c("r_name"), [_prop("r_name", c("r_name"))]),
        object_nodes(get("nation"), "nation", node_id("nation", c("n_nationkey")), c("n_name"), [_prop("n_name", c("n_name"))], node_id("region", c("n_regionkey"))),
        object_nodes(get("customer"), "customer", node_id("customer", c("c_custkey")), c("c_name"), [_prop("c_name", c("c_name")), _prop("c_acctbal", money("c_acctbal")), _prop("c_mktsegment", c("c_mktsegment"))]),
        object_nodes(get("supplier"), "supplier", node_id("supplier", c("s_suppkey")), c("s_name"), [_prop("s_name", c("s_name")), _prop("s_acctbal", money("s_acctbal"))]),
        object_nodes(get("part"), "part", node_id("part", c("p_partkey")), c("p_name"), [_prop("p_name", c("p_name")), _prop("p_brand", c("p_brand")), _prop("p_type", c("p_type")), _prop("p_size", c("p_size")), _prop("p_retailprice", money("p_retailprice"))]),
        object_nodes(get("orders"), "orders", node_id("orders", c("o_orderkey")), None, [_prop("o_orderstatus", c("o_orderstatus")), _prop("o_totalprice", money("o_totalprice")), _prop("o_orderdate", day("o_orderdate")), _prop("o_orderpriority", c("o_orderpriority"))]),
        object_nodes(lines(spark, sf_dir), "lineitem", c("line_id"), None, [_prop("l_quantity", money("l_quantity")), _prop("l_returnflag", c("l_returnflag")), _prop("l_linestatus", c("l_linestatus")), _prop("l_shipdate", day("l_shipdate"))], node_id("orders", c("l_orderkey")), "connector"),
    ]
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def commerce(spark: SparkSession, sf_dir: str, policy: str = "judicious") -> Graph:
    """Orders, lines, parts, customers, suppliers, nations and regions. ``policy``: none, judicious or all back edges."""
    return Graph(commerce_nodes(spark, sf_dir), with_back_edges(solid_edges(spark, sf_dir), policy))


def clickstream(spark: SparkSession, sf_dir: str) -> Graph:
    """Events, their user connector, customers and nations."""
    c = F.col
    events, customer, nation = (table(spark, sf_dir, n) for n in ("events", "customer", "nation"))
    solid = events.select(*edge(node_id("events", c("event_id")), node_id("user", c("event_id")), "in"))
    solid = solid.unionByName(events.select(*edge(node_id("user", c("event_id")), node_id("customer", c("user_id")), "out")))
    solid = solid.unionByName(customer.select(*edge(node_id("customer", c("c_custkey")), node_id("nation", c("c_nationkey")), "ref")))
    nodes = object_nodes(events, "events", node_id("events", c("event_id")), None, [_prop("event_type", c("event_type")), _prop("value", money("value"))])
    nodes = nodes.unionByName(object_nodes(events, "user", node_id("user", c("event_id")), None, [_prop("k", F.get_json_object("props", "$.k"))], node_id("events", c("event_id")), "connector"))
    nodes = nodes.unionByName(commerce_nodes(spark, sf_dir).filter(c("type").isin("customer", "nation")))
    del nation
    return Graph(nodes, solid.unionByName(reversed_edges(solid)))


def discourse(spark: SparkSession, sf_dir: str) -> Graph:
    """Documents with their sources and languages, conversations with nested turns and reply links."""
    c = F.col
    docs, turns = table(spark, sf_dir, "documents"), table(spark, sf_dir, "conversations")
    src_key, lang_key = F.crc32(c("source").cast("binary")), F.crc32(c("lang").cast("binary"))
    turn_id = node_id("turn", c("conv_id") * 256 + c("turn"))
    solid = docs.select(*edge(node_id("documents", c("doc_id")), node_id("source", src_key), "ref"))
    solid = solid.unionByName(docs.select(*edge(node_id("documents", c("doc_id")), node_id("language", lang_key), "ref")))
    solid = solid.unionByName(turns.select(*edge(node_id("conversation", c("conv_id")), turn_id, "nest")))
    solid = solid.unionByName(turns.filter("turn > 0").select(*edge(turn_id, turn_id - 1, "ref")))
    nodes = object_nodes(docs, "documents", node_id("documents", c("doc_id")), F.split("text", "\n")[0], [_prop("text", c("text"))])
    for name, key in (("source", src_key), ("lang", lang_key)):
        type_ = {"source": "source", "lang": "language"}[name]
        nodes = nodes.unionByName(object_nodes(docs.select(name).distinct(), type_, node_id(type_, key), c(name), [_prop(name, c(name))]))
    nodes = nodes.unionByName(object_nodes(turns.select("conv_id").distinct(), "conversation", node_id("conversation", c("conv_id")), None, []).withColumn("props", F.array().cast("array<struct<path:string,value:string>>")))
    nodes = nodes.unionByName(object_nodes(turns, "turn", turn_id, None, [_prop("role", c("role")), _prop("text", c("text"))], node_id("conversation", c("conv_id"))))
    return Graph(nodes, solid.unionByName(reversed_edges(solid)))
