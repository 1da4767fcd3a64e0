"""Checks of the structural assumptions and laws of a graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.graph import Graph
from kwgraph.search.lanes import is_connector


def dangling(refs: DataFrame, ids: DataFrame, ref: str = "dst", key: str = "node_id") -> DataFrame:
    """References without a target."""
    return refs.join(ids.select(F.col(key).alias(ref)), ref, "left_anti")


def drop_sterile(edges: DataFrame) -> DataFrame:
    """Edges without those into connectors that lead nowhere."""
    fertile = edges.filter("solid").select(F.col("src").alias("dst")).distinct()
    into = edges.filter(is_connector(F.col("dst")) & F.col("solid"))
    return edges.join(into.select("src", "dst").join(fertile, "dst", "left_anti"), ["src", "dst"], "left_anti")


def assumptions(g: Graph) -> DataFrame:
    """Counts that must be zero: connectors without parent, connectors directly under connectors, edges to unknown nodes."""
    parentless = g.nodes.filter("kind = 'connector' and parent_id is null").agg(F.count(F.lit(1)).alias("parentless_connectors"))
    chained = g.edges.filter(is_connector(F.col("src")) & is_connector(F.col("dst"))).agg(F.count(F.lit(1)).alias("connector_in_connector"))
    lost = dangling(g.edges.select("dst"), g.nodes).agg(F.count(F.lit(1)).alias("dangling"))
    return parentless.crossJoin(chained).crossJoin(lost)  # three single rows


def connector_law(edges: DataFrame) -> DataFrame:
    """Connectors that break the law: one incoming solid edge; exactly one outgoing back edge if any comes in by a back edge, else none."""
    ends = edges.filter(is_connector(F.col("dst"))).select(F.col("dst").alias("c"), F.when(F.col("solid"), "si").otherwise("bi").alias("e"))
    ends = ends.unionByName(edges.filter(is_connector(F.col("src")) & ~F.col("solid")).select(F.col("src").alias("c"), F.lit("bo").alias("e")))
    counts = ends.groupBy("c").agg(*[F.sum((F.col("e") == x).cast("int")).alias(x) for x in ("si", "bi", "bo")])
    bad = counts.filter("si <> 1 or (bi > 0 and bo <> 1) or (bi = 0 and bo <> 0)")
    return bad.agg(F.count(F.lit(1)).alias("violations"))
