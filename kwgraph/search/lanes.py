"""Lanes: the rule that a path leaves a connector by the kind of edge it entered by, compiled into the edges.

Every connector has a solid lane (0) and a back lane (1); objects have lane 0 only. An edge joins the lanes its kind allows,
so a search never tests the rule again. The identity of a node for cycle, tree and duplicate tests stays its id.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kwgraph.ids import ORDINAL, SHIFT

#: Types of connectors in the graphs of the given tables.
CONNECTORS = ("lineitem", "user", "supplies", "supplied_by")


def is_connector(col: Column) -> Column:
    return F.shiftright(col, SHIFT).isin([ORDINAL[t] for t in CONNECTORS])


def split_connectors(edges: DataFrame, connector=is_connector, lanes: bool = True) -> DataFrame:
    """src, src_lane, dst, dst_lane, solid, w. With ``lanes`` off all nodes have lane 0 (mixed traversal)."""
    lane = lambda c: F.when(connector(F.col(c)) & ~F.col("solid"), F.lit(1)).otherwise(F.lit(0)) if lanes else F.lit(0)
    return edges.select("src", lane("src").alias("src_lane"), "dst", lane("dst").alias("dst_lane"), "solid", "w")


def symmetric(edges: DataFrame) -> DataFrame:
    """Each edge in both directions, one lane: for undirected and strong answers."""
    both = edges.select("src", "dst", "w").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
    return both.groupBy("src", "dst").agg(F.min("w").alias("w")).select("src", F.lit(0).alias("src_lane"), "dst", F.lit(0).alias("dst_lane"), F.lit(True).alias("solid"), "w")


def seed_lanes(kw: DataFrame, connector=is_connector) -> DataFrame:
    """kw_edges(k, node_id, w) as search seeds; a keyword on a connector may be reached in either lane."""
    lanes = F.when(connector(F.col("node_id")), F.array(F.lit(0), F.lit(1))).otherwise(F.array(F.lit(0)))
    return kw.select("k", F.col("node_id").alias("node"), F.explode(lanes).alias("lane"), "w")
