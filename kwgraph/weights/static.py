"""Query-independent weights: prestige of nodes, strength of edges; all in micro-units."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.graph import UNIT


def degrees(edges: DataFrame, only: DataFrame | None = None) -> DataFrame:
    """node_id, n_in, n_out in one aggregation over both ends. ``only(node_id)``: of these nodes."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("dst").alias("n"), F.lit(1).alias("i"), F.lit(0).alias("o")), F.struct(F.col("src").alias("n"), F.lit(0).alias("i"), F.lit(1).alias("o")))).alias("x"))
    if only is not None:
        ends = ends.withColumn("node_id", F.col("x.n")).join(only, "node_id", "left_semi")
    return ends.groupBy(F.col("x.n").alias("node_id")).agg(F.sum("x.i").alias("n_in"), F.sum("x.o").alias("n_out"))


def incident(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """The edges with an end among ``nodes(node_id)``, which are different, in one pass."""
    ends = [nodes.select(F.col("node_id").alias(c), F.lit(True).alias(f"_{c}")) for c in ("src", "dst")]
    return edges.join(ends[0], "src", "left").join(ends[1], "dst", "left").filter("_src or _dst").select(*edges.columns)


def nodes(edges: DataFrame, scheme: str = "prestige", only: DataFrame | None = None) -> DataFrame:
    """node_id, w. prestige: much referenced nodes are cheap; exclusive: hubs are dear; uniform: one unit."""
    return weighted(degrees(edges, only), scheme)


def weighted(d: DataFrame, scheme: str) -> DataFrame:
    """node_id, w from the degrees of nodes."""
    form = {"prestige": 1 / (1 + F.log2(1 + F.col("n_in"))), "exclusive": F.log2(2 + F.col("n_in") + F.col("n_out")), "uniform": F.lit(1.0)}[scheme]
    return d.select("node_id", F.round(form * UNIT).cast("long").alias("w"))


def edge_weights(edges: DataFrame) -> DataFrame:
    """Edges with w by connection strength: the more edges of one link a node has, the weaker each."""
    fan = edges.groupBy("src", "link").agg(F.count(F.lit(1)).alias("fan"))
    return edges.drop("w").join(fan, ["src", "link"]).withColumn("w", F.round(F.log2(1.0 + F.col("fan")) * UNIT).cast("long")).drop("fan")
