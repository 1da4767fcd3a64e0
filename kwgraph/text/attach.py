"""Keyword edges: which nodes hold which group of a query, the most relevant of them if so wished."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kwgraph.text.index import postings_of
from kwgraph.text.query import Query


def hits(nodes: DataFrame, query: Query) -> DataFrame:
    """k, node_id: nodes that hold every word of group k (in type or property names only, for ``?`` groups)."""
    posts = postings_of(nodes, list(query.terms))
    out = None
    for k, group in enumerate(query.groups):
        own = posts.filter(F.col("term").isin(list(group.terms)))
        if group.structure:
            own = own.filter("field = 'structure'")
        full = own.groupBy("node_id").agg(F.count_distinct("term").alias("n")).filter(F.col("n") == len(group.terms)).select(F.lit(k).alias("k"), "node_id")
        out = full if out is None else out.unionByName(full)
    return out


def keyword_edges(nodes: DataFrame, query: Query, cost: int = 0) -> DataFrame:
    """k, node_id, w for every hit, all at the same cost."""
    return hits(nodes, query).withColumn("w", F.lit(cost).cast("long"))


def top_n(scored: DataFrame, n: int) -> DataFrame:
    """Of scored hits (k, node_id, score) the n best per group; Spark limits each partition first."""
    order = Window.partitionBy("k").orderBy(F.desc("score"), "node_id")
    return scored.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= n).drop("rank")
