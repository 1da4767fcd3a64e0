"""Graphs from triples: an object that is a subject elsewhere is a node, any other is a property of its subject."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def build_graph(triples: DataFrame) -> tuple[DataFrame, DataFrame]:
    """nodes(node, props) and edges(src, dst, link) of ``triples(s, p, o)``."""
    subjects = triples.select(F.col("s").alias("o")).distinct()
    links = triples.join(subjects, "o", "left_semi").select(F.col("s").alias("src"), F.col("o").alias("dst"), F.col("p").alias("link"))
    facts = triples.join(subjects, "o", "left_anti").groupBy("s").agg(F.array_sort(F.collect_list(F.struct(F.col("p").alias("path"), F.col("o").alias("value")))).alias("props"))
    nodes = triples.select("s").distinct().join(facts, "s", "left").withColumnRenamed("s", "node")
    return nodes, links
