"""Baselines by name: each takes lane edges, keyword edges, words and a bound, and returns root, height, canon."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.search import answers as A
from kwgraph.search import assemble
from kwgraph.search.reach import few
from kwgraph.storage import materialize

#: What each baseline stands for.
NAMES = {
    "b1": "shortest-path meet", "b2": "partition and spawn, height within factor two", "b3": "all paths without parking", "b4": "strong undirected",
    "b5": "pattern first", "b6": "whole documents", "b7": "weight only", "b8": "prestige without text", "b9": "universal relation",
}


def run(name: str, edges: DataFrame, plain: DataFrame, kw: DataFrame, k: int, bound: int) -> DataFrame:
    """Answers of b1, b3, b4, b7 or b8 (b2 is an enumerator, the others don't search the graph; see their queries)."""
    if name == "b1":
        return assemble.as_rows(A.by_shortest_paths(edges, kw, k, bound))
    if name == "b3":
        return assemble.as_rows(A.by_all_paths(edges, kw, k, bound))
    if name == "b4":
        rows = A.undirected_rows(A.undirected(plain, kw, k, bound, strong=True))
        return rows.select(F.lit(None).cast("long").alias("root"), "n_edges", "canon").withColumnRenamed("n_edges", "height")
    if name == "b7":
        found = assemble.weigh(A.by_parked_paths(edges, kw, k, bound), plain, kw)
        return assemble.as_rows(found).select("root", F.col("weight").alias("height"), "canon")
    if name == "b8":
        from kwgraph.weights.static import nodes

        found = materialize(assemble.as_rows(A.by_parked_paths(edges, kw, k, bound)), "answers")
        roots = found.select(F.col("root").alias("node_id")).distinct()
        return found.join(nodes(plain, only=few(roots, roots.count())).select(F.col("node_id").alias("root"), "w"), "root").select("root", (F.col("height") + F.col("w")).alias("height"), "canon")
    raise ValueError(f"unknown baseline {name}")
