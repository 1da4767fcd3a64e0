"""Connected components of a link table, by alternating star contractions on narrow tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.storage import materialize


def components(links: DataFrame) -> DataFrame:
    """node, root (the smallest node reachable) for every node of ``links(a, b)``.

    Large-star and small-star steps alternate until nothing changes; each is an aggregation with partial minima and a
    join, its result a written table. Every node ends up linked to its root alone; only counters reach the driver."""
    edges = materialize(links.filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "links")
    while True:
        # Large star: each node's larger neighbours are hung on its smallest neighbour (or itself).
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        # Small star: each node's smaller neighbours, and the node, are hung on the smallest of them.
        large = materialize(large, "large_star")
        least = large.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n"))
        small = large.join(least, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
        small = materialize(small.filter("u <> v").distinct(), "small_star")
        roots = small.select(F.col("v").alias("u")).distinct()
        if small.join(roots, "u", "left_semi").isEmpty() and small.groupBy("u").count().filter("count > 1").isEmpty():
            return small.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots.select(F.col("u").alias("node"), F.col("u").alias("root")))
        edges = small
