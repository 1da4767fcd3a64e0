"""Two-child roots where all shortest paths leave by one edge: the cheapest exchange of one path for one with another first step."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kwgraph.search.reach import distance_field


def first_steps(edges: DataFrame, seeds: DataFrame, bound: int) -> DataFrame:
    """k, node, lane, first, cost: for each state and word the least cost through each first step; a word on the state itself is
    the step -1-k."""
    dist = distance_field(edges, seeds, bound)
    onward = edges.join(dist, (F.col("dst") == F.col("node")) & (F.col("dst_lane") == F.col("lane")))
    through = onward.select("k", F.col("src").alias("node"), F.col("src_lane").alias("lane"), F.col("dst").alias("first"), (F.col("w") + F.col("d")).alias("cost"))
    here = seeds.select("k", "node", "lane", (-1 - F.col("k")).cast("long").alias("first"), F.col("w").cast("long").alias("cost"))
    every = through.unionByName(here).filter(F.col("cost") <= bound)
    return every.groupBy("k", "node", "lane", "first").agg(F.min("cost").alias("cost"))


def two_child(edges: DataFrame, seeds: DataFrame, k: int, bound: int) -> DataFrame:
    """node, lane, height, repaired: per potential root the least height of k paths with two different first steps.

    Walk-level: it bounds the height of the root's answers from below and is met where the paths don't cross."""
    steps = first_steps(edges, seeds, bound)
    order = Window.partitionBy("k", "node", "lane").orderBy("cost", "first")
    ranked = steps.withColumn("best", F.first(F.struct("cost", "first")).over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    word = ranked.groupBy("k", "node", "lane").agg(F.min("best").alias("best"), F.min(F.when(F.col("first") != F.col("best.first"), F.col("cost"))).alias("other"))
    state = word.groupBy("node", "lane").agg(F.collect_list(F.struct("k", F.col("best.cost").alias("c"), F.col("best.first").alias("f"), "other")).alias("ws")).filter(F.size("ws") == k)
    top = F.array_max(F.transform("ws", lambda w: w["c"]))
    exchanged = F.transform(F.filter("ws", lambda w: w["other"].isNotNull()), lambda w: F.greatest(w["other"], F.coalesce(F.array_max(F.transform(F.filter("ws", lambda v: v["k"] != w["k"]), lambda v: v["c"])), F.lit(0).cast("long"))))
    apart = F.size(F.array_distinct(F.transform("ws", lambda w: w["f"]))) >= 2
    out = state.select("node", "lane", F.when(apart, top).otherwise(F.array_min(exchanged)).alias("height"), (~apart).alias("repaired"))
    return out.filter("height is not null")
