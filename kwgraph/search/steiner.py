"""Least weights of trees over word subsets, by dynamic programming as joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.storage import materialize


def subset_costs(edges: DataFrame, seeds: DataFrame, k: int, bound: int, each: int | None = None, counters: list | None = None) -> DataFrame:
    """node, lane, mask, cost: the least weight of a tree rooted at the state that holds the mask's words.

    Each round grows all improved states by one edge and merges states of disjoint masks at one node; rounds end when nothing improves.
    Weights up to ``bound`` count; ``each`` bounds a single word's path. Two parts merged through one edge pay for it twice, and so lose to the
    merge at that edge's end."""
    if k > 8:
        raise ValueError("a table of 2^k subsets is kept per node; k is limited to 8")
    full = (1 << k) - 1
    key = ["node", "lane", "mask"]
    fits = F.col("cost") <= bound if each is None else (F.col("cost") <= bound) & (F.col("cost") <= each * F.bit_count("mask"))
    start = seeds.withColumn("cost", F.col("w").cast("long")).withColumn("mask", F.expr("shiftleft(1, k)")).filter(fits).groupBy(*key).agg(F.min("cost").alias("cost"))
    best = materialize(start, "subset")
    fresh = best
    while True:
        grown = fresh.filter(F.col("mask") != full).join(edges, (F.col("node") == F.col("dst")) & (F.col("lane") == F.col("dst_lane"))).select(F.col("src").alias("node"), F.col("src_lane").alias("lane"), "mask", (F.col("cost") + F.col("w")).alias("cost"))
        other = best.select("node", "lane", F.col("mask").alias("mask2"), F.col("cost").alias("cost2"))
        merged = fresh.join(other, ["node", "lane"]).filter(F.col("mask").bitwiseAND(F.col("mask2")) == 0).select("node", "lane", F.col("mask").bitwiseOR(F.col("mask2")).alias("mask"), (F.col("cost") + F.col("cost2")).alias("cost"))
        step = grown.unionByName(merged).filter(fits).groupBy(*key).agg(F.min("cost").alias("cost"))
        fresh = materialize(step.join(best.select(*key, F.col("cost").alias("old")), key, "left").filter("old is null or cost < old").select(*key, "cost"), "subset")
        if counters is not None:
            counters.append(fresh.count())
        if fresh.isEmpty():
            return best
        best = materialize(best.unionByName(fresh).groupBy(*key).agg(F.min("cost").alias("cost")), "subset")


def min_tree(edges: DataFrame, seeds: DataFrame, k: int, bound: int, counters: list | None = None) -> DataFrame:
    """node, lane, cost of the roots of the cheapest tree that holds all k words (several on ties). A full tree never grows by a further
    edge, so its root has two children; the cheapest is a tree, as parts that overlap pay twice."""
    costs = subset_costs(edges, seeds, k, bound, counters=counters).filter(F.col("mask") == (1 << k) - 1)
    return costs.join(costs.agg(F.min("cost").alias("cost")), "cost").select("node", "lane", "cost")
