"""Query-dependent weights of keyword edges, their normalisation to the scale of static ones, and neighbourhood estimates."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kwgraph.graph import UNIT
from kwgraph.search.reach import distance_field
from kwgraph.storage import materialize


def to_cost(scored: DataFrame, method: str = "minmax", low: int = UNIT, high: int = 4 * UNIT, by: tuple[str, ...] = ("k",)) -> DataFrame:
    """Scores (higher is better) to costs ``w`` between low and high: linear between extremes, by rank, or by quartile."""
    over = Window.partitionBy(*by)
    if method == "minmax":
        best, worst = F.max("score").over(over), F.min("score").over(over)
        share: Column = F.when(best == worst, F.lit(0.0)).otherwise((best - F.col("score")) / (best - worst))
    elif method == "rank":
        share = F.percent_rank().over(over.orderBy(F.desc("score")))
    elif method == "quantile":
        share = (F.ntile(4).over(over.orderBy(F.desc("score"), "node_id")) - 1) / F.lit(3.0)
    else:
        raise ValueError(method)
    return scored.withColumn("w", F.round(low + share * (high - low)).cast("long"))


def keyword_edges(hits: DataFrame, scores: DataFrame, method: str = "minmax", low: int = UNIT, high: int = 4 * UNIT) -> DataFrame:
    """k, node_id, w, score: relevance of each hit to the whole query, as a cost on the keyword edge only."""
    joined = hits.join(scores, "node_id", "left").withColumn("score", F.coalesce("score", F.lit(-100.0)))
    return to_cost(joined, method, low, high).select("k", "node_id", "w", "score")


def neighbourhood(edges: DataFrame, hits: DataFrame, posts: DataFrame, words: list[str], radius: int = 2 * UNIT, decay: int = UNIT, towards: str = "leaf") -> DataFrame:
    """k, node_id, score from the words around each hit, discounted by static distance.

    ``leaf``: what the hit reaches within ``radius``; ``root``: what reaches the hit. The score is the logarithm of one plus the
    discounted occurrences of all query words."""
    start = hits.select("k", "node_id").distinct()
    seeds = start.select(F.col("node_id").alias("k"), F.col("node_id").alias("node"), F.lit(0).alias("lane"), F.lit(0).cast("long").alias("w")).distinct()
    plain = edges.select("src", F.lit(0).alias("src_lane"), "dst", F.lit(0).alias("dst_lane"), "w")
    ball = materialize(distance_field(plain, seeds, radius, forward=towards == "leaf"), "ball")
    tf = posts.filter(F.col("term").isin(words) & (F.col("field") != "structure")).groupBy(F.col("node_id").alias("node")).agg(F.sum("tf").alias("tf"))
    mass = ball.join(tf, "node").groupBy(F.col("k").alias("node_id")).agg(F.sum(F.round(F.col("tf") * F.exp(-F.col("d") / F.lit(float(decay))), 6)).alias("mass"))
    return start.join(mass, "node_id", "left").select("k", "node_id", F.round(F.log(1 + F.coalesce("mass", F.lit(0.0))), 6).alias("score"))
