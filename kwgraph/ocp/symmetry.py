"""Symmetry of a relation within one type."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def detect(pairs: DataFrame, name: str, threshold: float = 0.95, declared: dict[str, bool] | None = None) -> DataFrame:
    """name, pairs, mirrored, symmetric: symmetric if the share of (a, b) with (b, a) reaches the threshold; a declaration decides."""
    once = pairs.select("a", "b").distinct()
    back = once.select(F.col("b").alias("a"), F.col("a").alias("b"), F.lit(1).alias("hit"))
    counts = once.join(back, ["a", "b"], "left").agg(F.count(F.lit(1)).alias("pairs"), F.coalesce(F.sum("hit"), F.lit(0)).cast("long").alias("mirrored"))
    said = (declared or {}).get(name)
    flag = F.lit(said) if said is not None else F.col("mirrored") >= threshold * F.col("pairs")
    return counts.select(F.lit(name).alias("name"), "pairs", "mirrored", flag.alias("symmetric"))
