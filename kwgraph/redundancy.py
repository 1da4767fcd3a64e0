"""Redundant relations: detection by containment, and what to do about them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def mutual(pairs: DataFrame) -> DataFrame:
    """a < b of pairs stored in both directions; one aggregation, no self-join."""
    both = pairs.select(F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi"), (F.col("a") < F.col("b")).alias("up"))
    found = both.groupBy("lo", "hi").agg(F.max("up").alias("up"), F.max(~F.col("up")).alias("down")).filter("up and down")
    return found.select(F.col("lo").alias("a"), F.col("hi").alias("b"))


def inverse_types(one: DataFrame, two: DataFrame, threshold: float = 0.95) -> DataFrame:
    """Whether two relations (a, b, name) mirror each other: each contained in the other's reverse to the threshold."""
    keyed = one.select("a", "b", F.lit(1).alias("side"), "name").unionByName(two.select(F.col("b").alias("a"), F.col("a").alias("b"), F.lit(2).alias("side"), "name"))
    each = keyed.groupBy("a", "b").agg(F.max((F.col("side") == 1).cast("int")).alias("s1"), F.max((F.col("side") == 2).cast("int")).alias("s2"), F.max(F.when(F.col("side") == 1, F.col("name"))).alias("n1"), F.max(F.when(F.col("side") == 2, F.col("name"))).alias("n2"))
    sums = each.agg(F.max("n1").alias("name1"), F.max("n2").alias("name2"), F.sum(F.col("s1") * F.col("s2")).alias("both"), F.sum("s1").alias("c1"), F.sum("s2").alias("c2"))
    return sums.select("name1", "name2", F.col("both").alias("pairs"), F.round(F.col("both") / F.col("c1"), 6).alias("ratio1"), F.round(F.col("both") / F.col("c2"), 6).alias("ratio2"), ((F.col("both") >= threshold * F.col("c1")) & (F.col("both") >= threshold * F.col("c2"))).alias("inverse"))


def implied(direct: DataFrame, first: DataFrame, second: DataFrame, threshold: float = 0.95) -> DataFrame:
    """Whether direct pairs (a, b) follow from the route first(a, m), second(m, b)."""
    route = first.join(second, "m").select("a", "b").distinct().withColumn("hit", F.lit(1))
    counts = direct.select("a", "b").distinct().join(route, ["a", "b"], "left").agg(F.count(F.lit(1)).alias("direct"), F.coalesce(F.sum("hit"), F.lit(0)).cast("long").alias("covered"))
    return counts.withColumn("implied", F.col("covered") >= threshold * F.col("direct"))


def apply(relations: DataFrame, merge: dict[str, str]) -> DataFrame:
    """relations(a, b, name) with each relation named in ``merge`` turned round and folded into the other: one connector serves both directions."""
    out = relations
    for name, into in merge.items():
        folds = F.col("name") == name
        out = out.select(F.when(folds, F.col("b")).otherwise(F.col("a")).alias("a"), F.when(folds, F.col("a")).otherwise(F.col("b")).alias("b"), F.when(folds, F.lit(into)).otherwise(F.col("name")).alias("name"))
    return out.distinct()
