"""Patterns of answers: their trees of types as one canonical string, and navigation along them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kwgraph.ids import type_of


def of(stripped: DataFrame) -> DataFrame:
    """Adds ``pattern``: type(child, child, ...) from the root, children sorted, so that isomorphic trees share a string.

    Strings are built from the leaves up inside each row: a pass over the answer's few nodes for each of its edges, which no height
    exceeds; no shuffle."""
    def grown(names: Column) -> Column:
        """names: map node -> string of its subtree as known so far."""
        def one(n: Column) -> Column:
            kids = F.array_sort(F.transform(F.filter("edges", lambda e: e["src"] == n), lambda e: names[e["dst"]]))
            return F.when(F.size(kids) == 0, type_of(n)).otherwise(F.concat(type_of(n), F.lit("("), F.concat_ws(",", kids), F.lit(")")))

        return F.map_from_arrays("nodes", F.transform("nodes", one))

    leaves = F.map_from_arrays("nodes", F.transform("nodes", lambda n: type_of(n)))
    out = stripped.withColumn("_names", F.aggregate("edges", leaves, lambda names, _: grown(names)))
    return out.withColumn("pattern", F.col("_names")[F.col("root")]).drop("_names")


def next_best(ranked: DataFrame, seen: DataFrame) -> DataFrame:
    """The best answer not in ``seen(canon)``."""
    return ranked.join(seen.select("canon"), "canon", "left_anti").orderBy("score", "canon").limit(1)


def next_of_pattern(ranked: DataFrame, seen: DataFrame, pattern: str, include: list[int] | None = None) -> DataFrame:
    """The best unseen answer of a pattern that has all the given nodes."""
    own = ranked.filter(F.col("pattern") == pattern)
    for n in include or []:
        own = own.filter(F.array_contains("nodes", F.lit(n)))
    return next_best(own, seen)


def next_new_pattern(ranked: DataFrame, seen: DataFrame, exclude: list[str] | None = None) -> DataFrame:
    """The best answer of a pattern not shown yet, without nodes of the excluded types."""
    shown = ranked.join(seen.select("canon"), "canon", "left_semi").select("pattern").distinct()
    fresh = exclude_types(ranked, exclude or []).join(shown, "pattern", "left_anti")
    return fresh.orderBy("score", "canon").limit(1)


def exclude_types(ranked: DataFrame, types: list[str]) -> DataFrame:
    """Answers without nodes of the types."""
    return ranked.filter(~F.exists("nodes", lambda n: type_of(n).isin(types))) if types else ranked


def summary(ranked: DataFrame) -> DataFrame:
    """Counts per pattern, per root type, and in all."""
    typed = ranked.withColumn("root_type", type_of(F.col("root")))
    return typed.groupingSets([[F.col("root_type"), F.col("pattern")], [F.col("root_type")], []], F.col("root_type"), F.col("pattern")).agg(F.count(F.lit(1)).alias("n"), F.min("height").alias("least"))


def first_per_pattern(ranked: DataFrame) -> DataFrame:
    nth = F.row_number().over(Window.partitionBy("pattern").orderBy("score", "canon"))
    return ranked.withColumn("_nth", nth).filter("_nth = 1").drop("_nth")
