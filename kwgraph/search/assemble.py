"""Answers from paths that meet: joined word by word on the root, tested as trees while they grow."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kwgraph.search.reach import few
from kwgraph.storage import materialize


def path_edges(path: Column) -> Column:
    """Consecutive pairs of a node array as structs (src, dst)."""
    n = F.size(path)
    return F.arrays_zip(F.slice(path, 1, n - 1).alias("src"), F.slice(path, 2, n - 1).alias("dst"))


def is_answer(nodes: Column, edges: Column, first_steps: Column) -> Column:
    """A tree (one edge fewer than nodes, all joined at the root by construction) whose root has two children."""
    return (F.size(edges) == F.size(nodes) - 1) & (F.size(first_steps) >= 2)


def meet(paths: DataFrame, k: int, two_children: bool = True, by: tuple[str, ...] = ()) -> DataFrame:
    """root, lane, nodes, edges, height, weight of all answers made of one path per word.

    One equi-join on (head, lane) per further word; a union that is no tree is dropped at once, as adding paths never makes it
    one. ``height`` is the longest path, ``weight`` the sum over distinct edges, added by weigh(). ``by`` names further columns of ``paths`` that must agree (query ids)."""
    at = ["root", "lane", *by]

    def one(i: int) -> DataFrame:
        steps = path_edges(F.col("path"))
        return paths.filter(F.col("k") == i).select(F.col("head").alias("root"), "lane", *by, F.col("path").alias(f"path{i}"), steps.alias(f"steps{i}"), F.col("len").alias(f"len{i}"))

    acc = one(0).select(*at, F.col("path0").alias("nodes"), F.col("steps0").alias("edges"), F.array(F.element_at("path0", 2)).alias("firsts"), F.col("len0").alias("height"))
    for i in range(1, k):
        both = acc.join(one(i), at)
        both = both.select(
            *at, F.array_union("nodes", f"path{i}").alias("nodes"), F.array_union("edges", f"steps{i}").alias("edges"),
            F.array_union("firsts", F.array(F.element_at(f"path{i}", 2))).alias("firsts"), F.greatest("height", f"len{i}").alias("height"),
        )
        acc = both.filter(F.size("edges") == F.size("nodes") - 1)
    found = acc.filter(is_answer(F.col("nodes"), F.col("edges"), F.col("firsts"))) if two_children else acc
    return found.select(*at, "nodes", "edges", "height")


def weigh(answers: DataFrame, edges: DataFrame, kw: DataFrame) -> DataFrame:
    """Adds ``weight``: the sum of the tree's edge weights, keyword edges included."""
    keyed = answers.withColumn("_key", F.xxhash64("root", "lane", F.array_sort("edges")))
    flat = keyed.select("_key", F.explode("edges").alias("e")).select("_key", F.col("e.src").alias("src"), F.col("e.dst").alias("dst"))
    flat = materialize(flat, "answer_edges")
    wanted = flat.select("src", "dst").distinct()
    wanted = few(wanted, wanted.count())  # of all edges only those of answers are shuffled
    plain = edges.join(wanted, ["src", "dst"], "left_semi").groupBy("src", "dst").agg(F.min("w").alias("w"))
    words = kw.select(F.col("node_id").alias("src"), (-1 - F.col("k")).cast("long").alias("dst"), F.col("w").cast("long").alias("w"))
    total = flat.join(plain.unionByName(words), ["src", "dst"]).groupBy("_key").agg(F.sum("w").alias("weight"))
    return keyed.join(total, "_key").drop("_key")


def strip_keywords(answers: DataFrame) -> DataFrame:
    """Drops keyword nodes and their edges; ``match`` keeps which node holds which word."""
    return answers.withColumns({
        "match": F.transform(F.filter("edges", lambda e: e["dst"] < 0), lambda e: F.struct((-1 - e["dst"]).cast("int").alias("k"), e["src"].alias("node_id"))),
        "nodes": F.filter("nodes", lambda n: n >= 0),
        "edges": F.filter("edges", lambda e: e["dst"] >= 0),
    })


def canon(edges: Column, root: Column) -> Column:
    """One string for a tree whatever the directions of its edges; a single node is its id."""
    pair = lambda e: F.concat_ws("-", F.least(e["src"], e["dst"]).cast("string"), F.greatest(e["src"], e["dst"]).cast("string"))
    return F.when(F.size(edges) == 0, root.cast("string")).otherwise(F.concat_ws("|", F.array_sort(F.array_distinct(F.transform(edges, pair)))))


def as_rows(answers: DataFrame) -> DataFrame:
    """root, height, weight, canon of stripped answers, for comparison and display."""
    cols = ["root", "height"] + (["weight"] if "weight" in answers.columns else [])
    return strip_keywords(answers).withColumn("canon", canon(F.col("edges"), F.col("root"))).select(*cols, "canon")
