"""Exact duplicates by skew-safe combining.

Three stages, each grouping by digest *and* full normalised text, so that equal digests never decide
alone: (1) Spark's partial aggregate removes copies inside each task; (2) salted digest groups are
merged, so that a group holding a third of all rows is spread over ``salts`` tasks; (3) the salt winners
are combined globally. What is then attached to the documents is narrow (digests and ids); a group that holds over one in 512 of all rows
is dealt over several tasks in that join too.

Null text counts as empty; empty texts form one group. Ties and repeated rows: the smallest id stays,
and every row that carries that id is marked kept. A null id is never the one that stays unless the whole
group has none. Extra columns of the input are ignored. An empty table gives an empty result; texts of any length are compared whole.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kwgraph.llm.common import SPACE_CLASS, hot_keys, spread_join, text_or_empty
from kwgraph.storage import materialize


def normalised(text: Column) -> Column:
    return F.regexp_replace(text, SPACE_CLASS + "+", " ")


def winners(docs: DataFrame, digest: Callable[[Column], Column], salts: int) -> DataFrame:
    """One row per distinct text: digest, norm, keep_id, group_size."""
    texts = docs.select("doc_id", normalised(text_or_empty()).alias("norm")).withColumn("digest", digest(F.col("norm")))
    salted = (
        texts.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(salts)))
        .groupBy("digest", "salt", "norm")
        .agg(F.min("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    )
    return salted.groupBy("digest", "norm").agg(F.min("keep_id").alias("keep_id"), F.sum("group_size").alias("group_size"))


def exact_groups(docs: DataFrame, digest: Callable[[Column], Column] = F.xxhash64, salts: int = 16, sha: Callable[[Column], Column] = lambda c: F.sha2(c, 256)) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for every row of ``docs(doc_id, text)``.

    Rows find their group by digest and SHA-256. Different texts that share both are told apart by a join on the full text; that branch is
    planned only if such a pair exists (``digest`` and ``sha`` may be weak, as in the tests)."""
    won = winners(docs, digest, salts)
    won = materialize(won.select("digest", sha(F.col("norm")).alias("sha"), "keep_id", "group_size"), "winners")
    clash = won.groupBy("digest", "sha").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("digest", "sha")
    rows = docs.select("doc_id", normalised(text_or_empty()).alias("norm"))
    rows = rows.select("doc_id", digest(F.col("norm")).alias("digest"), sha(F.col("norm")).alias("sha"), "norm")
    hot = hot_keys(won.groupBy("digest").agg(F.sum("group_size").alias("group_size")), "digest", "group_size", won.agg(F.coalesce(F.sum("group_size"), F.lit(0))).first()[0])
    if clash.isEmpty():
        joined = spread_join(rows.drop("norm"), won, ["digest", "sha"], "doc_id", hot)
    else:
        clash = materialize(clash, "clash")
        full = winners(docs, digest, salts).withColumn("sha", sha(F.col("norm"))).join(clash, ["digest", "sha"], "left_semi")
        plain = spread_join(rows.drop("norm").join(clash, ["digest", "sha"], "left_anti"), won, ["digest", "sha"], "doc_id", hot)
        joined = plain.unionByName(rows.join(clash, ["digest", "sha"], "left_semi").join(full, ["digest", "sha", "norm"]).drop("norm"))
    return joined.select(
        "doc_id", "keep_id", F.col("group_size").cast("long").alias("group_size"),
        F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), F.col("sha").alias("text_sha256"),
    )


def drop_exact(docs: DataFrame) -> DataFrame:
    """Pipeline stage: the documents that stay, with their columns as they were. Identical repeats of a row stay once; of rows that share
    an id but not the text, each is judged by its own text; rows with a null id stay as they are."""
    kept = exact_groups(docs.select("doc_id", "text")).filter("kept and doc_id is not null").select("doc_id", F.col("text_sha256").alias("__sha")).distinct()
    named = docs.withColumn("__sha", F.sha2(normalised(text_or_empty()), 256)).join(kept, ["doc_id", "__sha"], "left_semi")
    return named.dropDuplicates(["doc_id", "__sha"]).select(*docs.columns).unionByName(docs.filter("doc_id is null"))
