"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def average_precision(ranked: DataFrame, qrels: DataFrame) -> DataFrame:
    """qid, ap of ranked(qid, canon, rank) against qrels(qid, canon, rel); queries without relevant answers are left out."""
    good = qrels.filter("rel > 0").select("qid", "canon", F.lit(1).alias("hit")).distinct()
    total = good.groupBy("qid").agg(F.count(F.lit(1)).alias("total"))
    judged = ranked.join(good, ["qid", "canon"], "left").withColumn("hit", F.coalesce("hit", F.lit(0)))
    so_far = F.sum("hit").over(Window.partitionBy("qid").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0))
    gain = judged.withColumn("p", F.when(F.col("hit") == 1, so_far / F.col("rank")).otherwise(0.0))
    sums = gain.groupBy("qid").agg(F.sum(F.round("p", 9)).alias("s"))
    return total.join(sums, "qid", "left").select("qid", F.round(F.coalesce("s", F.lit(0.0)) / F.col("total"), 6).alias("ap"))


def mean_average_precision(ranked: DataFrame, qrels: DataFrame) -> DataFrame:
    return average_precision(ranked, qrels).agg(F.round(F.avg("ap"), 6).alias("map"), F.count(F.lit(1)).alias("queries"))


def precision_recall(ranked: DataFrame, qrels: DataFrame, n: int) -> DataFrame:
    """qid, precision and recall of the first n."""
    good = qrels.filter("rel > 0").select("qid", "canon").distinct()
    hits = ranked.filter(F.col("rank") <= n).join(good, ["qid", "canon"], "left_semi").groupBy("qid").agg(F.count(F.lit(1)).alias("hits"))
    total = good.groupBy("qid").agg(F.count(F.lit(1)).alias("total"))
    return total.join(hits, "qid", "left").select("qid", F.round(F.coalesce("hits", F.lit(0)) / n, 6).alias("precision"), F.round(F.coalesce("hits", F.lit(0)) / F.col("total"), 6).alias("recall"))


def missed(truth: DataFrame, got: DataFrame, keys: tuple[str, ...] = ("root", "canon")) -> DataFrame:
    """Completeness: answers of ``truth`` that ``got`` lacks, and how many there are."""
    once = truth.select(*keys).distinct()
    lost = once.join(got.select(*keys).distinct(), list(keys), "left_anti").agg(F.count(F.lit(1)).alias("missed"))
    return lost.crossJoin(once.agg(F.count(F.lit(1)).alias("total")))  # two single rows


def rank_correlation(answers: DataFrame, one: str, two: str) -> DataFrame:
    """Spearman's correlation of two orders (mean ranks of ties): 0 without answers, NaN where an order has one rank only."""
    def mean_rank(c: str):
        least = F.rank().over(Window.orderBy(c))
        return least + (F.count(F.lit(1)).over(Window.partitionBy(c)) - 1) / 2.0

    together = F.try_divide(F.covar_pop("a", "b"), F.sqrt(F.var_pop("a") * F.var_pop("b")))  # corr() fails on a constant
    known = F.coalesce(together, F.when(F.count(F.lit(1)) > 0, F.lit(float("nan"))), F.lit(0.0))
    return answers.select(mean_rank(one).alias("a"), mean_rank(two).alias("b")).agg(F.round(known, 4).alias("spearman"), F.count(F.lit(1)).alias("n"))


def delays(spark: SparkSession, results: Iterable) -> DataFrame:
    """step, seconds between one result and the next: the first row is the initial delay, the last the time to end."""
    rows, last = [], time.perf_counter()
    n = 0
    for n, _ in enumerate(results, 1):  # noqa: B007
        now = time.perf_counter()
        rows.append((n, round(now - last, 3)))
        last = now
    rows.append((n + 1, round(time.perf_counter() - last, 3)))
    return spark.createDataFrame(rows, "step long, seconds double")
