"""Ranking of answers: language-model value of their pooled text, static weight, both combined; diversification."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kwgraph.storage import materialize
from kwgraph.text import lm


def answer_lm(stripped: DataFrame, posts: DataFrame, lengths: DataFrame, totals: DataFrame, words: list[str], alpha: float = 0.6, mu: float = 10.0) -> DataFrame:
    """canon, lm_value: the texts of all nodes of an answer, concatenated field by field and scored as one text.

    ``lengths``: node_id, field, field_len of every node, with or without words of the query. The value is alpha of the title's model
    and the rest of the content's; each node counts once in an answer."""
    used = ("title", "content")
    each = stripped.select("canon", F.explode("nodes").alias("node_id")).distinct()
    own = posts.filter(F.col("field").isin(*used) & F.col("term").isin(words))
    sizes = each.join(lengths.filter(F.col("field").isin(*used)), "node_id", "left").groupBy("canon").agg(*[F.coalesce(F.sum(F.when(F.col("field") == f, F.col("field_len"))), F.lit(0)).alias(f"len_{f}") for f in used])
    cells = [(f, i, w) for f in used for i, w in enumerate(words)]
    counts = each.join(own, "node_id").groupBy("canon").agg(*[F.sum(F.when((F.col("field") == f) & (F.col("term") == w), F.col("tf")).otherwise(0)).alias(f"tf_{f}_{i}") for f, i, w in cells])
    pooled = sizes.join(counts, "canon", "left").fillna(0, [f"tf_{f}_{i}" for f, i, _ in cells])
    p = {(r["term"], r["field"]): r["p"] for r in lm.shares(own, totals).collect()}  # a row per word and field
    total = {r["field"]: r["total"] for r in totals.collect()}
    value = F.lit(0.0)
    for f, share in (("title", alpha), ("content", 1 - alpha)):
        floor, one = 0.5 / max(1, total.get(f) or 1), F.lit(0.0)
        for i, w in enumerate(words):
            one = one + F.round(lm.smoothed(F.col(f"tf_{f}_{i}"), F.col(f"len_{f}"), F.lit(float(p.get((w, f), floor))), mu=mu), 6)
        value = value + share * one
    return pooled.select("canon", F.round(value, 6).alias("lm_value"))


def global_rank(df: DataFrame, by: list[str], name: str = "rank") -> DataFrame:
    """Adds ``name``: the position in the order of ``by``, which must tell rows apart. Rows are dealt to ranges, numbered within them, and shifted by
    the rows of the ranges before (one small row per range), so no task sorts everything."""
    dealt = df.repartitionByRange(*by).withColumn("_range", F.spark_partition_id())
    dealt = materialize(dealt.withColumn("_nth", F.row_number().over(Window.partitionBy("_range").orderBy(*by))), "ranges")
    sizes = dealt.groupBy("_range").agg(F.count(F.lit(1)).alias("n"))
    before = sizes.select("_range", (F.coalesce(F.sum("n").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).alias("_before"))  # a row per range
    return dealt.join(F.broadcast(before), "_range").withColumn(name, F.col("_nth") + F.col("_before")).drop("_range", "_nth", "_before")


def final(answers: DataFrame, beta: float = 0.5) -> DataFrame:
    """Adds ``score`` (lower is better) and ``rank``: beta of the normalised language-model cost, the rest of the weight's."""
    ends = answers.agg(F.min(-F.col("lm_value")).alias("_l0"), F.max(-F.col("lm_value")).alias("_l1"), F.min("weight").alias("_w0"), F.max("weight").alias("_w1"))
    spread = lambda value, lo, hi: F.when(F.col(lo) == F.col(hi), F.lit(0.0)).otherwise((value - F.col(lo)) / (F.col(hi) - F.col(lo)))
    score = F.round(beta * spread(-F.col("lm_value"), "_l0", "_l1") + (1 - beta) * spread(F.col("weight"), "_w0", "_w1"), 6)
    scored = answers.crossJoin(F.broadcast(ends)).withColumn("score", score).drop("_l0", "_l1", "_w0", "_w1")  # one row of extremes
    return global_rank(scored, ["score", "canon"])


def top(answers: DataFrame, by: str, n: int) -> DataFrame:
    """The first n by ``weight``, ``height`` or ``score``."""
    return answers.orderBy(by, "canon").limit(n)


def diversify(ranked: DataFrame, penalty: float = 0.3, n: int = 10) -> DataFrame:
    """qid, canon, pick: greedy picks, each answer penalised by its largest Jaccard similarity (of node sets) to those picked.

    All answers of a query take part in every round (one aggregation, which keeps a row per query); a canon occurs once in a query."""
    left = materialize(ranked.select("qid", "canon", F.array_distinct("nodes").alias("nodes"), "score", F.lit(0.0).alias("near")), "left")
    out = None
    for i in range(1, n + 1):
        cost = F.struct(F.round(F.col("score") + penalty * F.col("near"), 9), F.col("canon"))
        best = left.groupBy("qid").agg(F.min_by(F.struct("canon", "nodes"), cost).alias("b"))
        best = materialize(best.select("qid", F.col("b.canon").alias("picked"), F.col("b.nodes").alias("with")), "pick")
        if out is not None and best.isEmpty():
            break
        one = best.select("qid", F.col("picked").alias("canon"), F.lit(i).cast("long").alias("pick"))
        out = one if out is None else out.unionByName(one)
        shared, either = F.size(F.array_intersect("nodes", "with")), F.size(F.array_union("nodes", "with"))
        left = left.join(best, "qid").filter("canon <> picked").select("qid", "canon", "nodes", "score", F.greatest("near", shared / either).alias("near"))
    return out
