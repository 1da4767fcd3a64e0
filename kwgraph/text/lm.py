"""Language-model relevance of nodes, of answers and of whole documents.

Dirichlet: log((tf + mu * p) / (len + mu)); Jelinek-Mercer: log((1 - lambda) * tf / len + lambda * p); p is the term's share of
the collection's field, floored at half an occurrence. Values are rounded to six decimals, so sums do not depend on order.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def smoothed(tf: Column, length: Column, share: Column, smoothing: str = "dirichlet", mu: float = 10.0, lam: float = 0.5) -> Column:
    if smoothing == "dirichlet":
        return F.log((tf + mu * share) / (length + mu))
    if smoothing == "jm":
        return F.log((1 - lam) * tf / F.greatest(length, F.lit(1)) + lam * share)
    raise ValueError(smoothing)


def shares(posts: DataFrame, totals: DataFrame) -> DataFrame:
    """term, field, p: a few rows per query word, fit for broadcasting."""
    cf = posts.groupBy("term", "field").agg(F.sum("tf").alias("cf"))
    return cf.join(totals, "field").select("term", "field", (F.greatest(F.col("cf").cast("double"), F.lit(0.5)) / F.col("total")).alias("p"))


def score(posts: DataFrame, totals: DataFrame, words: list[str], field: str = "content", **how) -> DataFrame:
    """node_id, score over ``field``: the sum over all words of the query, absent words at their smoothed value."""
    own = posts.filter((F.col("field") == field) & F.col("term").isin(words))
    p = {r["term"]: r["p"] for r in shares(posts, totals).filter((F.col("field") == field) & F.col("term").isin(words)).collect()}
    total = totals.filter(F.col("field") == field).first()
    floor = 0.5 / max(1, total["total"] if total else 1)
    node = own.groupBy("node_id").agg(F.first("field_len").alias("len"), *[F.sum(F.when(F.col("term") == w, F.col("tf")).otherwise(0)).alias(f"tf_{i}") for i, w in enumerate(words)])
    value = F.lit(0.0)
    for i, w in enumerate(words):
        value = value + F.round(smoothed(F.col(f"tf_{i}"), F.col("len"), F.lit(float(p.get(w, floor))), **how), 6)
    return node.select("node_id", F.round(value, 6).alias("score"))


def mixed(posts: DataFrame, totals: DataFrame, words: list[str], alpha: float = 0.6, **how) -> DataFrame:
    """node_id, score: alpha of the title's model and the rest of the content's; a node without the field has its floor."""
    title, content = (score(posts, totals, words, f, **how) for f in ("title", "content"))
    low = -30.0 * len(words)
    both = title.withColumnRenamed("score", "t").join(content.withColumnRenamed("score", "c"), "node_id", "full")
    return both.select("node_id", F.round(alpha * F.coalesce("t", F.lit(low)) + (1 - alpha) * F.coalesce("c", F.lit(low)), 6).alias("score"))


def structure_score(nodes: DataFrame, words: list[str]) -> DataFrame:
    """node_id, score of type and property names: rarer types weigh more."""
    counts = nodes.groupBy("type").agg(F.count(F.lit(1)).alias("n"))
    total = nodes.count()
    hit = nodes.filter(F.lower("type").isin(words)).select("node_id", "type")
    return hit.join(F.broadcast(counts), "type").select("node_id", F.round(F.log2(F.lit(float(total)) / F.col("n")), 6).alias("score"))


def _equals(word: str):
    return lambda x: x == word


def rank_documents(docs: DataFrame, words: list[str], mu: float = 100.0) -> DataFrame:
    """Whole-document retrieval: doc_id, score."""
    from kwgraph.text.index import terms

    split = docs.select("doc_id", terms(F.col("text")).alias("t"))
    split = split.select("doc_id", F.size("t").alias("len"), *[F.size(F.filter("t", _equals(w))).alias(f"tf_{i}") for i, w in enumerate(words)])
    sums = split.agg(F.sum("len").alias("n"), *[F.sum(f"tf_{i}").alias(f"c_{i}") for i in range(len(words))]).first()
    value = F.lit(0.0)
    for i in range(len(words)):
        p = max(0.5, float(sums[f"c_{i}"] or 0)) / max(1, sums["n"] or 1)
        value = value + F.round(F.log((F.col(f"tf_{i}") + F.lit(mu * p)) / (F.col("len") + F.lit(mu))), 6)
    any_hit = F.lit(False)
    for i in range(len(words)):
        any_hit = any_hit | (F.col(f"tf_{i}") > 0)
    return split.filter(any_hit).select("doc_id", F.round(value, 6).alias("score"))
