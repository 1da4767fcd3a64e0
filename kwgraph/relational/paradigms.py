"""Earlier ways of querying without a schema: universal relation, full and maximal answers, templates, lowest common ancestors."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.storage import materialize


def universal(tables: dict[str, DataFrame], joins: list[tuple[str, str, str]], attributes: list[str]) -> DataFrame:
    """The attributes asked for, from one join over the tables that hold them and those between (``joins``: left table, right table, condition)."""
    used = {name for name, df in tables.items() if set(df.columns) & set(attributes)}
    order = [joins[0][0]] if joins else list(used)[:1]
    for a, b, _ in joins:
        for t in (a, b):
            if t not in order:
                order.append(t)
    last = max((order.index(u) for u in used), default=0)
    out = tables[order[0]]
    for t in order[1 : last + 1]:
        cond = next(c for a, b, c in joins if b == t or a == t and b in order[: order.index(t)])
        out = out.join(tables[t], F.expr(cond))
    return out.select(*attributes)


def full_answers(parts: list[DataFrame], keys: list[str]) -> DataFrame:
    """Join-consistent rows with one tuple from each relation."""
    return reduce(lambda a, b: a[0].join(b[0], b[1]) if isinstance(a, tuple) else a.join(b[0], b[1]), list(zip(parts[1:], keys, strict=True)), parts[0])


def full_disjunction(parts: list[DataFrame], keys: list[str]) -> DataFrame:
    """Maximal join-consistent rows of a chain of relations: outer joins along the chain, then rows contained in others go (rows
    that repeat are one)."""
    out = parts[0]
    for p, k in zip(parts[1:], keys, strict=True):
        out = out.join(p, k, "full")
    return out.distinct()


def bind(template: DataFrame, values: dict) -> DataFrame:
    """A template query with values put in; Spark moves them below the joins."""
    return template.filter(reduce(lambda a, b: a & b, [F.col(k) == F.lit(v) for k, v in values.items()]))


def absent(template: DataFrame, asked: DataFrame) -> DataFrame:
    """Value combinations of ``asked`` for which the template proves that no fact holds."""
    return asked.join(template.select(*asked.columns).distinct(), asked.columns, "left_anti")


def lowest_common_ancestors(nesting: DataFrame, hits: DataFrame, k: int) -> DataFrame:
    """node of each lowest nesting ancestor that covers all ``k`` words: ``nesting(child, parent)``, ``hits(k, node)``."""
    level = materialize(hits.select("k", "node").distinct(), "level")
    reach = level
    while True:  # ends at the topmost ancestor; nodes reached before aren't climbed again
        up = level.join(nesting, level["node"] == nesting["child"]).select("k", F.col("parent").alias("node")).distinct()
        level = materialize(up.join(reach, ["k", "node"], "left_anti"), "level")
        if level.isEmpty():
            break
        reach = reach.unionByName(level)
    cover = reach.groupBy("node").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") == k).select("node")
    # All ancestors of a covering node cover too, so whatever is not lowest is the parent of a covering node.
    above = cover.join(nesting, cover["node"] == nesting["child"]).select(F.col("parent").alias("node"))
    return cover.join(above, "node", "left_anti")
