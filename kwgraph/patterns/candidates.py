"""Pattern-first evaluation: type trees are generated on the schema, then each is run as one join."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.ids import ORDINAL, SHIFT


@dataclass(frozen=True)
class Chain:
    """A pattern of two words: types of two downward paths from one root, the root first in both."""

    left: tuple[str, ...]
    right: tuple[str, ...]


def type_edges(edges: DataFrame) -> list[tuple[str, str]]:
    """Pairs of types that some edge joins: one small aggregation, a few dozen rows."""
    names = {v: k for k, v in ORDINAL.items()}
    rows = edges.select(F.shiftright("src", SHIFT).alias("s"), F.shiftright("dst", SHIFT).alias("d")).distinct().collect()
    return sorted((names[r["s"]], names[r["d"]]) for r in rows)


def generate(schema: list[tuple[str, str]], first: str, second: str, longest: int) -> list[Chain]:
    """All chains of up to ``longest`` edges a side that end at the types of the two words."""
    into: dict[str, list[str]] = {}
    for a, b in schema:
        into.setdefault(b, []).append(a)

    def walks(end: str) -> list[tuple[str, ...]]:
        out, level = [(end,)], [(end,)]
        for _ in range(longest):
            level = [(a, *p) for p in level for a in into.get(p[0], [])]
            out += level
        return out

    right = walks(second)
    return [Chain(a, b) for a in walks(first) for b in right if a[0] == b[0] and (len(a) > 1 or len(b) > 1)]


def prune(chains: list[Chain], one_parent: set[tuple[str, str]]) -> list[Chain]:
    """Drops chains that can't have answers: if every node of a type has at most one edge to nodes of another (``one_parent``), two branches
    that begin with that pair share their first node, so the root has one child."""
    return [c for c in chains if not (len(c.left) > 1 and len(c.right) > 1 and c.left[1] == c.right[1] and (c.left[0], c.left[1]) in one_parent)]


def single_targets(edges: DataFrame) -> set[tuple[str, str]]:
    """Type pairs (a, b) where no node of a has two edges to nodes of b."""
    names = {v: k for k, v in ORDINAL.items()}
    fan = edges.groupBy("src", F.shiftright("dst", SHIFT).alias("d")).agg(F.count_distinct("dst").alias("n"))
    top = fan.groupBy(F.shiftright("src", SHIFT).alias("s"), "d").agg(F.max("n").alias("n")).filter("n = 1").collect()
    return {(names[r["s"]], names[r["d"]]) for r in top}


def evaluate(chain: Chain, lane_edges: DataFrame, first: int, second: int) -> DataFrame:
    """root and both paths of a chain's answers, as a sequence of joins from the words up."""
    def side(types: tuple[str, ...], word: int, name: str) -> DataFrame:
        spark = lane_edges.sparkSession
        out = spark.createDataFrame([(word, [word])], f"at long, {name} array<long>").crossJoin(spark.range(2).select(F.col("id").cast("int").alias("lane")) if types[-1] in ("lineitem",) else spark.range(1).select(F.lit(0).alias("lane")))
        for t in reversed(types[:-1]):
            step = lane_edges.filter(F.shiftright("src", SHIFT) == ORDINAL[t])
            out = out.join(step, (F.col("at") == F.col("dst")) & (F.col("lane") == F.col("dst_lane")) & ~F.array_contains(name, F.col("src")))
            out = out.select(F.col("src").alias("at"), F.concat(F.array("src"), F.col(name)).alias(name), F.col("src_lane").alias("lane"))
        return out

    left, right = side(chain.left, first, "p0"), side(chain.right, second, "p1")
    joined = left.join(right, ["at", "lane"])
    apart = (F.size(F.array_intersect("p0", "p1")) == 1)
    return joined.filter(apart).select(F.col("at").alias("root"), "lane", "p0", "p1")
