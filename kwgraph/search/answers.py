"""The enumerators: each takes a graph's lane edges and keyword edges and returns answers up to a height bound."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.graph import UNIT
from kwgraph.search import assemble
from kwgraph.search.lanes import seed_lanes, symmetric
from kwgraph.search.paths import Counters, all_paths, frozen_paths, parked_paths
from kwgraph.search.reach import explore
from kwgraph.storage import materialize


def by_all_paths(edges: DataFrame, kw: DataFrame, k: int, bound: int) -> DataFrame:
    """Complete enumeration from all simple paths that meet."""
    return assemble.meet(all_paths(edges, seed_lanes(kw), bound), k)


def by_parked_paths(edges: DataFrame, kw: DataFrame, k: int, bound: int) -> DataFrame:
    """The same answers from far fewer paths."""
    return assemble.meet(parked_paths(edges, seed_lanes(kw), k, bound, two_children=True), k)


def by_frozen_paths(edges: DataFrame, kw: DataFrame, k: int, bound: int, counters: Counters | None = None) -> DataFrame:
    """The same answers by freezing and releasing paths."""
    return assemble.meet(frozen_paths(edges, seed_lanes(kw), k, bound, counters), k)


def by_shortest_paths(edges: DataFrame, kw: DataFrame, k: int, bound: int) -> DataFrame:
    """Baseline: at each meeting node the union of one shortest path per word, kept if it is an answer. Misses answers with
    any branch that isn't shortest."""
    return assemble.meet(shortest_paths(edges, seed_lanes(kw), k, bound), k)


def shortest_paths(edges: DataFrame, seeds: DataFrame, k: int, bound: int, group: int | None = None) -> DataFrame:
    """One shortest path per word from every state that all words of a query reach; ``group`` consecutive words to a query (all ``k`` where
    it is None), so that many queries travel together."""
    dist, steps = explore(edges, seeds, bound)
    tables = materialize(dist.select("k", "node", "lane", "nxt", "d", F.floor(F.col("k") / (group or k)).alias("q")), "distances")
    roots = tables.groupBy("q", "node", "lane").agg(F.count(F.lit(1)).alias("words")).filter(F.col("words") == (group or k)).drop("words")
    here = roots.join(tables, ["q", "node", "lane"]).select("k", F.col("node").alias("head"), F.col("lane").alias("root_lane"), F.col("d").alias("len"), F.array("node").alias("path"), F.col("nxt").alias("next"), "lane", F.col("node").alias("at"))
    here, done = materialize(here, "chase"), None
    word = (-1 - F.col("k")).cast("long")
    step = tables.select("k", F.col("node").alias("next"), F.col("lane").alias("lane2"), F.col("nxt").alias("next2"))
    lanes = steps.select(F.col("src").alias("at"), F.col("src_lane").alias("lane"), F.col("dst").alias("next"), F.col("dst_lane").alias("lane2")).distinct()
    lanes = materialize(lanes, "lane_steps")
    while True:  # pointer chase: as many rounds as the longest path has nodes
        ended = here.filter("next = -1").select("k", "head", F.col("root_lane").alias("lane"), F.concat("path", F.array(word)).alias("path"), "len")
        done = ended if done is None else done.unionByName(ended)
        # Of a connector's two lanes the one that continues this path: an edge must join the lanes.
        pick = here.filter("next <> -1").join(step, ["k", "next"]).join(lanes, ["at", "lane", "next", "lane2"])
        here = materialize(pick.select("k", "head", "root_lane", "len", F.concat("path", F.array("next")).alias("path"), F.col("next2").alias("next"), F.col("lane2").alias("lane"), F.col("next").alias("at")), "chase")
        if here.isEmpty():
            return done


def undirected(edges: DataFrame, kw: DataFrame, k: int, bound: int, strong: bool = False) -> DataFrame:
    """Undirected answers: trees over edges taken both ways in which words may be inner nodes; ``strong`` keeps words at the ends.

    Anchored at word 0: a tree that holds all words has one simple path from word 0 to each other word, and a union of such paths that is a
    tree has only words for leaves. ``bound`` limits each path."""
    word_edges = kw.select(F.col("node_id").alias("src"), F.lit(0).alias("src_lane"), (-1 - F.col("k")).cast("long").alias("dst"), F.lit(0).alias("dst_lane"), F.lit(True).alias("solid"), F.col("w").cast("long").alias("w"))
    plain = symmetric(edges.select("src", "dst", "w"))
    if not strong:
        back = word_edges.select(F.col("dst").alias("src"), "src_lane", F.col("src").alias("dst"), "dst_lane", "solid", "w")
        plain = plain.unionByName(word_edges).unionByName(back)
    plain = materialize(plain, "both_ways")
    seeds = kw.filter("k > 0").select((F.col("k") - 1).alias("k"), F.col("node_id").alias("node"), F.lit(0).alias("lane"), "w")
    grown = all_paths(plain, seeds, bound)
    # Word k of the renumbered seeds is word k+1 of the query; the anchor closes each path.
    renamed = grown.select("k", "head", F.transform("path", lambda n: F.when(n == -1 - F.col("k"), n - 1).otherwise(n)).alias("path"), "len")
    fixed = renamed.filter(F.size("path") == F.size(F.array_distinct("path")))
    anchor = kw.filter("k = 0").select(F.col("node_id").alias("head"), F.col("w").alias("kw"))
    closed = fixed.filter(~F.array_contains("path", F.lit(-1).cast("long"))).join(anchor, "head").filter(F.col("len") + F.col("kw") <= bound)
    paths = closed.select("k", F.lit(-1).cast("long").alias("head"), F.lit(0).alias("lane"), F.concat(F.array(F.lit(-1).cast("long")), F.col("path")).alias("path"), (F.col("len") + F.col("kw")).alias("len"))
    return assemble.meet(materialize(paths, "anchored"), k - 1, two_children=False)


def undirected_rows(answers: DataFrame) -> DataFrame:
    """canon and edge count of undirected answers, once per tree; word edges are part of the tree."""
    pair = lambda e: F.concat_ws("-", F.least(e["src"], e["dst"]).cast("string"), F.greatest(e["src"], e["dst"]).cast("string"))
    return answers.select(F.concat_ws("|", F.array_sort(F.array_distinct(F.transform("edges", pair)))).alias("canon"), F.size("edges").cast("long").alias("n_edges")).distinct()


def stream_by_height(edges: DataFrame, kw: DataFrame, k: int, n: int, first: int = 2 * UNIT, last: int = 6 * UNIT, step: int = UNIT) -> Iterator[DataFrame]:
    """Iterative deepening: yields the answers of each bound until ``n`` of them exist or the last bound is reached.

    All answers of height up to H are known after round H, so the first n by height are exact."""
    bound = first
    while True:
        found = materialize(by_parked_paths(edges, kw, k, bound), "answers")
        yield found
        if found.count() >= n or bound >= last:
            return
        bound = min(last, max(bound + step, int(1.25 * bound)))


def top_by_height(edges: DataFrame, kw: DataFrame, k: int, n: int, **bounds) -> DataFrame:
    """The first n answers by (height, canon, root)."""
    *_, found = stream_by_height(edges, kw, k, n, **bounds)
    return assemble.as_rows(found).orderBy("height", "canon", "root").limit(n)


def overfetch(edges: DataFrame, kw: DataFrame, plain: DataFrame, k: int, n: int, factor: int = 10, **bounds) -> DataFrame:
    """factor * n answers by height, re-sorted by weight, the first n kept: a practical stand-in for weight order."""
    *_, found = stream_by_height(edges, kw, k, n * factor, **bounds)
    weighed = assemble.as_rows(assemble.weigh(found, plain, kw))
    return weighed.orderBy("height", "canon", "root").limit(n * factor).orderBy("weight", "canon", "root").limit(n)
