"""Findings F1 to F6: many queries at once are searched between potential roots and words only, and inputs are picked without shuffling every row."""

import pytest
from pyspark.sql import functions as F

from kwgraph.evaluation import qrels
from kwgraph.ids import node
from kwgraph.search import reach
from kwgraph.search.paths import all_paths, parked_paths
from kwgraph.text.index import postings

EDGES = "src long, src_lane int, dst long, dst_lane int, w long"
SEEDS = "k int, node long, lane int, w long"


def graph(spark):
    """Two orders of a customer with a line each, other orders with many parts that hold the same word, and a nation."""
    c, o, li, p = (lambda i, t=t: node(t, i) for t in ("customer", "orders", "lineitem", "part"))
    rows = [(c(i), 0, node("nation", 0), 0, 1) for i in range(4)] + [(node("nation", 0), 0, c(i), 0, 1) for i in range(4)]
    for i in range(12):
        rows += [(o(i), 0, c(i // 3), 0, 1), (c(i // 3), 0, o(i), 0, 1), (o(i), 0, li(i), 0, 1), (li(i), 0, p(i % 5), 0, 1), (p(i % 5), 0, li(i), 1, 1), (li(i), 1, o(i), 0, 1)]
    seeds = [(0, c(0), 0, 0), (2, c(3), 0, 0), (3, c(1), 0, 0)] + [(1, p(i), 0, 0) for i in range(5)]
    return spark.createDataFrame(rows, EDGES), spark.createDataFrame(seeds, SEEDS)


@pytest.mark.parametrize("light,few", ((0, 0), (1_000, 300_000)))
def test_same_paths_from_fewer_edges(spark, monkeypatch, light, few):
    monkeypatch.setattr(reach, "LIGHT", light)
    monkeypatch.setattr(reach, "FEW", few)
    e, s = graph(spark)
    if not light:
        near, kept = reach.between(e, s.filter("k < 2"), 2, 2)
        assert near.count() < e.count() / 2
        assert kept.filter("k = 1").count() < 5  # parts that none of the customer's orders hold are not led back
    free = all_paths(e, s, 2).collect()
    heads = {}
    for r in free:
        heads.setdefault((r["k"] // 2, r["head"], r["lane"]), set()).add(r["k"])
    key = lambda r: (r["k"], r["head"], r["lane"], tuple(r["path"]), r["len"])
    wanted = sorted(key(r) for r in free if len(heads[(r["k"] // 2, r["head"], r["lane"])]) == 2)
    assert wanted and sorted(key(r) for r in parked_paths(e, s, 2, 2, group=2).collect()) == wanted


def test_first_of_many_without_a_shuffle_of_all(spark):
    rows = spark.range(5_000).select((F.col("id") % 700).alias("key"))
    by = F.xxhash64("key")
    kept = qrels.foremost(rows, by, 5)
    order = lambda df: [r["key"] for r in df.distinct().orderBy(by, "key").limit(5).collect()]
    assert order(kept) == order(rows)
    assert kept.count() < 500
    few = spark.range(3).select(F.col("id").alias("key"))
    assert qrels.foremost(few, by, 5).count() == 3


def test_postings_of_asked_words(spark):
    nodes = spark.createDataFrame([(1, "part", "red box", [("n", "red red box")]), (2, "part", None, [("n", "Box")])], "node_id long, type string, title string, props array<struct<path:string,value:string>>")
    key = lambda df: sorted(tuple(r) for r in df.select("term", "node_id", "field", "tf", "field_len").collect())
    own = postings(nodes, spark.createDataFrame([("red",), ("box",)], "term string"))
    assert key(own) == key(postings(nodes).filter("term in ('red', 'box')"))
