import random

import pytest

from kwgraph.evaluation import brute
from kwgraph.search import answers as A
from kwgraph.search import assemble
from kwgraph.search.lanes import split_connectors
from kwgraph.search.steiner import min_tree
from kwgraph.storage import materialize

EDGES = "src long, dst long, solid boolean, w long"


def lanes_of(spark, edges, connectors):
    df = spark.createDataFrame(edges, EDGES)
    return split_connectors(df, connector=lambda c: c.isin(connectors) if connectors else c < -1_000_000)


def seeds(spark, kw, connectors):
    rows = [(k, n, lane, w) for k, n, w in kw for lane in ((0, 1) if n in connectors else (0,))]
    return spark.createDataFrame(rows, "k int, node long, lane int, w long")


def run(spark, edges, kw, connectors, bound, how, monkeypatch=None):
    """Answers as a set, of any enumerator with the fixture's own connectors."""
    from kwgraph.search.paths import all_paths, parked_paths

    e = materialize(lanes_of(spark, edges, connectors), "e")
    s = materialize(seeds(spark, kw, connectors), "s")
    k = 1 + max(x[0] for x in kw)
    paths = all_paths(e, s, bound) if how == "all" else parked_paths(e, s, k, bound)
    rows = assemble.meet(paths, k).collect()
    return {(r["root"], r["lane"], frozenset((x["src"], x["dst"]) for x in r["edges"]), r["height"]) for r in rows}


def truth(spark, edges, kw, connectors, bound):
    e = [tuple(r) for r in lanes_of(spark, edges, connectors).select("src", "src_lane", "dst", "dst_lane", "w").collect()]
    s = [(k, n, lane, w) for k, n, w in kw for lane in ((0, 1) if n in connectors else (0,))]
    return brute.all_answers(e, s, 1 + max(x[0] for x in kw), bound)


def test_two_answers_for_three_words_and_none_for_two(spark):
    # Two entities joined by two different routes; each route carries the third word.
    edges = [(1, 3, True, 1), (3, 2, True, 1), (1, 4, True, 1), (4, 2, True, 1), (3, 5, True, 1), (4, 5, True, 1)]
    kw = [(0, 1, 0), (1, 2, 0), (2, 5, 0)]
    three = run(spark, edges, kw, [], 3, "all")
    assert three == truth(spark, edges, kw, [], 3)
    trees = {t[2] for t in three if t[0] == 1}
    assert frozenset({(1, 3), (3, 2), (3, 5), (1, -1), (2, -2), (5, -3)}) in trees
    assert all(brute.is_minimal(t, 1, {-1, -2, -3}) for t in trees)
    assert not any(brute.is_minimal(t, 1, {-1, -2}) for t in trees)


def test_lane_trap(spark):
    # o; c1 -> {s, p}; c2 -> {s} with back edges; p -> x -> z -> y.
    o, c1, c2, s, p, x, z, y = range(1, 9)
    edges = [(o, c1, True, 1), (c1, s, True, 1), (c1, p, True, 1), (o, c2, True, 1), (c2, s, True, 1), (s, c1, False, 1), (p, c1, False, 1), (c1, o, False, 1), (s, c2, False, 1), (c2, o, False, 1), (p, x, True, 1), (x, z, True, 1), (z, y, True, 1)]
    kw = [(0, s, 0), (1, y, 0)]
    roots = {3: set(), 4: {c1, p}, 5: {c1, p, o}, 6: {c1, p, o}, 7: {c1, p, o, s}}
    for bound, want in roots.items():
        parked = run(spark, edges, kw, [c1, c2], bound, "parked")
        assert {a[0] for a in parked} == want, bound
        assert parked == run(spark, edges, kw, [c1, c2], bound, "all")


def test_shortest_paths_miss_a_longer_branch(spark):
    # Both words lie behind node 2; the only two-child tree at 1 takes the longer way round to the second.
    edges = [(1, 2, True, 1), (2, 3, True, 1), (2, 4, True, 1), (1, 5, True, 2), (5, 4, True, 2)]
    e = materialize(lanes_of(spark, edges, []), "e")
    kw = materialize(spark.createDataFrame([(0, 3, 0), (1, 4, 0)], "k int, node_id long, w long"), "kw")
    full = {r["root"] for r in A.by_all_paths(e, kw, 2, 4).collect()}
    fast = {r["root"] for r in A.by_shortest_paths(e, kw, 2, 4).collect()}
    assert 1 in full and 1 not in fast and fast <= full


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_random_graphs_against_brute_force(spark, seed):
    r = random.Random(seed)
    n, connectors = 9, [8, 9]
    edges = sorted({(r.randint(1, n), r.randint(1, n)) for _ in range(18)})
    edges = [(a, b, r.random() < 0.6, r.randint(1, 2)) for a, b in edges if a != b and not (a in connectors and b in connectors)]
    kw = [(0, 1, 0), (0, 4, 1), (1, 2, 0), *([(2, 3, 0)] if seed == 3 else [])]
    want = truth(spark, edges, kw, connectors, 5)
    assert run(spark, edges, kw, connectors, 5, "all") == want
    assert run(spark, edges, kw, connectors, 5, "parked") == want


def test_subset_programme_finds_the_least_weight(spark):
    edges = [(1, 2, True, 1), (1, 3, True, 1), (4, 2, True, 3), (4, 3, True, 3), (5, 1, True, 1)]
    e = materialize(lanes_of(spark, edges, []), "e")
    s = materialize(seeds(spark, [(0, 2, 0), (1, 3, 0)], []), "s")
    assert {(r["node"], r["cost"]) for r in min_tree(e, s, 2, 6).collect()} == {(1, 2)}


def test_no_hit_gives_no_answer(spark):
    e = materialize(lanes_of(spark, [(1, 2, True, 1)], []), "e")
    kw = materialize(spark.createDataFrame([(0, 1, 0)], "k int, node_id long, w long"), "kw")
    assert A.by_parked_paths(e, kw, 2, 3).count() == 0


def test_one_child_roots_are_repaired(spark):
    from kwgraph.search.repair import two_child

    # All shortest paths from 1 leave by 1 -> 2; the way round by 5 is dearer.
    edges = [(1, 2, True, 1), (2, 3, True, 1), (2, 4, True, 1), (1, 5, True, 2), (5, 4, True, 2)]
    e = materialize(lanes_of(spark, edges, []), "e")
    s = materialize(seeds(spark, [(0, 3, 0), (1, 4, 0)], []), "s")
    got = {r["node"]: (r["height"], r["repaired"]) for r in two_child(e, s, 2, 4).collect()}
    assert got == {1: (4, True), 2: (1, False)}
