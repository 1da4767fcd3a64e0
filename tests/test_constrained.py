"""Sub-problems solved on the graph: ranked enumeration against brute force, bounds, parking, approximate and anchored search."""

import random

import pytest

from kwgraph.evaluation import brute
from kwgraph.search import answers as A
from kwgraph.search.constrained import Solver, both_ways
from kwgraph.search.lanes import seed_lanes, split_connectors
from kwgraph.search.paths import Counters, all_paths, frozen_paths
from kwgraph.search.ranked import Enumerator, order_ratio
from kwgraph.storage import materialize


def graph(spark, seed, n=8, m=13):
    r = random.Random(seed)
    edges = sorted({(r.randint(1, n), r.randint(1, n)) for _ in range(m)})
    rows = [(a, b, True, r.choice([1, 1, 2])) for a, b in edges if a != b]
    kw = [(0, 1, 0), (1, 2, 0), (1, 3, 0)]
    e = materialize(split_connectors(spark.createDataFrame(rows, "src long, dst long, solid boolean, w long")), "e")
    k = materialize(spark.createDataFrame(kw, "k int, node_id long, w long"), "kw")
    plain = [(a, 0, b, 0, w) for a, b, _, w in rows]
    weight = {(a, b): w for a, b, _, w in rows}
    truth = brute.all_answers(plain, [(i, v, 0, w) for i, v, w in kw], 2, 3)
    return e, k, sorted((sum(weight.get(x, 0) for x in pairs), height, tuple(sorted(pairs))) for _, _, pairs, height in truth)


@pytest.mark.parametrize("seed", [3])
def test_all_answers_by_weight(spark, seed):
    e, kw, truth = graph(spark, seed)
    found = list(Enumerator(Solver(e, kw, 2, 3)))
    assert [a["value"] for a in found] == [w for w, _, _ in truth] and len(truth) > 1
    assert sorted((a["weight"], a["height"], tuple(sorted(a["edges"]))) for a in found) == truth


def test_orders_and_modes_agree(spark):
    e, kw, truth = graph(spark, 5)
    by_height = Enumerator(Solver(e, kw, 2, 3, order="height"), spawn="eager").first(2)
    assert [a["value"] for a in by_height] == sorted(h for _, h, _ in truth)[:2]
    loose = [a["value"] for a in Enumerator(Solver(e, kw, 2, 3), theta=2.0).first(2)]
    assert set(loose) <= {w for w, _, _ in truth} and order_ratio(loose)[0] <= 2


def test_first_answer_leaves_the_rest_alone(spark):
    """A cheap answer next to a dense part of the graph: the least is found from a few states, and parked problems go on from frontiers."""
    dense = [(a, b, True, 1) for a in range(10, 18) for b in range(10, 18) if a != b]
    rows = [(3, 1, True, 1), (3, 2, True, 1), (4, 3, True, 1)] + dense + [(10, 1, True, 2), (11, 2, True, 2)]
    e = materialize(split_connectors(spark.createDataFrame(rows, "src long, dst long, solid boolean, w long")), "e")
    kw = materialize(spark.createDataFrame([(0, 1, 0), (1, 2, 0)], "k int, node_id long, w long"), "kw")
    solver = Solver(e, kw, 2, 6)
    first = next(iter(Enumerator(solver)))
    everything = all_paths(e, seed_lanes(kw), 6).count()
    assert first["weight"] == 2 and solver.work.states < everything / 10
    run = Enumerator(Solver(e, kw, 2, 6))
    assert [a["value"] for a in run.first(2)] == [2, 5]
    assert run.trace.parked > 0
    raised = {}
    for pid, b in run.solver.work.bounds:
        assert b > raised.get(pid, 0)
        raised[pid] = b


def test_strong_and_undirected_by_weight(spark):
    e, kw, _ = graph(spark, 5)
    plain = e.select("src", "dst", "w")
    for strong in (True, False):
        want = sorted(r["n_edges"] for r in A.undirected_rows(A.undirected(plain.withColumn("w", plain["w"] * 0 + 1), kw, 2, 4, strong=strong)).collect())
        unit = plain.withColumn("w", plain["w"] * 0 + 1)
        found = Enumerator(Solver(both_ways(unit, kw, strong), kw, 2, 4, anchor=True)).first(2 if strong else 1)
        assert [len(a["edges"]) for a in found] == want[: 2 if strong else 1]


@pytest.mark.parametrize("seed", [13])
def test_freezing_loses_no_answer(spark, seed):
    from kwgraph.search import assemble

    e, kw, _ = graph(spark, seed, n=9, m=22)
    counters = Counters()
    rows = lambda paths: {(r["root"], tuple(sorted((x["src"], x["dst"]) for x in r["edges"]))) for r in assemble.meet(paths, 2).collect()}
    assert rows(frozen_paths(e, seed_lanes(kw), 2, 4, counters)) == rows(all_paths(e, seed_lanes(kw), 4))
    assert counters.notes["released"] <= counters.parked
