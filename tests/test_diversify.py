"""Greedy picks over all answers of a query."""

from kwgraph.rank import score


def greedy(rows, penalty, n):
    rows, chosen = list(rows), []
    while rows and len(chosen) < n:
        best = min(rows, key=lambda r: (round(r[3] + penalty * max((len(set(r[2]) & set(c[2])) / len(set(r[2]) | set(c[2])) for c in chosen), default=0.0), 9), r[1]))
        rows.remove(best)
        chosen.append(best)
    return [c[1] for c in chosen]


def test_an_answer_after_the_first_thousand_is_picked(spark):
    flood = [("q", f"a{i:04d}", [1, 2, 3, 10 + i % 7], 0.1 + i / 100_000) for i in range(1200)] + [("q", "z", [7, 8, 9], 0.2)]
    few = [("r", "x", [1], 0.5), ("r", "y", [1, 2], 0.6)]
    df = spark.createDataFrame(flood + few, "qid string, canon string, nodes array<long>, score double").repartition(4)
    got = {}
    for r in score.diversify(df, n=4).orderBy("qid", "pick").collect():
        got.setdefault(r["qid"], []).append(r["canon"])
    assert got == {"q": greedy(flood, 0.3, 4), "r": ["x", "y"]} and got["q"][1] == "z"
