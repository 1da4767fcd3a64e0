"""Ranked enumeration by partition and spawn: each popped answer splits its sub-problem's remaining answers into disjoint parts.

A sub-problem is a set of edges an answer must have and a set it must not have; its least answer is found on the graph (``constrained``),
many sub-problems in one set of joins. The driver's heap holds one (value, problem) pair for each answer found; no pool of answers exists.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.search import assemble
from kwgraph.search.constrained import Problem, Solver, spawn
from kwgraph.storage import materialize


@dataclass
class Trace:
    """What the run did: batches of problems, problems given to the solver, answers let out while others were open, problems parked
    with a frontier, and the bounds at which batches were begun."""

    jobs: int = 0
    solved: int = 0
    gated: int = 0
    parked: int = 0
    bounds: list = field(default_factory=list)


class Enumerator:
    """Answers up to a height bound in increasing ``order`` (weight or height), or in an order within factor ``theta`` of it.

    ``parallel``: 'serial' solves one problem at a time, 'batch' all active ones in one set of joins. ``gate``: an answer is let out as
    soon as every open problem's lower bound is at least its value; without it only when no problem is open. ``park``: a problem whose
    bound passes the queue's top is left with its frontier and goes on from there when it may come first. ``spawn``: 'lazy' on
    popping, 'eager' when a solution enters the queue, its children parked at birth."""

    def __init__(self, solver: Solver, parallel: str = "batch", gate: bool = True, park: bool = True, spawn: str = "lazy", theta: float = 1.0):
        self.solver, self.parallel, self.gate, self.park, self.spawn, self.theta = solver, parallel, gate, park, spawn, theta
        self.trace = Trace()
        self.next_pid = 0

    def pid(self) -> int:
        self.next_pid += 1
        return self.next_pid

    def __iter__(self) -> Iterator[dict]:
        heap: list[tuple] = []
        open_ = [Problem(self.pid(), {}, frozenset())]
        while heap or open_:
            top = heap[0][0] if heap else None
            if heap and (not open_ or (self.gate and all(p.bound * self.theta >= top for p in open_))):
                self.trace.gated += bool(open_)
                value, name, _, p = heapq.heappop(heap)
                yield {"value": value, "name": name, "root": p.best[2], "height": p.best[3], "weight": p.best[4], "edges": p.best[5]}
                if self.spawn == "lazy":
                    open_ += spawn(p, self.pid)
                continue
            first = sorted(open_, key=lambda p: (p.bound, p.pid))
            now = first[:1] if self.parallel == "serial" else [p for p in first if not (self.park and top is not None) or p.bound < top]
            now = now or first[:1]
            self.trace.bounds.append(now[0].bound)
            self.solver.solve(now, upto=top, theta=self.theta, park=self.park)
            self.trace.jobs += 1
            self.trace.solved += len(now)
            self.trace.parked += sum(p.best is None and p.bound >= 0 for p in now)
            open_ = [p for p in open_ if p.best is None and p.bound >= 0]
            for p in now:
                if p.best:
                    heapq.heappush(heap, (p.best[0], p.best[1], p.pid, p))
                    if self.spawn == "eager":
                        open_ += spawn(p, self.pid)

    def first(self, n: int, ties: bool = False) -> list[dict]:
        """The first n answers. With ``ties`` those of the last value are completed, and the n least by (value, canon, root) are chosen."""
        out: list[dict] = []
        for a in self:
            if len(out) >= n and (not ties or a["value"] > out[n - 1]["value"]):
                break
            out.append(a | {"canon": canon_of(a["edges"], a["root"])})
            if len(out) == n and not ties:
                break
        return sorted(out, key=lambda a: (a["value"], a["canon"], a["root"]))[:n] if ties else out


def canon_of(edges, root: int) -> str:
    """assemble.canon for one answer on the driver: word edges left out, directions disregarded."""
    plain = sorted({f"{min(a, b)}-{max(a, b)}" for a, b in edges if a >= 0 and b >= 0})
    return "|".join(plain) or str(root)


def doubling_order(edges: DataFrame, kw: DataFrame, k: int, n: int, first: int, last: int) -> DataFrame:
    """Order within factor two of increasing height without sub-problems, for all answers up to ``last``: bounds double, and what a bound
    adds comes in any order, since all of it is higher than half that bound."""
    from kwgraph.search.answers import by_parked_paths

    bound, batches, seen = first, [], 0
    while True:
        found = by_parked_paths(edges, kw, k, bound)
        new = assemble.as_rows(found).filter(F.col("height") > seen).withColumn("batch", F.lit(len(batches)))
        batches.append(materialize(new, "batch"))
        if bound >= last or sum(b.count() for b in batches) >= n:
            break
        seen, bound = bound, min(2 * bound, last)
    out = batches[0]
    for b in batches[1:]:
        out = out.unionByName(b)
    return out.orderBy("batch", "canon", "root").limit(n)


def order_ratio(values: list[int]) -> tuple[float, int]:
    """How far an earlier answer's value lies above a later one's (1.0: perfect order), and how many answers come after a larger one."""
    worst, ratio, inversions = 0, 1.0, 0
    for v in values:
        inversions += worst > v
        ratio = max(ratio, worst / v if v else 1.0)
        worst = max(worst, v)
    return round(ratio, 6), inversions
