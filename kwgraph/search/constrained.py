"""Least answers under constraints, found on the graph: partial trees grown best-first in bulk, for many sub-problems at once.

A sub-problem forbids some edges and forces others. Forced edges come bottom-up (an edge after all edges below its head), so the node a
forced edge enters is part of every answer; then forcing an edge is the same as forbidding all other edges into that node and forbidding that
node as a root. So constraints are rows (pid, node, parent), and a growth step needs one join with them.

A state is a partial tree: its root, the words it holds, its edges. It grows by an edge above its root or merges with another one at the
same root that shares no other node. Its estimate is its value plus the least that any completion adds, taken from distance fields of the
unconstrained graph: never too high, so once every state left has an estimate above an answer's value, that answer is the least. States above a
problem's current bound are its frontier: they wait, the least of their estimates is the problem's lower bound, and a problem taken up
again goes on from them.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.search.lanes import seed_lanes, symmetric
from kwgraph.search.paths import upper_field
from kwgraph.search.reach import distance_field, meets, nearby
from kwgraph.search.steiner import subset_costs
from kwgraph.storage import materialize

EDGES = "array<struct<src:bigint,dst:bigint>>"
STATE = ["pid", "node", "lane", "mask", "cost", "height", "edges", "nodes", "f", "done"]


@dataclass
class Work:
    """Counters of a solver: rounds of joins, states made, states left waiting, problems taken up again."""

    rounds: int = 0
    states: int = 0
    waiting: int = 0
    resumed: int = 0
    bounds: list = field(default_factory=list)  # (pid, lower bound) in the order they were raised


@dataclass
class Problem:
    """Forbidden edges, and forced ones as node -> its only parent. ``bound``: no answer of it is below."""

    pid: int
    forced: dict[int, int]
    forbidden: frozenset
    bound: int = 0
    best: tuple | None = None
    begun: bool = False


def completion(edges: DataFrame, best: DataFrame, k: int, bound: int, anchor: DataFrame | None = None) -> DataFrame:
    """node, lane, mask, need: the least weight that turns a tree at the state holding ``mask`` into a full one.

    Masks with more words first; a mask's field starts where another part can merge, at that part's cost, and spreads from parents to
    children. Without ``anchor`` a merge that completes the mask ends it; with it the full tree must still reach the anchor."""
    full = (1 << k) - 1
    known: DataFrame | None = None
    if anchor is not None:
        start = anchor.select(F.lit(full).alias("k"), "node", "lane", F.lit(0).cast("long").alias("w"))
        known = materialize(distance_field(edges, start, bound, forward=True).select("node", "lane", F.col("k").alias("mask"), F.col("d").alias("need")), "need")
    for size in range(k - 1, 0, -1):
        starts = []
        for mask in (m for m in range(1, full) if m.bit_count() == size):
            others = best.filter((F.col("mask").bitwiseAND(F.lit(mask)) == 0)).select("node", "lane", F.col("mask").bitwiseOR(F.lit(mask)).alias("mask"), "cost")
            done = others.filter(F.col("mask") == full) if anchor is None else others.limit(0)
            starts.append(done.select(F.lit(mask).alias("k"), "node", "lane", F.col("cost").alias("w")))
            if known is not None:
                starts.append(others.join(known, ["node", "lane", "mask"]).select(F.lit(mask).alias("k"), "node", "lane", (F.col("cost") + F.col("need")).alias("w")))
        least = reduce(DataFrame.unionByName, starts).groupBy("k", "node", "lane").agg(F.min("w").alias("w"))
        one = distance_field(edges, least, bound, forward=True).select("node", "lane", F.col("k").alias("mask"), F.col("d").alias("need"))
        one = materialize(one, "need")
        known = one if known is None else known.unionByName(one)
    return known


class Solver:
    """Least answers of sub-problems by ``order`` (weight or height), heights up to ``bound``.

    ``edges``: lane edges, ``kw``: keyword edges (k, node_id, w) of directed answers. With ``anchor`` the edges hold the words' own
    ones too (``both_ways``) and word 0 is the root, which needs no second child: undirected or strong answers."""

    def __init__(self, edges: DataFrame, kw: DataFrame, k: int, bound: int, order: str = "weight", anchor: bool = False):
        self.spark, self.bound, self.order, self.anchor = edges.sparkSession, bound, order, anchor
        self.words = k - 1 if anchor else k
        self.full = (1 << self.words) - 1
        self.most = bound * (self.words if order == "weight" else 1)  # a tree weighs at most the sum of its paths
        self.edges = edges.select("src", "src_lane", "dst", "dst_lane", "w")
        if anchor:  # the words themselves are where trees begin
            rows = [(i, -2 - i, 0, 0) for i in range(self.words)]
            self.seeds = self.spark.createDataFrame(rows, "k int, node long, lane int, w long")
        else:
            self.seeds = materialize(seed_lanes(kw).select("k", "node", "lane", F.col("w").cast("long").alias("w")).filter(F.col("w") <= bound), "seeds")
            self.edges = nearby(self.edges, self.seeds, bound)  # an answer's edges all lead to a word within the bound
        self.need = materialize(self._needs(), "needs")
        self.work = Work()
        self.closed: DataFrame | None = None
        self.waiting: DataFrame | None = None

    def _needs(self) -> DataFrame:
        if self.order == "weight":
            best = subset_costs(self.edges, self.seeds, self.words, self.most, self.bound)
            anchor = self.spark.createDataFrame([(-1, 0)], "node long, lane int") if self.anchor else None
            return completion(self.edges, best, self.words, self.most, anchor)
        dist = distance_field(self.edges, self.seeds, self.bound)
        roots = meets(dist, self.words).select("node", "lane")
        up = upper_field(self.edges, materialize(roots.filter("node = -1") if self.anchor else roots, "roots"), self.bound)
        masks = F.explode(F.array(*[F.lit(m) for m in range(1, self.full + 1)]))
        return up.select("node", "lane", masks.alias("mask"), F.col("up").alias("need"))

    # ------------------------------------------------------------ states
    def _checked(self, states: DataFrame, rules: DataFrame | None) -> DataFrame:
        """Adds ``done`` and the estimate ``f``. States that no answer within the bounds can hold are left out, and so are finished trees
        whose root a forced edge enters."""
        done = (F.col("mask") == self.full) & (F.col("node") == -1 if self.anchor else F.lit(True))
        value = F.col("cost") if self.order == "weight" else F.col("height")
        judged = states.join(self.need, ["node", "lane", "mask"], "left").withColumn("done", done)
        judged = judged.withColumn("f", F.when(F.col("done"), value).otherwise(value + F.col("need"))).filter(f"f <= {self.most} and height <= {self.bound}")
        if rules is not None and not self.anchor:
            banned = rules.filter("only is not null").select("pid", F.col("child").alias("node"), F.lit(True).alias("banned"))
            judged = judged.join(banned, ["pid", "node"], "left").filter("not (done and banned is not null)")
        return judged.select(*STATE).dropDuplicates(["pid", "node", "lane", "edges"])

    @staticmethod
    def _allowed(grown: DataFrame, rules: DataFrame | None, head: str, tail: str) -> DataFrame:
        """Edges (head -> tail) that the rows' problems allow: ``only`` is the forced parent of the tail, ``none`` lists forbidden ones."""
        if rules is None:
            return grown
        r = rules.select(F.col("pid").alias("_p"), F.col("child").alias("_c"), "only", "none")
        met = grown.join(r, (F.col("pid") == F.col("_p")) & (F.col(tail) == F.col("_c")), "left")
        fits = (F.col("only").isNull() | (F.col("only") == F.col(head))) & (F.col("none").isNull() | ~F.array_contains("none", F.col(head)))
        return met.filter(fits).drop("_p", "_c", "only", "none")

    def _rules(self, problems: list[Problem]) -> DataFrame | None:
        rows: dict[tuple[int, int], list] = {}
        for p in problems:
            for child, parent in p.forced.items():
                rows.setdefault((p.pid, child), [None, []])[0] = parent
            for parent, child in p.forbidden:
                rows.setdefault((p.pid, child), [None, []])[1].append(parent)
        if not rows:
            return None
        return self.spark.createDataFrame([(pid, child, only, none) for (pid, child), (only, none) in rows.items()], "pid int, child long, only long, none array<long>")

    def _start(self, problems: list[Problem], rules: DataFrame | None) -> DataFrame:
        seeds = self.seeds.withColumn("pid", F.explode(F.lit([p.pid for p in problems]))).withColumn("mask", F.expr("shiftleft(1, k)"))
        none = F.array().cast(EDGES)
        if self.anchor:
            state = seeds.select("pid", "node", "lane", "mask", F.col("w").alias("cost"), F.col("w").alias("height"), none.alias("edges"), F.array("node").alias("nodes"))
        else:
            seeds = self._allowed(seeds.withColumn("word", (-1 - F.col("k")).cast("long")), rules, "node", "word")
            edge = F.array(F.struct(F.col("node").alias("src"), F.col("word").alias("dst"))).cast(EDGES)
            state = seeds.select("pid", "node", "lane", "mask", F.col("w").alias("cost"), F.col("w").alias("height"), edge.alias("edges"), F.array("node", "word").alias("nodes"))
        return self._checked(state, rules)

    def _grown(self, active: DataFrame, rules: DataFrame | None) -> DataFrame:
        """One more edge above the root. A full tree grows on towards an anchor only: elsewhere its root would have one child."""
        open_ = active if self.anchor else active.filter(F.col("mask") != self.full)
        step = open_.join(self.edges, (F.col("node") == F.col("dst")) & (F.col("lane") == F.col("dst_lane")))
        step = self._allowed(step.filter(~F.array_contains("nodes", F.col("src"))), rules, "src", "dst")
        edge = F.array(F.struct("src", "dst")).cast(EDGES)
        return step.select("pid", F.col("src").alias("node"), F.col("src_lane").alias("lane"), "mask", (F.col("cost") + F.col("w")).alias("cost"), (F.col("height") + F.col("w")).alias("height"), F.array_sort(F.concat("edges", edge)).alias("edges"), F.concat("nodes", F.array("src")).alias("nodes"))

    @staticmethod
    def _merged(active: DataFrame, closed: DataFrame) -> DataFrame:
        """Two partial trees with one root, different words and no other node in common."""
        other = closed.select("pid", "node", "lane", F.col("mask").alias("mask2"), F.col("cost").alias("cost2"), F.col("height").alias("height2"), F.col("edges").alias("edges2"), F.col("nodes").alias("nodes2"))
        both = active.join(other, ["pid", "node", "lane"]).filter(F.col("mask").bitwiseAND(F.col("mask2")) == 0)
        both = both.filter(F.size(F.array_intersect("nodes", "nodes2")) == 1)
        return both.select("pid", "node", "lane", F.col("mask").bitwiseOR(F.col("mask2")).alias("mask"), (F.col("cost") + F.col("cost2")).alias("cost"), F.greatest("height", "height2").alias("height"), F.array_sort(F.concat("edges", "edges2")).alias("edges"), F.array_union("nodes", "nodes2").alias("nodes"))

    # ------------------------------------------------------------ solving
    def solve(self, problems: list[Problem], upto: float | None = None, theta: float = 1.0, park: bool = True) -> None:
        """Sets ``best`` or raises ``bound`` of each problem. With ``park`` one whose bound passes ``upto``, or the least answer found meanwhile,
        is left with its frontier for later.

        ``theta``: an answer will do whose value is at most theta times the least. A problem without answers gets bound -1."""
        rules = self._rules(problems)
        new = [p for p in problems if not p.begun]
        old = [p for p in problems if p.begun]
        self.work.resumed += len(old)
        parts = [materialize(self._start(new, rules), "states")] if new else []
        parts += [self._of(self.waiting, old)] if old and self.waiting is not None else []
        closed = self._of(self.closed, old) if old and self.closed is not None else None
        waiting = reduce(DataFrame.unionByName, parts)
        for p in new:
            p.begun = True
        open_ = {p.pid: p for p in problems}
        self._look(waiting, open_)
        while open_:
            least = {r["pid"]: r["f"] for r in waiting.filter("not done").groupBy("pid").agg(F.min("f").alias("f")).collect()}
            going: dict[int, int] = {}
            found = [p.best[0] for p in problems if p.best] + ([] if upto is None else [upto])
            for pid, p in list(open_.items()):
                floor = least.get(pid)
                if floor is not None and floor > p.bound:
                    p.bound = floor
                    self.work.bounds.append((pid, floor))
                if p.best is not None and (floor is None or p.best[0] <= theta * floor):
                    del open_[pid]
                elif floor is None:
                    p.bound = -1
                    del open_[pid]
                elif park and found and floor > min(found):
                    del open_[pid]
                else:
                    going[pid] = int(min(floor * theta, self.most))
            if not going:
                break
            limits = self.spark.createDataFrame(list(going.items()), "pid int, _b long")
            closed, waiting = self._expand(waiting.join(F.broadcast(limits), "pid", "left"), closed, rules, limits, open_)
        kept = [p for p in problems if p.best is None and p.bound >= 0]
        self.work.waiting += len(kept)
        for name, now in (("waiting", waiting), ("closed", closed)):
            self._keep(name, now, kept, old)

    def _expand(self, judged: DataFrame, closed: DataFrame | None, rules: DataFrame | None, limits: DataFrame, open_: dict[int, Problem]):
        """Expands states within their problems' limits until none is left; what lies above joins the waiting ones."""
        active = judged.filter("f <= _b and not done").drop("_b")
        waiting = judged.filter("_b is null or f > _b or done").drop("_b")
        while True:
            self.work.rounds += 1
            closed = active if closed is None else closed.unionByName(active)
            new = self._checked(self._grown(active, rules).unionByName(self._merged(active, closed)), rules)
            new = materialize(new.join(F.broadcast(limits), "pid"), "states")  # a row per problem
            if not self._look(new, open_):
                return materialize(closed, "closed"), materialize(waiting.unionByName(new.drop("_b")), "waiting")
            waiting = waiting.unionByName(new.filter("f > _b or done").drop("_b"))
            active = new.filter("f <= _b and not done").drop("_b")

    def _look(self, states: DataFrame, open_: dict[int, Problem]) -> int:
        """Notes the least finished tree of each problem; how many states lie within the limits. A row per problem reaches the driver."""
        within = F.count_if(F.expr("f <= _b and not done")) if "_b" in states.columns else F.lit(0)
        name = F.concat_ws("|", F.transform("edges", lambda e: F.concat_ws(">", e["src"], e["dst"])))
        key = F.when(F.col("done"), F.struct(F.col("f").alias("v"), name.alias("name"), "node", "height", "cost", "edges"))
        going = 0
        for r in states.groupBy("pid").agg(within.alias("within"), F.count(F.lit(1)).alias("n"), F.min(key).alias("b")).collect():
            going += r["within"]
            self.work.states += r["n"]
            p, b = open_.get(r["pid"]), r["b"]
            if p is not None and b is not None and (p.best is None or (b["v"], b["name"]) < p.best[:2]):
                p.best = (b["v"], b["name"], b["node"], b["height"], b["cost"], tuple((e["src"], e["dst"]) for e in b["edges"]))
        return going

    def _of(self, states: DataFrame, problems: list[Problem]) -> DataFrame:
        return states.filter(F.col("pid").isin([p.pid for p in problems]))

    def _keep(self, name: str, now: DataFrame | None, kept: list[Problem], old: list[Problem]) -> None:
        """Frontiers of unsolved problems, and of those not worked on now, go on; those of solved ones are dropped."""
        before = getattr(self, name)
        parts = [before.filter(~F.col("pid").isin([p.pid for p in old])) if old else before] if before is not None else []
        parts += [self._of(now, kept)] if kept and now is not None else []
        setattr(self, name, materialize(reduce(DataFrame.unionByName, parts), name) if len(parts) > 1 or old else (parts[0] if parts else None))


def spawn(problem: Problem, pid) -> list[Problem]:
    """The children of a solved problem: they part its remaining answers. Edges not yet forced are taken bottom-up; child i forces those
    before the i-th and forbids it. ``pid`` gives new numbers."""
    value, _, root, _, _, edges = problem.best
    below: dict[int, list[int]] = {}
    for a, b in edges:
        below.setdefault(a, []).append(b)
    order: list[tuple[int, int]] = []

    def walk(node: int) -> None:
        for child in sorted(below.get(node, ())):
            walk(child)
            order.append((node, child))

    walk(root)
    free = [(a, b) for a, b in order if problem.forced.get(b) != a]
    out = []
    for i, (a, b) in enumerate(free):
        forced = problem.forced | {y: x for x, y in free[:i]}
        out.append(Problem(pid(), forced, problem.forbidden | {(a, b)}, value))
    return out


def both_ways(edges: DataFrame, kw: DataFrame, strong: bool) -> DataFrame:
    """Edges taken both ways and the words' own, for anchored search: trees over them rooted at word 0 (node -1) are the undirected answers.
    Words may be inner nodes, unless ``strong``."""
    down = kw.select(F.col("node_id").alias("src"), (-1 - F.col("k")).cast("long").alias("dst"), F.col("w").cast("long").alias("w"))
    up = down.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")
    words = down.filter("dst <> -1").unionByName(up.filter("src = -1") if strong else up)
    lanes = words.select("src", F.lit(0).alias("src_lane"), "dst", F.lit(0).alias("dst_lane"), F.lit(True).alias("solid"), "w")
    return materialize(symmetric(edges).unionByName(lanes), "both_ways")


def first_answer(edges: DataFrame, kw: DataFrame, k: int, bound: int, order: str = "weight") -> tuple | None:
    """The least answer alone: (value, name, root, height, weight, edges)."""
    solver = Solver(edges, kw, k, bound, order)
    problem = Problem(1, {}, frozenset())
    solver.solve([problem])
    return problem.best

