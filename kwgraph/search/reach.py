"""Distance fields: bounded relaxation with one small shuffle per round."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kwgraph.ids import SHIFT
from kwgraph.storage import materialize


#: A frontier of so many rows is sent to the edges whole; a larger one meets them in a shuffle.
FEW = 300_000


#: More kinds of edges than this are not looked at one by one.
KINDS = 2_000

#: Words of so many seeds, with so many states before them, are led back. It steers the work only; results are the same.
LIGHT = 1_000

Kind = tuple[int, int]  # type ordinal and lane of a state


def least_weight(edges: DataFrame) -> int:
    """The least weight of an edge, looked up once for each table of edges; 0 where there is none."""
    if not hasattr(edges, "_least_weight"):
        edges._least_weight = edges.agg(F.min("w")).first()[0] or 0
    return edges._least_weight


def kinds(edges: DataFrame) -> dict[tuple[Kind, Kind], int] | None:
    """The summary of a graph: which kinds of states its edges join, and the least weight of each such kind of edge, looked up once for each table
    of edges. A walk of the graph is a walk of the summary that is no longer. None where there are too many kinds."""
    if not hasattr(edges, "_kinds"):
        ends = [F.shiftright("src", SHIFT).alias("s"), "src_lane", F.shiftright("dst", SHIFT).alias("d"), "dst_lane"]
        found = edges.groupBy(*ends).agg(F.min("w").alias("w")).limit(KINDS + 1).collect()
        edges._kinds = None if len(found) > KINDS else {((r["s"], r["src_lane"]), (r["d"], r["dst_lane"])): r["w"] for r in found}
        if edges._kinds is not None:
            edges._least_weight = min(edges._kinds.values(), default=0)
    return edges._kinds


def _field(summary: dict[tuple[Kind, Kind], int], start: set[Kind], bound: int, forward: bool = False) -> dict[Kind, int]:
    """Least distances of kinds from (or to) those of ``start``, up to ``bound``."""
    out, changed = dict.fromkeys(start, 0), True
    while changed:
        changed = False
        for (src, dst), w in summary.items():
            near, far = (dst, src) if forward else (src, dst)
            if far in out and out[far] + w <= min(bound, out.get(near, bound + 1) - 1):
                out[near], changed = out[far] + w, True
    return out


def _within(node: str, type_: int) -> Column:
    """Ids of one type, as a range, which readers of files can use."""
    return F.col(node).between(F.lit(type_ << SHIFT).cast("long"), F.lit(((type_ + 1) << SHIFT) - 1).cast("long"))


def of_kinds(edges: DataFrame, wanted: set[tuple[Kind, Kind]]) -> DataFrame:
    """The edges of the ``wanted`` kinds."""
    types = sorted({(s[0], d[0]) for s, d in wanted})
    if not types:
        return edges.limit(0)
    ranges = reduce(lambda a, b: a | b, [_within("src", s) & _within("dst", d) for s, d in types])
    exact = reduce(lambda a, b: a | b, [_within("src", s) & (F.col("src_lane") == sl) & _within("dst", d) & (F.col("dst_lane") == dl) for (s, sl), (d, dl) in sorted(wanted)])
    return edges.filter(ranges).filter(exact)


def few(rows: DataFrame, n: int) -> DataFrame:
    return F.broadcast(rows) if n <= FEW else rows


def _met(frontier: DataFrame, edges: DataFrame, far: str, n: int) -> DataFrame:
    return few(frontier, n).join(edges.select("src", "src_lane", "dst", "dst_lane", "w"), (F.col("node") == F.col(far)) & (F.col("lane") == F.col(f"{far}_lane")))


def _met_by_kind(frontier: DataFrame, edges: DataFrame, far: str, wanted: set[tuple[Kind, Kind]]) -> DataFrame | None:
    """_met with edges of the ``wanted`` kinds, of which only those that start at a kind of the frontier are read. Kinds of which the frontier holds many
    states are shuffled with their own edges, the others are broadcast together. None where no wanted edge leads on."""
    counts = frontier.groupBy(F.shiftright("node", SHIFT).alias("t"), "lane").agg(F.count(F.lit(1)).alias("n")).collect()  # a row per kind
    end = 0 if far == "src" else 1
    met = {(r["t"], r["lane"]): (r["n"], {x for x in wanted if x[end] == (r["t"], r["lane"])}) for r in counts}
    met = {kind: x for kind, x in met.items() if x[1]}
    parts, left, room = [], {}, FEW
    for kind, (n, own) in sorted(met.items(), key=lambda x: (x[1][0], x[0])):
        if n <= room:
            left[kind], room = own, room - n
        else:
            parts.append(_met(frontier.filter(_within("node", kind[0]) & (F.col("lane") == kind[1])), of_kinds(edges, own), far, n))
    if left:
        some = reduce(lambda a, b: a | b, [_within("node", t) & (F.col("lane") == lane) for t, lane in left])
        parts.append(_met(frontier.filter(some), of_kinds(edges, set().union(*left.values())), far, FEW - room))
    return reduce(DataFrame.unionByName, parts) if parts else None


def _relax(edges: DataFrame, seeds: DataFrame, bound: int, forward: bool, steps: list[DataFrame] | None = None, wanted: set[tuple[Kind, Kind]] | None = None) -> DataFrame:
    """Rounds of distance_field. Only rows that an edge can still lead on from within the bound meet the edges. ``steps``: takes each round's
    edges within the bound, as (k, src, src_lane, dst, dst_lane, w, d, nxt) with d and nxt of the state they lead to. ``wanted``: edges of these kinds only."""
    near, far = ("src", "dst") if not forward else ("dst", "src")
    least = F.min(F.struct("d", "nxt")).alias("m")
    start = seeds.filter(F.col("w") <= bound).select("k", "node", "lane", F.col("w").cast("long").alias("d"), F.lit(-1).cast("long").alias("nxt"))
    frontier = materialize(start.groupBy("k", "node", "lane").agg(least).select("k", "node", "lane", "m.d", "m.nxt", F.lit(False).alias("again")), "frontier")
    reached = frontier.drop("again")  # all rows so far; a state may come back with a smaller distance
    lightest, repeats = least_weight(edges), 0
    while True:
        within = F.col("d") + lightest <= bound
        n, again = frontier.agg(F.count_if(within), F.count_if(F.col("again"))).first()
        repeats += again
        if not n:
            break
        going = frontier.filter(within).drop("again")
        reach = _met(going, edges, far, n) if wanted is None else _met_by_kind(going, edges, far, wanted)
        if reach is None:
            break
        reach = reach.filter(F.col("d") + F.col("w") <= bound)
        if steps is not None:
            reach = materialize(reach.select("k", "src", "src_lane", "dst", "dst_lane", "w", "d", "nxt"), "steps")
            steps.append(reach)
        step = reach.select("k", F.col(near).alias("n"), F.col(f"{near}_lane").alias("l"), (F.col("d") + F.col("w")).alias("d"), F.col(far).alias("nxt"))
        best = step.groupBy("k", "n", "l").agg(least).select("k", F.col("n").alias("node"), F.col("l").alias("lane"), "m.d", "m.nxt")
        old = reached.groupBy("k", "node", "lane").agg(F.min(F.struct(F.col("d").alias("old"), F.col("nxt").alias("old_nxt"))).alias("o")).select("k", "node", "lane", "o.old", "o.old_nxt")
        better = best.join(old, ["k", "node", "lane"], "left").filter("old is null or d < old or (d = old and old_nxt <> -1 and nxt < old_nxt)")
        frontier = materialize(better.select("k", "node", "lane", "d", "nxt", F.col("old").isNotNull().alias("again")), "frontier")
        reached = reached.unionByName(frontier.drop("again"))
    if repeats:
        reached = reached.groupBy("k", "node", "lane").agg(least).select("k", "node", "lane", "m.d", "m.nxt")
        if steps:  # of a state that came back only the edges at its last distance count
            last = reached.select("k", F.col("node").alias(far), F.col("lane").alias(f"{far}_lane"), "d", "nxt")
            steps[:] = [s.join(last, ["k", far, f"{far}_lane", "d", "nxt"], "left_semi") for s in steps]
    return reached


def distance_field(edges: DataFrame, seeds: DataFrame, bound: int, forward: bool = False) -> DataFrame:
    """Least distances up to ``bound``: (k, node, lane, d, nxt).

    ``seeds(k, node, lane, w)``. Backward (default) relaxation gives distances node -> keyword; forward gives
    distances root -> node. Each round joins the frontier, which is broadcast while it is small, with the edges, keeps
    what improves, and ends when nothing does. ``nxt`` is the neighbour on a shortest path (least on ties)."""
    return _relax(edges, seeds, bound, forward)


def explore(edges: DataFrame, seeds: DataFrame, bound: int) -> tuple[DataFrame, DataFrame]:
    """distance_field backward, and the edges it met: (k, src, src_lane, dst, dst_lane, w, d), every edge from which word k lies within ``bound``, d
    from its end. No other edge is on a path to word k within the bound, so a search goes on in these alone."""
    steps: list[DataFrame] = []
    dist = _relax(edges, seeds, bound, False, steps)
    kinds = "k int, src long, src_lane int, dst long, dst_lane int, w long, d long"
    met = reduce(DataFrame.unionByName, steps).drop("nxt") if steps else edges.sparkSession.createDataFrame([], kinds)
    return dist, met


def nearby(edges: DataFrame, seeds: DataFrame, bound: int) -> DataFrame:
    """The edges on walks to any word within ``bound``, each once."""
    return materialize(explore(edges, seeds, bound)[1].select("src", "src_lane", "dst", "dst_lane", "w").distinct(), "nearby")


def between(edges: DataFrame, seeds: DataFrame, bound: int, group: int) -> tuple[DataFrame, DataFrame]:
    """Of the edges those that walks within ``bound`` from potential roots to words can use, each once, and of ``seeds`` those that such walks can end at. ``group``
    consecutive words make a query. A search for answers in these gives what it gives in the whole graph.

    The summary of kinds rules out edges on no walk from a kind that reaches all words of a query. Words are led back as in explore() only where that is light: words of few
    seeds with few states before them, and of each query the lightest word. Roots can only lie where all of a query's light words meet, and what leads to
    its other words is read from there down; so the seeds of a frequent word, and what lies before a hub, are never led back."""
    summary = kinds(edges)
    if summary is None:
        return edges, seeds
    fits = seeds.filter(F.col("w") <= bound)
    rows = fits.groupBy("k", F.shiftright("node", SHIFT).alias("t"), "lane").agg(F.count(F.lit(1)).alias("n")).collect()  # a row per word and kind
    at: dict[int, dict[Kind, int]] = {}
    for r in rows:
        at.setdefault(int(r["k"]), {})[(r["t"], r["lane"])] = r["n"]
    asked = [range(q * group, (q + 1) * group) for q in sorted({k // group for k in at})]
    asked = [ks for ks in asked if all(k in at for k in ks)]  # a query with a word that nothing holds has no answer
    known, tops, back_kinds, down_kinds = {}, set(), set(), set()
    for ks in asked:
        shape = tuple(frozenset(at[k]) for k in ks)
        if shape not in known:
            fields = [_field(summary, set(s), bound) for s in shape]
            roots = set(fields[0]).intersection(*fields[1:])
            up = _field(summary, roots, bound, forward=True)
            known[shape] = roots, [{(s, d) for (s, d), w in summary.items() if s in up and d in f and up[s] + w + f[d] <= bound} for f in fields]
        tops |= known[shape][0]
        back_kinds = back_kinds.union(*known[shape][1])
    size = {k: sum(at[k].values()) for ks in asked for k in ks}
    rare = [k for k, n in size.items() if n <= LIGHT]
    first = _met_by_kind(fits.filter(F.col("k").isin(rare)).select("k", "node", "lane"), edges, "dst", back_kinds) if rare else None
    before = {} if first is None else {int(r["k"]): r["n"] for r in first.groupBy("k").agg(F.count(F.lit(1)).alias("n")).collect()}
    light: dict[int, int] = {}  # light words, with how many their query has
    for ks in asked:
        best = min(ks, key=lambda k: (size[k], before.get(k, 0), k))
        own = [k for k in ks if k == best or (size[k] <= LIGHT and before.get(k, 0) <= LIGHT)]
        light |= dict.fromkeys(own, len(own))
        fields = known[tuple(frozenset(at[k]) for k in ks)][1]
        down_kinds = down_kinds.union(*[fields[i] for i, k in enumerate(ks) if k not in own])
    steps: list[DataFrame] = []
    back = _relax(edges, fits.filter(F.col("k").isin(list(light))), bound, False, steps, back_kinds)
    q = F.floor(F.col("k") / group).alias("q")
    some = reduce(lambda a, b: a | b, [_within("node", t) & (F.col("lane") == lane) for t, lane in sorted(tops)], F.lit(False))
    needed = fits.sparkSession.createDataFrame(sorted({(k // group, n) for k, n in light.items()}), "q long, needed int")  # a row per query
    met = back.filter(some).groupBy(q, "node", "lane").agg(F.count(F.lit(1)).alias("n")).join(F.broadcast(needed), "q").filter("n = needed")
    roots = materialize(met.select("node", "lane").distinct().select(F.lit(0).alias("k"), "node", "lane", F.lit(0).cast("long").alias("w")), "tops")
    _relax(edges, roots, bound, True, steps, down_kinds)
    ends = ["src", "src_lane", "dst", "dst_lane", "w"]
    near = materialize((reduce(DataFrame.unionByName, [s.select(*ends) for s in steps]) if steps else edges.select(*ends).limit(0)).distinct(), "between")
    states = near.select(F.col("dst").alias("node"), F.col("dst_lane").alias("lane")).unionByName(roots.select("node", "lane")).distinct()
    return near, materialize(fits.join(states, ["node", "lane"], "left_semi").select(*seeds.columns), "seeds_between")


def meets(dist: DataFrame, k: int) -> DataFrame:
    """Potential roots: (node, lane) that reach all k words, with the largest of their distances."""
    return dist.groupBy("node", "lane").agg(F.count(F.lit(1)).alias("words"), F.max("d").alias("height")).filter(F.col("words") == k).select("node", "lane", "height")
