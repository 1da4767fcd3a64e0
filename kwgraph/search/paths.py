"""Simple paths towards keywords, grown by rounds of joins; with and without parking."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.search.reach import between, distance_field, explore, few, least_weight, meets, nearby
from kwgraph.storage import materialize


@dataclass
class Counters:
    """What the growth did: paths made, parked (kept from growing) and pruned (no root within the bound)."""

    extended: int = 0
    parked: int = 0
    pruned: int = 0
    rounds: int = 0
    notes: dict = field(default_factory=dict)


def seed_paths(seeds: DataFrame) -> DataFrame:
    """A path is its nodes from the head to the keyword; keyword k is node -1-k."""
    word = (-1 - F.col("k")).cast("long")
    return seeds.select("k", F.col("node").alias("head"), "lane", F.array(F.col("node"), word).alias("path"), F.col("w").cast("long").alias("len"))


def grow_once(active: DataFrame, edges: DataFrame, bound: int) -> DataFrame:
    """All acyclic extensions by one edge, cycles judged on node ids."""
    joined = active.join(edges, (F.col("head") == F.col("dst")) & (F.col("lane") == F.col("dst_lane")))
    fits = joined.filter((F.col("len") + F.col("w") <= bound) & ~F.array_contains("path", F.col("src")))
    return fits.select("k", F.col("src").alias("head"), F.col("src_lane").alias("lane"), F.concat(F.array("src"), F.col("path")).alias("path"), (F.col("len") + F.col("w")).alias("len"))


def all_paths(edges: DataFrame, seeds: DataFrame, bound: int, counters: Counters | None = None) -> DataFrame:
    """Every simple path to a keyword with length up to ``bound`` (no parking)."""
    return _grow(edges, seed_paths(seeds.filter(F.col("w") <= bound)), bound, lambda new: new, counters or Counters())


def _grow(edges, start, bound, choose, counters) -> DataFrame:
    active = materialize(start, "paths")
    out, lightest = [active], least_weight(edges)
    while True:
        counters.rounds += 1
        going = active.filter(F.col("len") + lightest <= bound)
        n = going.count()
        if not n:
            break
        active = materialize(choose(grow_once(few(going, n), edges, bound)), "paths")
        out.append(active)
    paths = out[0]
    for p in out[1:]:
        paths = paths.unionByName(p)
    return paths


def potential_roots(edges: DataFrame, seeds: DataFrame, k: int, bound: int) -> DataFrame:
    """(node, lane) from which every word is within ``bound``, by distance fields alone."""
    return meets(distance_field(edges, seeds, bound), k)


def upper_field(edges: DataFrame, roots: DataFrame, bound: int) -> DataFrame:
    """Least distance from any potential root down to each node: (node, lane, up)."""
    seeds = roots.select(F.lit(0).alias("k"), "node", "lane", F.lit(0).cast("long").alias("w"))
    return distance_field(edges, seeds, bound, forward=True).select("node", "lane", F.col("d").alias("up"))


def parked_paths(edges: DataFrame, seeds: DataFrame, k: int, bound: int, counters: Counters | None = None, group: int | None = None, two_children: bool = False) -> DataFrame:
    """Paths that can take part in an answer within ``bound``: those of all_paths whose head is a potential root, and no other path is made.

    One distance field per word tells the potential roots and, for every state, how far each word is, and leaves the edges that lead to a
    word within the bound. Paths are then unrolled over these from the roots
    down: an edge is taken only if the word still lies within what is left of the bound (judged by walks, which never rules out a needed
    simple path). So a path elsewhere is never begun, and one that would end too long stops at its first wrong edge. ``group``: the words are
    those of several queries, ``group`` consecutive ones each; roots are then judged per query, in the edges between potential roots and words only. ``two_children``: roots from which all walks to
    all words begin with the same node, so that no answer can have them as root, are left out."""
    counters = counters or Counters()
    if group is not None:
        edges, seeds = between(edges, seeds, bound, group)
    dist, steps = explore(edges, seeds, bound)
    dist = materialize(dist, "distances")
    if group is None:
        roots, by = meets(dist, k).select("node", "lane"), ["node", "lane"]
        start = dist
    else:
        start, by = dist.withColumn("q", F.floor(F.col("k") / group)), ["q", "node", "lane"]
        roots = start.groupBy(*by).agg(F.count(F.lit(1)).alias("words")).filter(F.col("words") == group).drop("words")
    if two_children:
        first = steps.select("k", F.col("src").alias("node"), F.col("src_lane").alias("lane"), F.col("dst").alias("first"))
        first = first.unionByName(seeds.filter(F.col("w") <= bound).select("k", "node", "lane", (-1 - F.col("k")).cast("long").alias("first")))
        first = first if group is None else first.withColumn("q", F.floor(F.col("k") / group))
        roots = roots.join(first.groupBy(*by).agg(F.min("first").alias("low"), F.max("first").alias("high")).filter("low <> high").select(*by), by, "left_semi")
    start = start.join(materialize(roots, "roots"), by)
    zero = F.lit(0).cast("long")
    active = materialize(start.select("k", F.col("node").alias("head"), "lane", F.array("node").alias("down"), F.col("node").alias("at"), F.col("lane").alias("at_lane"), zero.alias("len")), "down")
    out = None
    onward = steps.select("k", F.col("src").alias("at"), F.col("src_lane").alias("at_lane"), "dst", "dst_lane", "w", "d")
    lightest = least_weight(edges)
    while True:
        counters.rounds += 1
        held = active.join(seeds.select("k", F.col("node").alias("at"), F.col("lane").alias("at_lane"), F.col("w").cast("long").alias("kw")), ["k", "at", "at_lane"])
        ended = held.filter(F.col("len") + F.col("kw") <= bound).select("k", "head", "lane", F.concat("down", F.array((-1 - F.col("k")).cast("long"))).alias("path"), (F.col("len") + F.col("kw")).alias("len"))
        out = ended if out is None else out.unionByName(ended)
        going = active.filter(F.col("len") + lightest <= bound)
        n = going.count()
        if not n:
            return out
        step = few(going, n).join(onward, ["k", "at", "at_lane"]).filter((F.col("len") + F.col("w") + F.col("d") <= bound) & ~F.array_contains("down", F.col("dst")))
        active = materialize(step.select("k", "head", "lane", F.concat("down", F.array("dst")).alias("down"), F.col("dst").alias("at"), F.col("dst_lane").alias("at_lane"), (F.col("len") + F.col("w")).alias("len")), "down")


def frozen_paths(edges: DataFrame, seeds: DataFrame, k: int, bound: int, counters: Counters | None = None) -> DataFrame:
    """Paths to potential roots, by freezing: at each state only a word's first path goes on, later ones wait there; they are let
    go once the state lies under a root, a state that all words have reached. Complete for answers within ``bound``.

    A round grows all paths that may go by one edge, finds new roots, and carries "under a root" one edge further down. ``counters``:
    extended (paths made), parked (paths that waited), notes['released'] (those let go later)."""
    counters = counters or Counters()
    counters.notes.setdefault("released", 0)
    edges = nearby(edges, seeds, bound)  # edges that lead to no word within the bound grow nothing and let nothing go
    new = materialize(seed_paths(seeds.filter(F.col("w") <= bound)), "paths")
    seen: DataFrame | None = None  # word, state, least length so far
    under: DataFrame | None = None  # states under a root, with the least way up
    fresh_under: DataFrame | None = None
    frozen: DataFrame | None = None
    everything: list[DataFrame] = []
    state = ["head", "lane"]
    while True:
        counters.rounds += 1
        everything.append(new)
        # The first path of a word at a state: the least of this round, if it is shorter than any before.
        least = new.groupBy("k", *state).agg(F.min(F.struct("len", "path")).alias("m"))
        firsts = least.select("k", *state, F.col("m.len").alias("len"), F.col("m.path").alias("path"), F.lit(True).alias("first"))
        if seen is not None:
            known = seen.groupBy("k", *state).agg(F.min("d").alias("d"))
            firsts = firsts.join(known, ["k", *state], "left").filter("d is null or len < d").drop("d")
        judged = new.join(firsts, ["k", *state, "len", "path"], "left")
        reached = least.select("k", *state, F.col("m.len").alias("d"))
        seen = reached if seen is None else materialize(seen.unionByName(reached), "seen")
        # New roots, and what lies one edge further down.
        roots = seen.groupBy(*state).agg(F.count_distinct("k").alias("n")).filter(F.col("n") == k).select(*state, F.lit(0).cast("long").alias("up"))
        below = roots
        if fresh_under is not None:
            down = fresh_under.join(edges, (F.col("head") == F.col("src")) & (F.col("lane") == F.col("src_lane")))
            below = roots.unionByName(down.select(F.col("dst").alias("head"), F.col("dst_lane").alias("lane"), (F.col("up") + F.col("w")).alias("up")).filter(F.col("up") <= bound))
        below = below.groupBy(*state).agg(F.min("up").alias("up"))
        if under is not None:
            below = below.join(under.groupBy(*state).agg(F.min("up").alias("old")), state, "left").filter("old is null or up < old").drop("old")
        fresh_under = materialize(below, "under")
        under = fresh_under if under is None else under.unionByName(fresh_under)
        open_ = under.groupBy(*state).agg(F.min("up").alias("up"))
        # Who goes on: first paths, paths at states under a root, and frozen ones that came under one.
        sorted_ = materialize(judged.join(open_, state, "left").withColumn("go", F.coalesce("first", F.lit(False)) | F.coalesce(F.col("len") + F.col("up") <= bound, F.lit(False))), "judged")
        going = sorted_.filter("go").select("k", *state, "path", "len")
        if frozen is not None:
            thaw = materialize(frozen.join(open_, state, "left").withColumn("go", F.coalesce(F.col("len") + F.col("up") <= bound, F.lit(False))).select("k", *state, "path", "len", "go"), "thawed")
            counters.notes["released"] += thaw.filter("go").count()
            going = going.unionByName(thaw.filter("go").drop("go"))
            kept = thaw.filter("not go").drop("go")
        waits = sorted_.filter("not go").select("k", *state, "path", "len")
        counters.parked += waits.count()
        counters.extended += new.count()
        frozen = waits if frozen is None else kept.unionByName(waits)
        new = materialize(grow_once(going, edges, bound), "paths")
        if new.isEmpty() and fresh_under.isEmpty():
            found = everything[0]
            for p in everything[1:]:
                found = found.unionByName(p)
            ends = seen.groupBy(*state).agg(F.count_distinct("k").alias("n")).filter(F.col("n") == k).select(*state)
            return found.join(ends, state, "left_semi")


def parking_report(edges: DataFrame, seeds: DataFrame, k: int, bound: int) -> DataFrame:
    """Per word: paths grown without parking, paths unrolled to the keyword with it, and the share spared."""
    free = all_paths(edges, seeds, bound).groupBy("k").agg(F.count(F.lit(1)).alias("n_all"))
    spared = parked_paths(edges, seeds, k, bound).groupBy("k").agg(F.count(F.lit(1)).alias("n_parked"))
    grown = F.coalesce("n_parked", F.lit(0).cast("long"))
    return free.join(spared, "k", "left").select(F.col("k").cast("long").alias("k"), "n_all", grown.alias("n_grown"), (F.col("n_all") - grown).alias("n_spared"))
