"""Queries of the formal model, the enumerators and ranked enumeration on the commerce graph."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kwgraph.build.relational import with_back_edges
from kwgraph.graph import UNIT, stored
from kwgraph.ids import node
from kwgraph.plans import sql
from kwgraph.plans.registry import query
from kwgraph.plans.sql import nid
from kwgraph.search import answers as A
from kwgraph.search import assemble, steiner
from kwgraph.search.lanes import seed_lanes, split_connectors
from kwgraph.search.paths import all_paths, parking_report, potential_roots, upper_field
from kwgraph.search.constrained import Solver, both_ways, first_answer
from kwgraph.search.ranked import Enumerator, canon_of, order_ratio
from kwgraph.search.reach import distance_field
from kwgraph.storage import materialize

#: Two words of the default query: one customer's title and one supplier's title (keys exist at every size).
PAIR = (("customer", 7), ("supplier", 3))
PAIR_SQL = [f"SELECT {node(t, k)}::BIGINT AS node" for t, k in PAIR]
PEERS_SQL = [f"SELECT {node('customer', 7)}::BIGINT AS node", f"SELECT {nid('customer', 'min(c_custkey)')} AS node FROM customer WHERE c_custkey <> 7 AND c_nationkey = (SELECT c_nationkey FROM customer WHERE c_custkey = 7)"]
TRIPLE_SQL = [*PAIR_SQL, f"SELECT {nid('nation', 'c_nationkey')} AS node FROM customer WHERE c_custkey = 7"]
H = 3

_LANES: dict = {}


def lanes(spark: SparkSession, sf_dir: str, policy: str = "judicious", name: str = "commerce") -> DataFrame:
    key = (spark.sparkContext.applicationId, sf_dir, policy, name)
    if key not in _LANES:
        g = stored(spark, sf_dir, name)
        _LANES[key] = split_connectors(g.edges if policy == "judicious" else with_back_edges(g.solid, policy))
    return _LANES[key]


def words(spark: SparkSession, *groups) -> DataFrame:
    """k, node_id, w from lists of node ids."""
    rows = [(k, n, 0) for k, g in enumerate(groups) for n in (g if isinstance(g, list) else [g])]
    return spark.createDataFrame(rows, "k int, node_id long, w long")


def pair(spark: SparkSession) -> DataFrame:
    return words(spark, *[node(t, k) for t, k in PAIR])


def peers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer 7 and the first other customer of the same nation."""
    c = spark.read.parquet(f"{sf_dir}/customer.parquet")
    own = c.filter("c_custkey = 7").first()["c_nationkey"]
    other = c.filter(f"c_custkey <> 7 and c_nationkey = {own}").agg(F.min("c_custkey")).first()[0]
    return words(spark, node("customer", 7), node("customer", other))


def triple(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = spark.read.parquet(f"{sf_dir}/customer.parquet").filter("c_custkey = 7").first()["c_nationkey"]
    return words(spark, *[node(t, k) for t, k in PAIR], node("nation", own))


_ROWS = f"SELECT root, CAST(height * {UNIT} AS BIGINT) AS height, canon FROM rows"


# ---------------------------------------------------------------- formal model
@query("m01_graph_edges", f"WITH {sql.edges()} SELECT src, dst, solid, link FROM edges")
def m01(spark, sf_dir):
    return stored(spark, sf_dir).edges.select("src", "dst", "solid", "link")


@query("m01_graph_nodes", f"WITH {sql.LINES}, {sql.NODES} SELECT node_id, type, title, len(props) AS n_props, parent_id FROM nodes")
def m01_nodes(spark, sf_dir):
    return stored(spark, sf_dir).nodes.select("node_id", "type", "title", F.size("props").cast("long").alias("n_props"), "parent_id")


@query("m05_height_weight", f"{sql.search(PAIR_SQL, H)} SELECT root, CAST(height * {UNIT} AS BIGINT) AS height, CAST(len(plain) * {UNIT} AS BIGINT) AS weight, canon FROM rows")
def m05(spark, sf_dir):
    kw, e = pair(spark), lanes(spark, sf_dir)
    found = A.by_all_paths(e, kw, 2, H * UNIT)
    return assemble.as_rows(assemble.weigh(found, stored(spark, sf_dir).edges, kw))


@query("m06_answer_test", f"{sql.search(PAIR_SQL, H)} SELECT root, canon, len(es) AS n_edges FROM rows")
def m06(spark, sf_dir):
    found = A.by_all_paths(lanes(spark, sf_dir), pair(spark), 2, H * UNIT)
    return assemble.strip_keywords(found.withColumn("n_edges", F.size("edges").cast("long"))).withColumn("canon", assemble.canon(F.col("edges"), F.col("root"))).select("root", "canon", "n_edges")


def _undirected_sql(strong: bool, bound: int = 3) -> str:
    """Paths from word 0 to word 1 over edges taken both ways; words are inner nodes only if not strong."""
    word = " UNION ALL SELECT node, CAST(-1 - k AS BIGINT) FROM kw UNION ALL SELECT CAST(-1 - k AS BIGINT), node FROM kw"
    return f"""WITH RECURSIVE {sql.edges()},{sql.seeds(PEERS_SQL)},
both_ways AS (SELECT DISTINCT src, dst FROM (SELECT src, dst FROM edges UNION ALL SELECT dst, src FROM edges{'' if strong else word})),
walk AS (SELECT node AS head, [node, CAST(-2 AS BIGINT)] AS p, 0 AS len FROM kw WHERE k = 1
  UNION ALL SELECT b.src, list_prepend(b.src, p), len + 1 FROM walk JOIN both_ways b ON walk.head = b.dst WHERE len < {bound} AND NOT list_contains(p, b.src) AND b.src <> -1),
closed AS (SELECT list_prepend(CAST(-1 AS BIGINT), p) AS p FROM walk JOIN kw ON kw.k = 0 AND kw.node = walk.head)
SELECT DISTINCT array_to_string(list_sort(list_distinct(list_transform(range(1, len(p)), lambda i: least(p[i], p[i + 1]) || '-' || greatest(p[i], p[i + 1])))), '|') AS canon, CAST(len(p) - 1 AS BIGINT) AS n_edges FROM closed"""


@query("m07_undirected", _undirected_sql(False))
def m07(spark, sf_dir):
    return A.undirected_rows(A.undirected(stored(spark, sf_dir).edges, peers(spark, sf_dir), 2, H * UNIT))


@query("m08_strong", _undirected_sql(True))
def m08(spark, sf_dir):
    return A.undirected_rows(A.undirected(stored(spark, sf_dir).edges, peers(spark, sf_dir), 2, H * UNIT, strong=True))


# ---------------------------------------------------------------- enumeration
_WALKS = f"""WITH RECURSIVE {sql.edges()},{sql.LANES},{sql.seeds(PAIR_SQL)},
walk AS (SELECT k, node, lane, 0 AS d FROM seed UNION SELECT walk.k, lane.src, lane.sl, d + 1 FROM walk JOIN lane ON walk.node = lane.dst AND walk.lane = lane.dl WHERE d < {H}),
dist AS (SELECT k, node, lane, min(d) AS d FROM walk GROUP BY ALL)"""


@query("m10_distance_field", f"{_WALKS} SELECT CAST(k AS BIGINT) AS k, node, CAST(lane AS BIGINT) AS lane, CAST(d * {UNIT} AS BIGINT) AS d FROM dist")
def m10(spark, sf_dir):
    d = distance_field(lanes(spark, sf_dir), seed_lanes(pair(spark)), H * UNIT)
    return d.select(F.col("k").cast("long").alias("k"), "node", F.col("lane").cast("long").alias("lane"), "d")


@query("m11_shortest_path_meet")
def m11(spark, sf_dir):
    return assemble.as_rows(A.by_shortest_paths(lanes(spark, sf_dir), pair(spark), 2, H * UNIT))


@query("m12_simple_paths", f"WITH RECURSIVE {sql.edges()},{sql.LANES},{sql.seeds(PAIR_SQL)},{sql.paths(H)} SELECT CAST(k AS BIGINT) AS k, head, CAST(lane AS BIGINT) AS lane, array_to_string(p, '>') AS path, CAST(len * {UNIT} AS BIGINT) AS len FROM path")
def m12(spark, sf_dir):
    p = all_paths(lanes(spark, sf_dir), seed_lanes(pair(spark)), H * UNIT)
    return p.select(F.col("k").cast("long").alias("k"), "head", F.col("lane").cast("long").alias("lane"), F.concat_ws(">", F.transform("path", lambda x: x.cast("string"))).alias("path"), "len")


@query("m13_all_paths_meet", f"{sql.search(PAIR_SQL, H)} {_ROWS}")
def m13(spark, sf_dir):
    return assemble.as_rows(A.by_all_paths(lanes(spark, sf_dir), pair(spark), 2, H * UNIT))


@query("m13_three_words", f"{sql.search(TRIPLE_SQL, H)} {_ROWS}")
def m13_three(spark, sf_dir):
    return assemble.as_rows(A.by_all_paths(lanes(spark, sf_dir), triple(spark, sf_dir), 3, H * UNIT))


@query("m14_parked_paths", f"{sql.search(PEERS_SQL, H)} {_ROWS}")
def m14(spark, sf_dir):
    return assemble.as_rows(A.by_parked_paths(lanes(spark, sf_dir), peers(spark, sf_dir), 2, H * UNIT))


@query("m15_potential_roots", f"{_WALKS} SELECT node, CAST(lane AS BIGINT) AS lane, CAST(max(d) * {UNIT} AS BIGINT) AS height FROM dist GROUP BY node, lane HAVING count(*) = 2")
def m15(spark, sf_dir):
    r = potential_roots(lanes(spark, sf_dir), seed_lanes(pair(spark)), 2, H * UNIT)
    return r.select("node", F.col("lane").cast("long").alias("lane"), "height")


@query("m15_upper_field", f"""{_WALKS}, root AS (SELECT node, lane FROM dist GROUP BY node, lane HAVING count(*) = 2),
down AS (SELECT node, lane, 0 AS d FROM root UNION SELECT lane.dst, lane.dl, d + 1 FROM down JOIN lane ON down.node = lane.src AND down.lane = lane.sl WHERE d < 1)
SELECT node, CAST(lane AS BIGINT) AS lane, CAST(min(d) * {UNIT} AS BIGINT) AS up FROM down GROUP BY node, lane""")
def m15_upper(spark, sf_dir):
    e = lanes(spark, sf_dir)
    roots = materialize(potential_roots(e, seed_lanes(pair(spark)), 2, H * UNIT).select("node", "lane"), "roots")
    return upper_field(e, roots, UNIT).select("node", F.col("lane").cast("long").alias("lane"), "up")


@query("m14_parking_report")
def m14_report(spark, sf_dir):
    return parking_report(lanes(spark, sf_dir), seed_lanes(pair(spark)), 2, H * UNIT)


@query("m16_by_height", f"{sql.search(PEERS_SQL, H)} {_ROWS} ORDER BY height, canon, root LIMIT 10")
def m16(spark, sf_dir):
    return A.top_by_height(lanes(spark, sf_dir), peers(spark, sf_dir), 2, 10, first=UNIT, last=H * UNIT)


@query("m17_overfetch", f"{sql.search(PEERS_SQL, H)} SELECT * FROM (SELECT root, CAST(height * {UNIT} AS BIGINT) AS height, CAST(len(plain) * {UNIT} AS BIGINT) AS weight, canon FROM rows ORDER BY height, canon, root LIMIT 100) ORDER BY weight, canon, root LIMIT 10")
def m17(spark, sf_dir):
    return A.overfetch(lanes(spark, sf_dir), peers(spark, sf_dir), stored(spark, sf_dir).edges, 2, 10, 10, first=UNIT, last=H * UNIT)


def _within(n: int) -> str:
    """Oracle of an approximate order: n answers or all there are, each a true one, none twice, all within the factor."""
    return f"{sql.search(PEERS_SQL, H)} SELECT least({n}, count(*)) AS answers, least({n}, count(*)) AS true_answers, true AS within FROM rows"


def approximate(spark, sf_dir, order: str, n: int = 5, theta: float = 2.0) -> DataFrame:
    """Partition and spawn with a subroutine that may return an answer of up to ``theta`` times the least value."""
    e, kw = lanes(spark, sf_dir), peers(spark, sf_dir)
    found = Enumerator(Solver(e, kw, 2, H * UNIT, order), theta=theta).first(n)
    got = spark.createDataFrame([(a["root"], a["canon"]) for a in found], "root long, canon string")
    truth = assemble.as_rows(A.by_parked_paths(e, kw, 2, H * UNIT)).select("root", "canon").distinct()
    true = got.distinct().join(truth, ["root", "canon"], "left_semi").count()
    return spark.createDataFrame([(len(found), true, order_ratio([a["value"] for a in found])[0] <= theta)], "answers long, true_answers long, within boolean")


@query("m18_two_approximate_height", _within(5))
def m18(spark, sf_dir):
    return approximate(spark, sf_dir, "height")


@query("m19_two_child_repair", f"""{_WALKS},
step AS (SELECT k, node, lane, first, min(cost) AS cost FROM (SELECT d.k, l.src AS node, l.sl AS lane, l.dst AS first, d.d + 1 AS cost FROM lane l JOIN dist d ON d.node = l.dst AND d.lane = l.dl WHERE d.d < {H}
  UNION ALL SELECT k, node, lane, CAST(-1 - k AS BIGINT), 0 FROM seed) GROUP BY ALL),
best AS (SELECT k, node, lane, min(cost) AS c, arg_min(first, (cost, first)) AS f FROM step GROUP BY ALL),
word AS (SELECT b.k, b.node, b.lane, b.c, b.f, (SELECT min(cost) FROM step s WHERE s.k = b.k AND s.node = b.node AND s.lane = b.lane AND s.first <> b.f) AS o FROM best b)
SELECT node, CAST(lane AS BIGINT) AS lane, CAST(height * {UNIT} AS BIGINT) AS height, repaired FROM (SELECT x.node, x.lane, x.f = y.f AS repaired,
  CASE WHEN x.f <> y.f THEN greatest(x.c, y.c) ELSE least(CASE WHEN x.o IS NOT NULL THEN greatest(x.o, y.c) END, CASE WHEN y.o IS NOT NULL THEN greatest(x.c, y.o) END) END AS height
  FROM word x JOIN word y ON x.k = 0 AND y.k = 1 AND x.node = y.node AND x.lane = y.lane) WHERE height IS NOT NULL""")
def m19(spark, sf_dir):
    from kwgraph.search.repair import two_child

    out = two_child(lanes(spark, sf_dir), seed_lanes(pair(spark)), 2, H * UNIT)
    return out.select("node", F.col("lane").cast("long").alias("lane"), "height", "repaired")


@query("m20_steiner_weight", f"{sql.search(PAIR_SQL, 4)} SELECT CAST(min(len(plain)) * {UNIT} AS BIGINT) AS cost FROM rows")
def m20(spark, sf_dir):
    best = steiner.min_tree(lanes(spark, sf_dir), seed_lanes(pair(spark)), 2, 6 * UNIT)
    return best.agg(F.min("cost").alias("cost"))


@query("m20_least_tree", f"{sql.search(TRIPLE_SQL, H)} SELECT CAST(min(len(plain)) * {UNIT} AS BIGINT) AS cost, true AS is_answer FROM rows")
def m20_tree(spark, sf_dir):
    """The least tree of three words itself, looked up among all answers."""
    e, kw = lanes(spark, sf_dir), triple(spark, sf_dir)
    cost, _, root, _, _, edges = first_answer(e, kw, 3, H * UNIT)
    truth = assemble.as_rows(A.by_parked_paths(e, kw, 3, H * UNIT)).filter((F.col("root") == root) & (F.col("canon") == canon_of(edges, root)))
    return truth.agg(F.lit(cost).cast("long").alias("cost"), (F.count(F.lit(1)) > 0).alias("is_answer"))


def enumerator(spark, sf_dir, order: str = "weight", **how) -> Enumerator:
    return Enumerator(Solver(lanes(spark, sf_dir), peers(spark, sf_dir), 2, H * UNIT, order), **how)


def _ranking(spark, found: list[dict]) -> DataFrame:
    """pos, value, root, canon; ties are in (canon, root) order, and those of the last value, of which any may come, go unnamed."""
    last = found[-1]["value"] if found else None
    rows = sorted(found, key=lambda a: (a["value"], a["canon"], a["root"]))
    named = [(i + 1, a["value"], *((a["root"], a["canon"]) if a["value"] < last else (None, None))) for i, a in enumerate(rows)]
    return spark.createDataFrame(named, "pos long, value long, root long, canon string")


def _ranked_sql(order: str, n: int) -> str:
    return f"""{sql.search(PEERS_SQL, H)}, top AS (SELECT row_number() OVER (ORDER BY {order}, canon, root) AS pos, CAST({order} * {UNIT} AS BIGINT) AS value, root, canon FROM rows ORDER BY pos LIMIT {n})
SELECT pos, value, CASE WHEN value < max(value) OVER () THEN root END AS root, CASE WHEN value < max(value) OVER () THEN canon END AS canon FROM top"""


@query("m21_by_weight", _ranked_sql("len(plain)", 5))
def m21(spark, sf_dir):
    return _ranking(spark, enumerator(spark, sf_dir).first(5))


@query("m22_ranked_by_height", _ranked_sql("height", 4))
def m22(spark, sf_dir):
    return _ranking(spark, enumerator(spark, sf_dir, "height").first(4))


@query("m23_approximate_weight", _within(5))
def m23(spark, sf_dir):
    return approximate(spark, sf_dir, "weight")


_KINDS = " UNION ALL ".join([f"SELECT 'directed' AS kind, canon FROM ({sql.search(PEERS_SQL, 2)} SELECT DISTINCT canon, root FROM rows)", *[f"SELECT '{kind}' AS kind, canon FROM ({_undirected_sql(strong, 2)})" for kind, strong in (("strong", True), ("undirected", False))]])


@query("m24_arbitrary_order", _KINDS)
def m24(spark, sf_dir):
    """All answers of the three kinds up to height two, as the paths meet."""
    kw, edges = peers(spark, sf_dir), stored(spark, sf_dir).edges
    out = assemble.as_rows(A.by_all_paths(lanes(spark, sf_dir), kw, 2, 2 * UNIT)).select("root", "canon").distinct().select(F.lit("directed").alias("kind"), "canon")
    for kind, strong in (("strong", True), ("undirected", False)):
        out = out.unionByName(A.undirected_rows(A.undirected(edges, kw, 2, 2 * UNIT, strong=strong)).select(F.lit(kind).alias("kind"), "canon"))
    return out


def _anchored_sql(strong: bool, n: int) -> str:
    return f"""SELECT pos, n_edges, CASE WHEN n_edges < max(n_edges) OVER () THEN canon END AS canon FROM (
SELECT row_number() OVER (ORDER BY n_edges, canon) AS pos, n_edges, canon FROM ({_undirected_sql(strong)}) ORDER BY pos LIMIT {n})"""


def _anchored(spark, sf_dir, strong: bool, n: int, theta: float = 1.0) -> DataFrame:
    kw = peers(spark, sf_dir)
    solver = Solver(both_ways(stored(spark, sf_dir).edges, kw, strong), kw, 2, H * UNIT, anchor=True)
    found = Enumerator(solver, theta=theta).first(n)
    rows = sorted((len(a["edges"]), "|".join(sorted(f"{min(e)}-{max(e)}" for e in a["edges"]))) for a in found)
    return spark.createDataFrame([(i + 1, m, c if m < rows[-1][0] else None) for i, (m, c) in enumerate(rows)], "pos long, n_edges long, canon string")


@query("m25_strong_by_weight", _anchored_sql(True, 4))
def m25(spark, sf_dir):
    return _anchored(spark, sf_dir, True, 4)


@query("m25_undirected_by_weight", _anchored_sql(False, 4))
def m25_undirected(spark, sf_dir):
    return _anchored(spark, sf_dir, False, 4)


@query("m26_lane_edges", f"WITH {sql.edges()},{sql.LANES} SELECT src, CAST(sl AS BIGINT) AS src_lane, dst, CAST(dl AS BIGINT) AS dst_lane FROM lane")
def m26(spark, sf_dir):
    return lanes(spark, sf_dir).select("src", F.col("src_lane").cast("long").alias("src_lane"), "dst", F.col("dst_lane").cast("long").alias("dst_lane"))


@query("m30_serial", _ranked_sql("len(plain)", 4))
def m30(spark, sf_dir):
    return _ranking(spark, enumerator(spark, sf_dir, parallel="serial", gate=False, park=False).first(4))


@query("m31_batch", _ranked_sql("len(plain)", 4))
def m31(spark, sf_dir):
    return _ranking(spark, enumerator(spark, sf_dir, gate=False, park=False).first(4))


@query("m33_gate", _ranked_sql("len(plain)", 4))
def m33(spark, sf_dir):
    return _ranking(spark, enumerator(spark, sf_dir, gate=True, park=False).first(4))


@query("m34_resume", _ranked_sql("len(plain)", 5))
def m34(spark, sf_dir):
    """Parked problems go on from their frontiers."""
    return _ranking(spark, enumerator(spark, sf_dir, gate=True, park=True).first(5))


@query("m35_gate_and_park", _ranked_sql("len(plain)", 4))
def m35(spark, sf_dir):
    return _ranking(spark, enumerator(spark, sf_dir, gate=True, park=True).first(4))


@query("m36_eager", _ranked_sql("len(plain)", 4))
def m36(spark, sf_dir):
    return _ranking(spark, enumerator(spark, sf_dir, spawn="eager").first(4))


@query("m32_progressive_bounds", "SELECT 0::BIGINT AS falling, 0::BIGINT AS above_next_answer, true AS raised")
def m32(spark, sf_dir):
    """Lower bounds of the sub-problems while they are worked on: they only rise, and none passes an answer let out later."""
    run = enumerator(spark, sf_dir)
    seen: dict[int, int] = {}
    falling = above = 0
    done = 0
    out = []
    for a in run:
        for pid, b in run.solver.work.bounds[done:]:
            falling += b < seen.get(pid, 0)
            seen[pid] = b
        done = len(run.solver.work.bounds)
        out.append(a["value"])
        if len(out) == 4:
            break
    above = sum(b < a for a, b in zip(out, out[1:], strict=False))
    raised = len(run.solver.work.bounds) > len(seen)
    return spark.createDataFrame([(falling, above, raised)], "falling long, above_next_answer long, raised boolean")
