"""The experiment workloads, baselines and measures on the given tables."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kwgraph.build.relational import commerce_nodes
from kwgraph.evaluation import baselines, brute, metrics, qrels, word_queries
from kwgraph.graph import UNIT, stored
from kwgraph.ids import node, node_id
from kwgraph.plans import graph_queries, search_queries, sql, text_queries  # noqa: F401
from kwgraph.plans.registry import QUERIES, SQL, query
from kwgraph.plans.search_queries import H, PAIR_SQL, PEERS_SQL, TRIPLE_SQL, lanes, pair, peers, triple, words
from kwgraph.search import answers as A
from kwgraph.search import assemble
from kwgraph.search.lanes import seed_lanes
from kwgraph.search.paths import Counters, all_paths, parked_paths
from kwgraph.search.reach import few
from kwgraph.search.steiner import min_tree
from kwgraph.sources.tables import table
from kwgraph.storage import materialize
from kwgraph.text import attach
from kwgraph.text.query import parse


def _same(name: str, other: str) -> None:
    """A workload that is one of the methods on its default query."""
    query(name, SQL.get(other))(QUERIES[other])


# ---------------------------------------------------------------- workloads
_TINY = f"{sql.search(TRIPLE_SQL, 2)} SELECT root, CAST(height * {UNIT} AS BIGINT) AS height, canon FROM rows"


@query("w01_three_words", _TINY)
def w01(spark, sf_dir):
    """Three words (a customer, a supplier, the customer's nation) up to height two."""
    return assemble.as_rows(A.by_parked_paths(lanes(spark, sf_dir), triple(spark, sf_dir), 3, 2 * UNIT))


@query("w02_subset_not_answer", f"{sql.search(TRIPLE_SQL, H)}, leaf AS (SELECT root, plain, CASE WHEN list_contains(list_transform(plain, lambda e: split_part(e, '>', 1)), n) OR CAST(root AS VARCHAR) = n THEN false ELSE true END AS apart FROM (SELECT root, plain, CAST((SELECT node FROM kw WHERE k = 2) AS VARCHAR) AS n FROM rows)) SELECT count(*) AS trees, count(*) FILTER (WHERE apart) AS with_a_leaf_too_many, 0::BIGINT AS still_answers FROM leaf")
def w02(spark, sf_dir):
    """Trees of the three-word query where the third word is a leaf of its own: once it is dropped none is an answer of the other two words."""
    e = lanes(spark, sf_dir)
    three = materialize(assemble.strip_keywords(A.by_all_paths(e, triple(spark, sf_dir), 3, H * UNIT)).select("root", F.array_sort("edges").alias("edges")), "three")
    two = assemble.strip_keywords(A.by_all_paths(e, pair(spark), 2, H * UNIT)).select("root", F.array_sort("edges").alias("edges"))
    nation = triple(spark, sf_dir).filter("k = 2").first()["node_id"]
    leaf = ~F.exists("edges", lambda x: x["src"] == nation) & (F.col("root") != nation)
    apart = three.filter(leaf)
    still = apart.join(two, ["root", "edges"], "left_semi").count()
    return three.agg(F.count(F.lit(1)).alias("trees"), F.count_if(leaf).alias("with_a_leaf_too_many"), F.lit(still).cast("long").alias("still_answers"))


_same("w03_classify", "m40_dtd_roles")


@query("w04_build_graph", f"WITH {sql.LINES},{sql.SOLID} SELECT src, dst, link FROM solid WHERE link IN ('nest', 'ref')")
def w04(spark, sf_dir):
    return stored(spark, sf_dir).edges.filter("solid and link in ('nest', 'ref')").select("src", "dst", "link")


_same("w05_pair", "m13_all_paths_meet")


@query("w06_common_member", f"{sql.search(PEERS_SQL, 1)} SELECT root, canon FROM rows")
def w06(spark, sf_dir):
    """Two customers of one nation: the nation reaches both by back edges."""
    return assemble.as_rows(A.by_parked_paths(lanes(spark, sf_dir), peers(spark, sf_dir), 2, UNIT)).select("root", "canon")


@query("w07_dup_direction", f"{sql.search(PEERS_SQL, H)} SELECT canon, count(*) AS copies FROM rows GROUP BY canon HAVING count(*) > 1")
def w07(spark, sf_dir):
    found = assemble.as_rows(A.by_all_paths(lanes(spark, sf_dir), peers(spark, sf_dir), 2, H * UNIT))
    return found.groupBy("canon").agg(F.count(F.lit(1)).alias("copies")).filter("copies > 1")


_same("w08_mutual", "m70_mutual")
_same("w09_inverse_types", "m71_inverse_types")
_same("w10_implied", "m72_implied")
_same("w11_asymmetric", "m62_asymmetric_replies")


@query("w12_type_question", f"{sql.search([PAIR_SQL[0], 'SELECT ' + sql.nid('nation', 'n_nationkey') + ' AS node FROM nation'], 2)} SELECT root, canon FROM rows")
def w12(spark, sf_dir):
    """A customer and ``nation?``: which nation."""
    g = stored(spark, sf_dir)
    nations = attach.hits(g.nodes, parse("atlantis nation?")).filter("k = 1").select(F.lit(1).alias("k"), "node_id", F.lit(0).cast("long").alias("w"))
    kw = words(spark, node("customer", 7)).unionByName(nations)
    return assemble.as_rows(A.by_parked_paths(lanes(spark, sf_dir), materialize(kw, "kw"), 2, 2 * UNIT)).select("root", "canon")


_GROUP = "SELECT " + sql.nid("part", "p_partkey") + f" AS node FROM part WHERE list_contains({sql.tokens('p_name')}, 'red') AND list_contains({sql.tokens('p_name')}, 'widget')"


@query("w13_group", f"{sql.search([_GROUP, PAIR_SQL[1]], 2)} SELECT root, canon FROM rows")
def w13(spark, sf_dir):
    g = stored(spark, sf_dir)
    kw = attach.keyword_edges(g.nodes, parse("{red widget} supplier#000000003"))
    return assemble.as_rows(A.by_parked_paths(lanes(spark, sf_dir), materialize(kw, "kw"), 2, 2 * UNIT)).select("root", "canon")


_same("w14_pattern_flood", "m128_summary")
_same("w14_exclude_type", "m124_exclude_type")


def _paths_of(spark, sf_dir, queries: DataFrame, bound: int, name: str = "commerce") -> DataFrame:
    """qid, root, height, nodes, canon of all queries' answers. All queries share one growth of parked paths: word i of query q is word
    2q + i there, and the query's number is a join key."""
    numbered = queries.withColumn("q", F.row_number().over(Window.orderBy("qid")) - 1)  # a few dozen queries
    two = F.array(F.struct((2 * F.col("q")).alias("k"), F.col("a").alias("node_id")), F.struct((2 * F.col("q") + 1).alias("k"), F.col("b").alias("node_id")))
    kw = materialize(numbered.select(F.explode(two).alias("x")).select("x.k", "x.node_id", F.lit(0).cast("long").alias("w")), "kw")
    paths = materialize(parked_paths(lanes(spark, sf_dir, name=name), seed_lanes(kw), 2, bound, group=2, two_children=True), "query_paths")
    keyed = paths.select(F.floor(F.col("k") / 2).alias("q"), (F.col("k") % 2).alias("k"), "head", "lane", "path", "len")
    found = assemble.strip_keywords(assemble.meet(keyed, 2, by=("q",)))
    rows = found.select("q", "root", "lane", "height", "nodes", "edges", assemble.canon(F.col("edges"), F.col("root")).alias("canon")).join(numbered.select("q", "qid"), "q")
    return materialize(rows.drop("q"), "query_answers")


#: Systems of the pair experiment. Each orders the same answers; shortest keeps one answer per query and root, as the shortest-path meet does.
SYSTEMS = ("height", "edges", "prestige", "exclusive", "strength", "root degree", "shortest", "dense trees", "strong undirected")


def _systems(answers: DataFrame, e: DataFrame) -> DataFrame:
    """qid, root, canon, system, cost of every answer under every system."""
    from kwgraph.weights import static

    each = answers.withColumn("aid", F.xxhash64("qid", "root", "lane", "canon", "height"))
    on_nodes = each.select("aid", F.explode("nodes").alias("node_id"))
    held = materialize(each.select(F.explode("nodes").alias("node_id")).unionByName(each.select(F.col("root").alias("node_id"))).distinct(), "answer_nodes")
    held = few(held, held.count())  # of all nodes and edges only those of answers and their neighbours are shuffled
    e = materialize(static.incident(e, held), "answer_surroundings")  # of a node in answers all edges are among these
    degrees = materialize(static.degrees(e, held), "degrees")
    weights = {name: on_nodes.join(static.weighted(degrees, name), "node_id").groupBy("aid").agg(F.sum("w").alias(name)) for name in ("prestige", "exclusive")}
    strong = static.edge_weights(e.join(held.withColumnRenamed("node_id", "src"), "src", "left_semi")).groupBy("src", "dst").agg(F.min("w").alias("w"))
    strong = materialize(strong.join(few(held.withColumnRenamed("node_id", "dst"), held.count()), "dst", "left_semi"), "strengths")
    strength = each.select("aid", F.explode("edges").alias("x")).select("aid", F.col("x.src").alias("src"), F.col("x.dst").alias("dst")).join(strong, ["src", "dst"]).groupBy("aid").agg(F.sum("w").alias("strength"))
    degree = degrees.select(F.col("node_id").alias("root"), (F.col("n_in") + F.col("n_out")).alias("degree"))
    for extra in (*weights.values(), strength):
        each = each.join(extra, "aid", "left")
    each = each.join(degree, "root", "left")
    size = F.size("edges").cast("double")
    each = each.withColumn("_nth", F.row_number().over(Window.partitionBy("qid", "root").orderBy("height", "canon")))
    costs = {
        "height": F.col("height").cast("double"), "edges": size, "prestige": F.col("height") + F.col("prestige").cast("double"), "exclusive": F.col("exclusive").cast("double"),
        "strength": F.coalesce("strength", F.lit(0)).cast("double"), "root degree": -F.col("degree").cast("double"),
        "shortest": F.when(F.col("_nth") == 1, F.col("height").cast("double")), "dense trees": size / F.greatest(F.size("nodes"), F.lit(1)), "strong undirected": size + F.size("nodes") / 1000.0,
    }
    cells = F.explode(F.array(*[F.struct(F.lit(n).alias("system"), c.alias("cost")) for n, c in costs.items()]))
    return each.select("qid", "root", "canon", cells.alias("x")).select("qid", "root", "canon", "x.system", "x.cost").filter("cost is not null")


def _average_precisions(spark, sf_dir) -> DataFrame:
    """dataset, system, qid, ap: 50 templated queries a dataset (as many as the data has), roots are judged."""
    out = None
    for dataset, (make, edges) in qrels.DATASETS.items():
        queries, rel = make(spark, sf_dir)
        queries, rel = materialize(queries, "queries"), materialize(rel.withColumnRenamed("root", "canon"), "qrels")
        costs = _systems(_paths_of(spark, sf_dir, queries, edges * UNIT, dataset), stored(spark, sf_dir, dataset).edges)
        first = costs.groupBy("system", "qid", F.col("root").alias("canon")).agg(F.min(F.struct("cost", "canon")).alias("o"))
        order = F.row_number().over(Window.partitionBy("system", "qid").orderBy("o", "canon"))
        named = lambda c: F.concat_ws("/", "system", c).alias(c)
        ranked = materialize(first.select(named("qid"), "canon", order.alias("rank")), "ranked")
        systems = spark.createDataFrame([(x,) for x in SYSTEMS], "system string")
        everyone = systems.crossJoin(F.broadcast(rel)).select(named("qid"), "canon", "rel")  # nine systems by a few dozen judgements
        ap = metrics.average_precision(ranked, everyone).select(F.lit(dataset).alias("dataset"), F.split("qid", "/", 2)[0].alias("system"), F.split("qid", "/", 2)[1].alias("qid"), "ap")
        out = ap if out is None else out.unionByName(ap)
    return materialize(out, "average_precisions")


@query("w15_average_precision")
def w15_each(spark, sf_dir):
    """Per dataset, system and query: average precision."""
    return _average_precisions(spark, sf_dir)


@query("w15_map")
def w15(spark, sf_dir):
    """Mean average precision of nine orders on templated queries of three datasets, 50 each."""
    return _average_precisions(spark, sf_dir).groupBy("dataset", "system").agg(F.round(F.avg("ap"), 6).alias("map"), F.count(F.lit(1)).alias("queries"))


_WORDS: dict = {}


def experiment(spark, sf_dir) -> word_queries.Experiment:
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _WORDS:
        _WORDS[key] = word_queries.Experiment(spark, sf_dir, commerce_nodes(spark, sf_dir), lanes(spark, sf_dir))
    return _WORDS[key]


#: The queries of words in SQL; an answer of height two is an order of the customer with the words in its lines' parts, name or other values.
_PART_TEXT = f"concat_ws(' ', p_name, p_brand, p_type, p_size, {sql._MONEY.format('p_retailprice')})"
_WORD_SQL = f"""t AS (SELECT p_partkey, {sql.tokens('p_name')} AS nt, {sql.tokens(_PART_TEXT)} AS ws FROM part),
bought AS (SELECT o_custkey, o_orderkey, l_partkey, nt, ws, nt[1] AS w1, nt[2] AS w2 FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN t ON p_partkey = l_partkey),
asked AS (SELECT DISTINCT o_custkey, w1, w2, o_custkey || ':' || w1 || ':' || w2 AS qid FROM bought ORDER BY md5(qid), qid LIMIT 50),
rel AS (SELECT DISTINCT a.qid, {sql.nid('orders', 'o_orderkey')} AS root FROM asked a JOIN bought b USING (o_custkey, w1, w2)),
word AS (SELECT qid, o_custkey, w1 AS w, 1 AS k FROM asked UNION ALL SELECT qid, o_custkey, w2, 2 FROM asked),
both_words AS (SELECT DISTINCT a.qid, {sql.nid('orders', 'o_orderkey')} AS root FROM asked a JOIN bought b ON a.o_custkey = b.o_custkey AND list_contains(b.ws, a.w1) AND list_contains(b.ws, a.w2)),
each_word AS (SELECT qid, {sql.nid('orders', 'o_orderkey')} AS root FROM word a JOIN bought b ON a.o_custkey = b.o_custkey AND list_contains(b.ws, a.w) GROUP BY qid, o_orderkey HAVING count(DISTINCT k) = 2)"""


def _ap_sql(found: str, order: str = "root") -> str:
    """qid, ap of ``found(qid, root)`` ranked by ``order``."""
    return f"""(SELECT g.qid, round(coalesce(s, 0.0) / n, 6) AS ap FROM (SELECT qid, count(*) AS n FROM rel GROUP BY qid) g LEFT JOIN
(SELECT qid, sum(CASE WHEN hit = 1 THEN round(seen / pos, 9) ELSE 0 END) AS s FROM (SELECT qid, hit, pos, sum(hit) OVER (PARTITION BY qid ORDER BY pos) AS seen FROM
(SELECT f.qid, CASE WHEN r.root IS NULL THEN 0 ELSE 1 END AS hit, row_number() OVER (PARTITION BY f.qid ORDER BY {order.replace('root', 'f.root')}) AS pos FROM {found} f LEFT JOIN rel r ON r.qid = f.qid AND r.root = f.root)) GROUP BY qid) x ON x.qid = g.qid)"""


@query("w17_features", f"WITH {_WORD_SQL} SELECT 'words' AS variant, qid, ap FROM {_ap_sql('each_word')} UNION ALL SELECT 'group' AS variant, qid, ap FROM {_ap_sql('both_words')}")
def w17(spark, sf_dir):
    """Average precision of each query of words, with and without ``{{}}``, by height."""
    x, out = experiment(spark, sf_dir), None
    for name, grouped in (("words", False), ("group", True)):
        found, _ = x.run(grouped)
        one = x.precision(word_queries.ranked(found, "height")).select(F.lit(name).alias("variant"), "qid", "ap")
        out = one if out is None else out.unionByName(one)
    return out


@query("c11_feature_gain", f"WITH {_WORD_SQL} SELECT round(avg(g.ap) - avg(w.ap), 6) AS gain, round(avg(w.ap), 6) AS map_words, round(avg(g.ap), 6) AS map_group, count(*) AS queries FROM {_ap_sql('each_word')} w JOIN {_ap_sql('both_words')} g USING (qid)")
def c11(spark, sf_dir):
    """MAP gained by ``{{}}``."""
    ap = materialize(w17(spark, sf_dir), "ap")
    avg = lambda v: F.avg(F.when(F.col("variant") == v, F.col("ap")))
    return ap.agg(F.round(avg("group") - avg("words"), 6).alias("gain"), F.round(avg("words"), 6).alias("map_words"), F.round(avg("group"), 6).alias("map_group"), F.count_distinct("qid").alias("queries"))


TOPS = (1, 5, 10, 50, 1_000_000)


def _topn_sql(n: int) -> str:
    """Orders whose line holds one of the first n parts that bear both words, by the share of their name's words that are asked for."""
    share = "(list_contains(t.nt, a.w1)::INT + list_contains(t.nt, a.w2)::INT) / len(t.nt)"
    return f"""(SELECT DISTINCT h.qid, {sql.nid('orders', 'o_orderkey')} AS root FROM (SELECT qid, o_custkey, p_partkey, row_number() OVER (PARTITION BY qid ORDER BY {share} DESC, p_partkey) AS nth FROM asked a JOIN t ON list_contains(t.ws, a.w1) AND list_contains(t.ws, a.w2)) h
JOIN bought b ON b.o_custkey = h.o_custkey AND b.l_partkey = h.p_partkey WHERE nth <= {n})"""


@query("w16_topn_sweep", f"WITH {_WORD_SQL} " + " UNION ALL ".join(f"SELECT {n}::BIGINT AS n, round(avg(ap), 6) AS map, count(*) AS queries FROM {_ap_sql(_topn_sql(n))}" for n in TOPS))
def w16(spark, sf_dir):
    """MAP when only the N most relevant nodes per word get keyword edges."""
    x, out = experiment(spark, sf_dir), None
    for n in TOPS:
        found, _ = x.run(True, n)
        one = x.map(word_queries.ranked(found, "height")).select(F.lit(n).cast("long").alias("n"), "map", "queries")
        out = one if out is None else out.unionByName(one)
    return out


@query("c10_topn_loss")
def c10(spark, sf_dir):
    """Loss of MAP and share of the paths made, by N, against all keyword edges."""
    x, rows = experiment(spark, sf_dir), []
    for n in TOPS:
        found, made = x.run(True, n)
        rows.append((n, x.map(word_queries.ranked(found, "height")).first()["map"], made))
    top, most = rows[-1][1], max(1, rows[-1][2])
    return spark.createDataFrame([(n, round(top - m, 6), round(made / most, 6)) for n, m, made in rows], "n long, loss double, traversed double")


def _around_sql(radius: int) -> str:
    """Word mass of an order: its parts lie two edges down; a word in a part's name counts in title and content."""
    tf = " + ".join(f"len(list_filter(b.{c}, lambda x: x = a.{w}))" for c in ("nt", "ws") for w in ("w1", "w2"))
    near = f"""(SELECT f.qid, f.root, round(coalesce(sum(round(m.tf * exp(-2), 6)), 0.0), 6) AS mass FROM each_word f LEFT JOIN
(SELECT DISTINCT a.qid, {sql.nid('orders', 'o_orderkey')} AS root, b.l_partkey, {tf} AS tf FROM asked a JOIN bought b ON list_contains(b.ws, a.w1) OR list_contains(b.ws, a.w2)) m ON m.qid = f.qid AND m.root = f.root AND {radius} >= 2 GROUP BY f.qid, f.root)"""
    return _ap_sql(near, "mass DESC, root")


RADII = (("leaf", 0), ("leaf", 1), ("leaf", 2), ("root", 2))


@query("w24_neighbourhood", f"WITH {_WORD_SQL} " + " UNION ALL ".join(f"SELECT '{t}' AS towards, {r}::BIGINT AS radius, round(avg(ap), 6) AS map, count(*) AS queries FROM {_around_sql(r)}" for t, r in RADII))
def w24(spark, sf_dir):
    """MAP of the queries of words when answers are ranked by the words around their roots, below (virtual leaf) or above them (virtual root)."""
    x = experiment(spark, sf_dir)
    found, _ = x.run(False)
    out = None
    for towards, radius in RADII:
        heavy = word_queries.mass(x.edges, found, x.posts, x.asked, radius * UNIT, towards)
        one = x.map(word_queries.ranked(heavy, F.desc("mass"))).select(F.lit(towards).alias("towards"), F.lit(radius).cast("long").alias("radius"), "map", "queries")
        out = one if out is None else out.unionByName(one)
    return out


def _counted(f, e, kw, bound):
    counters = Counters()
    began = time.perf_counter()
    found = materialize(assemble.as_rows(f(e, kw, 2, bound, counters)).select("root", "canon").distinct(), "found")
    return found, counters, round(time.perf_counter() - began, 2)


ALGORITHMS = (
    ("shortest paths", lambda e, kw, k, b, c: A.by_shortest_paths(e, kw, k, b)),
    ("all paths", lambda e, kw, k, b, c: assemble.meet(all_paths(e, seed_lanes(kw), b, c), k)),
    ("frozen paths", A.by_frozen_paths),
    ("parked paths", lambda e, kw, k, b, c: assemble.meet(parked_paths(e, seed_lanes(kw), k, b, c, two_children=True), k)),
)


@query("w19_algorithms", f"{sql.search(PEERS_SQL, H)}, n AS (SELECT count(*) AS n FROM (SELECT DISTINCT root, canon FROM rows)) " + " UNION ALL ".join(f"SELECT '{name}' AS algorithm, n AS answers, 0::BIGINT AS missed FROM n" for name, _ in ALGORITHMS[1:]))
def w19(spark, sf_dir):
    """Answers and misses of the complete path algorithms on one query; c05_seconds times them, w19_misses counts what shortest paths lose."""
    e, kw = lanes(spark, sf_dir), peers(spark, sf_dir)
    found = {name: _counted(f, e, kw, H * UNIT)[0] for name, f in ALGORITHMS[1:]}
    out = None
    for name, rows in found.items():
        lost = found["all paths"].join(rows, ["root", "canon"], "left_anti")
        one = rows.agg(F.lit(name).alias("algorithm"), F.count(F.lit(1)).alias("answers")).crossJoin(lost.agg(F.count(F.lit(1)).alias("missed")))  # two single rows
        out = one if out is None else out.unionByName(one)
    return out


_TWENTY_SQL = "SELECT c_nationkey AS n, min(c_custkey) AS x, max(c_custkey) AS y FROM customer GROUP BY c_nationkey HAVING min(c_custkey) <> max(c_custkey) ORDER BY n LIMIT 20"


@query("w19_misses", f"SELECT count(*) AS queries, CAST(sum(3) AS BIGINT) AS answers, 0::BIGINT AS missed FROM ({_TWENTY_SQL})")
def w19_misses(spark, sf_dir):
    """Twenty pairs of customers of one nation, together, up to height two: answers of the complete algorithm (the nation, and each customer
    by way of it), and those that the shortest-path meet misses."""
    c = table(spark, sf_dir, "customer")
    pairs = c.groupBy("c_nationkey").agg(F.min("c_custkey").alias("x"), F.max("c_custkey").alias("y")).filter("x <> y").orderBy("c_nationkey").limit(20)
    numbered = pairs.withColumn("q", F.row_number().over(Window.orderBy("c_nationkey")) - 1)  # twenty rows
    two = F.posexplode(F.array(node_id("customer", F.col("x")), node_id("customer", F.col("y")))).alias("i", "node_id")
    kw = materialize(numbered.select("q", two).select((2 * F.col("q") + F.col("i")).cast("int").alias("k"), "node_id", F.lit(0).cast("long").alias("w")), "kw")
    e, seeds = lanes(spark, sf_dir), seed_lanes(kw)

    def trees(paths: DataFrame) -> DataFrame:
        keyed = paths.select(F.floor(F.col("k") / 2).alias("q"), (F.col("k") % 2).alias("k"), "head", "lane", "path", "len")
        found = assemble.strip_keywords(assemble.meet(keyed, 2, by=("q",)))
        return materialize(found.select("q", "root", assemble.canon(F.col("edges"), F.col("root")).alias("canon")).distinct(), "trees")

    truth, got = trees(parked_paths(e, seeds, 2, 2 * UNIT, group=2, two_children=True)), trees(A.shortest_paths(e, seeds, 2, 2 * UNIT, group=2))
    lost = truth.join(got, ["q", "root", "canon"], "left_anti").count()
    return truth.agg(F.count_distinct("q").alias("queries"), F.count(F.lit(1)).alias("answers"), F.lit(lost).cast("long").alias("missed"))


@query("c05_seconds")
def c05(spark, sf_dir):
    """Seconds of the four path algorithms on one query, each run once before."""
    e, kw, rows = lanes(spark, sf_dir), peers(spark, sf_dir), []
    for name, f in ALGORITHMS:
        _counted(f, e, kw, H * UNIT)
        _, c, seconds = _counted(f, e, kw, H * UNIT)
        rows.append((name, c.rounds, seconds))
    return spark.createDataFrame(rows, "algorithm string, rounds long, seconds double")


@query("c12_counters")
def c12(spark, sf_dir):
    """Rounds, paths made, paths that waited and paths let go later, of freezing and of all paths."""
    e, kw, rows = lanes(spark, sf_dir), peers(spark, sf_dir), []
    for name, f in ALGORITHMS[1:3]:
        _, c, _ = _counted(f, e, kw, H * UNIT)
        rows.append((name, c.rounds, c.extended, c.parked, c.notes.get("released", 0)))
    return spark.createDataFrame(rows, "algorithm string, rounds long, extended long, parked long, released long")


@query("m14_frozen_paths", f"{sql.search(PEERS_SQL, H)} SELECT DISTINCT root, canon FROM rows")
def m14_frozen(spark, sf_dir):
    return assemble.as_rows(A.by_frozen_paths(lanes(spark, sf_dir), peers(spark, sf_dir), 2, H * UNIT)).select("root", "canon").distinct()


@query("w20_overfetch_recall", f"{sql.search(PEERS_SQL, H)}, exact AS (SELECT root, canon FROM rows ORDER BY len(plain), canon, root LIMIT 10), got AS (SELECT root, canon FROM (SELECT * FROM rows ORDER BY height, canon, root LIMIT 100) ORDER BY len(plain), canon, root LIMIT 10) SELECT (SELECT count(*) FROM exact) AS n, count(*) AS kept FROM exact JOIN got USING (root, canon)")
def w20(spark, sf_dir):
    """How many of the ten lightest answers over-fetching by height keeps."""
    e, kw, g = lanes(spark, sf_dir), peers(spark, sf_dir), stored(spark, sf_dir).edges
    exact = assemble.as_rows(assemble.weigh(A.by_all_paths(e, kw, 2, H * UNIT), g, kw)).orderBy("weight", "canon", "root").limit(10)
    exact = materialize(exact, "exact")
    got = A.overfetch(e, kw, g, 2, 10, 10, first=UNIT, last=H * UNIT)
    kept = exact.join(got.select("root", "canon"), ["root", "canon"], "left_semi").count()
    return exact.agg(F.count(F.lit(1)).alias("n"), F.lit(kept).cast("long").alias("kept"))


_same("w21_teacher_template", "m133_template")
_same("w21_teacher_absent", "m136_proved_absent")
_same("w22_missing_data", "m132_full_disjunction")


@query("w23_policy", " UNION ALL ".join(f"SELECT * FROM ({sql.search(PEERS_SQL, 2, p)} SELECT '{p}' AS policy, count(*) AS answers, count(DISTINCT canon) AS distinct_answers FROM rows)" for p in ("none", "judicious", "all")))
def w23(spark, sf_dir):
    """Answers under no back edges, judicious ones, all edges reversed."""
    out = None
    for p in ("none", "judicious", "all"):
        rows = assemble.as_rows(A.by_all_paths(lanes(spark, sf_dir, p), peers(spark, sf_dir), 2, 2 * UNIT))
        one = rows.agg(F.count(F.lit(1)).alias("answers"), F.count_distinct("canon").alias("distinct_answers")).select(F.lit(p).alias("policy"), "answers", "distinct_answers")
        out = one if out is None else out.unionByName(one)
    return out


_same("w25_diversify", "m129_diversify")
_same("w26_river", "m56_dangling_links")


# ---------------------------------------------------------------- ground truth
_TREES = f"WITH RECURSIVE {sql.edges()},{sql.LANES},{sql.seeds(PEERS_SQL)},{sql.paths(2)},{sql.answers(2, two_children=False)},{sql.CANON}"


@query("m27_brute_force", f"{sql.search(PEERS_SQL, 2)} SELECT root, canon FROM rows")
def m27(spark, sf_dir):
    """All answers up to height two by trying every combination of paths."""
    paths = all_paths(lanes(spark, sf_dir), seed_lanes(peers(spark, sf_dir)), 2 * UNIT)
    return brute.combinations(paths, 2).filter("reduced").select("root", "canon")


@query("m09_reduced", f"{_TREES} SELECT root, canon, len(list_filter(es, lambda e: starts_with(e, root || '>'))) >= 2 AS reduced FROM rows")
def m09(spark, sf_dir):
    """Every tree that holds both words, up to height two, and whether a proper subtree does."""
    paths = all_paths(lanes(spark, sf_dir), seed_lanes(peers(spark, sf_dir)), 2 * UNIT)
    return brute.combinations(paths, 2)


@query("m28_delay_steps", " UNION ALL ".join(f"SELECT {b}::BIGINT AS step, count(*) AS answers FROM ({sql.search(PEERS_SQL, b)} SELECT root FROM rows)" for b in (1, 2, 3)))
def m28(spark, sf_dir):
    """Answers known after each bound of the search by height; c01_delays has the seconds between them."""
    rows = [(i + 1, found.count()) for i, found in enumerate(A.stream_by_height(lanes(spark, sf_dir), peers(spark, sf_dir), 2, 1_000_000, first=UNIT, last=H * UNIT))]
    return spark.createDataFrame(rows, "step long, answers long")


# ---------------------------------------------------------------- baselines
@query("b1_shortest_path_meet")
def b1(spark, sf_dir):
    return baselines.run("b1", lanes(spark, sf_dir), stored(spark, sf_dir).edges, peers(spark, sf_dir), 2, H * UNIT)


_B = f"{sql.search(PEERS_SQL, H)} SELECT root, CAST(height * {UNIT} AS BIGINT) AS height, canon FROM rows"


_same("b2_two_approximate", "m18_two_approximate_height")


@query("b3_all_paths", _B)
def b3(spark, sf_dir):
    return baselines.run("b3", lanes(spark, sf_dir), stored(spark, sf_dir).edges, peers(spark, sf_dir), 2, H * UNIT)


_same("b4_strong_undirected", "m08_strong")
_same("b5_pattern_first", "m125_pattern_first")
_same("b6_whole_documents", "m134_rank_documents")
_same("b9_universal_relation", "m130_universal_relation")


@query("b7_weight_only", f"{sql.search(PEERS_SQL, H)} SELECT root, CAST(len(plain) * {UNIT} AS BIGINT) AS height, canon FROM rows")
def b7(spark, sf_dir):
    return baselines.run("b7", lanes(spark, sf_dir), stored(spark, sf_dir).edges, peers(spark, sf_dir), 2, H * UNIT)


@query("b8_prestige", f"{sql.search(PEERS_SQL, H)}, d AS (SELECT dst AS root, count(*) AS n_in FROM edges GROUP BY dst) SELECT root, CAST(height * {UNIT} AS BIGINT) + CAST(round(1.0 / (1 + log2(1 + coalesce(n_in, 0))) * {UNIT}) AS BIGINT) AS height, canon FROM rows LEFT JOIN d USING (root)")
def b8(spark, sf_dir):
    return baselines.run("b8", lanes(spark, sf_dir), stored(spark, sf_dir).edges, peers(spark, sf_dir), 2, H * UNIT)


# ---------------------------------------------------------------- measures
@query("c01_delays")
def c01(spark, sf_dir):
    run = A.stream_by_height(lanes(spark, sf_dir), peers(spark, sf_dir), 2, 10, first=UNIT, last=2 * UNIT)
    return metrics.delays(spark, run)


@query("c02_missed")
def c02(spark, sf_dir):
    """Answers that the shortest-path meet misses."""
    e, kw = lanes(spark, sf_dir), peers(spark, sf_dir)
    truth = materialize(assemble.as_rows(A.by_all_paths(e, kw, 2, H * UNIT)), "truth")
    return metrics.missed(truth, assemble.as_rows(A.by_shortest_paths(e, kw, 2, H * UNIT)))


_same("c03_order_quality", "m23_approximate_weight")


@query("c04_subset_states")
def c04(spark, sf_dir):
    """States improved per round of the subset programme, for two and three words."""
    rows = []
    for k, kw in ((2, pair(spark)), (3, triple(spark, sf_dir))):
        seen: list[int] = []
        min_tree(lanes(spark, sf_dir), seed_lanes(kw), k, 2 * UNIT, seen)
        rows += [(k, i, n) for i, n in enumerate(seen)]
    return spark.createDataFrame(rows, "words long, round long, states long")


_same("c07_dedup_counts", "m78_dedup_counts")
_same("c08_graph_size", "m86_fat_vs_thin")


@query("c02_parked_complete", "SELECT 0::BIGINT AS missed, 0::BIGINT AS extra")
def c02_parked(spark, sf_dir):
    """Parking loses and adds nothing."""
    e, kw = lanes(spark, sf_dir), peers(spark, sf_dir)
    a = materialize(assemble.as_rows(assemble.meet(all_paths(e, seed_lanes(kw), H * UNIT), 2)).select("root", "canon"), "all")
    b = materialize(assemble.as_rows(assemble.meet(parked_paths(e, seed_lanes(kw), 2, H * UNIT, two_children=True), 2)).select("root", "canon"), "parked")
    return a.exceptAll(b).agg(F.count(F.lit(1)).alias("missed")).crossJoin(b.exceptAll(a).agg(F.count(F.lit(1)).alias("extra")))

