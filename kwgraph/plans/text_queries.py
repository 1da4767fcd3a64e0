"""Queries of text, weights and ranking, patterns and navigation, earlier paradigms."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.answers import post
from kwgraph.evaluation import metrics
from kwgraph.graph import UNIT, stored
from kwgraph.ids import ORDINAL, SHIFT, node
from kwgraph.patterns import candidates, trees
from kwgraph.plans import sql
from kwgraph.plans.registry import query
from kwgraph.plans.search_queries import H, PEERS_SQL, lanes, peers
from kwgraph.rank import score
from kwgraph.relational import paradigms
from kwgraph.search import answers as A
from kwgraph.search import assemble
from kwgraph.sources.tables import table
from kwgraph.storage import materialize
from kwgraph.text import attach, index, lm
from kwgraph.text.query import parse
from kwgraph.weights import dynamic, static

WORDS = ["red", "widget"]
_TEXT = f"WITH {sql.TEXT}"
_WANTED = "'red', 'widget'"
_POSTS: dict = {}


def posts(spark, sf_dir) -> DataFrame:
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _POSTS:
        _POSTS[key] = materialize(index.postings(stored(spark, sf_dir).nodes), "postings")
    return _POSTS[key]


@query("m90_tokens", f"WITH t AS (SELECT doc_id, {sql.tokens('text')} AS t FROM documents) SELECT doc_id, CAST(len(t) AS BIGINT) AS n, t[1] AS first FROM t")
def m90(spark, sf_dir):
    t = table(spark, sf_dir, "documents").select("doc_id", index.terms(F.col("text")).alias("t"))
    return t.select("doc_id", F.size("t").cast("long").alias("n"), F.get("t", 0).alias("first"))


@query("m91_postings", f"{_TEXT} SELECT term, node_id, field, tf, CAST(field_len AS BIGINT) AS field_len FROM posts")
def m91(spark, sf_dir):
    return posts(spark, sf_dir)


@query("m92_statistics", f"{_TEXT} SELECT term, field, CAST(sum(tf) AS BIGINT) AS cf, count(*) AS df FROM posts GROUP BY term, field")
def m92(spark, sf_dir):
    return index.stats(posts(spark, sf_dir))


def _lm_sql(field: str, mu: float = 10.0, smoothing: str = "dirichlet") -> str:
    form = {"dirichlet": "ln((tf{i} + {mu} * p{i}) / (len + {mu}))", "jm": "ln(0.5 * tf{i} / greatest(len, 1) + 0.5 * p{i})"}[smoothing]
    sums = " + ".join(f"round({form.format(i=i, mu=mu)}, 6)" for i in range(2))
    return f"""tot_{field} AS (SELECT sum(len({sql.tokens('text')})) AS n FROM fields WHERE field = '{field}'),
cf_{field} AS (SELECT greatest(coalesce(sum(tf) FILTER (term = 'red'), 0), 0.5) / any_value(n) AS p0, greatest(coalesce(sum(tf) FILTER (term = 'widget'), 0), 0.5) / any_value(n) AS p1 FROM posts, tot_{field} WHERE field = '{field}'),
s_{field} AS (SELECT node_id, round({sums}, 6) AS score FROM (SELECT node_id, any_value(field_len) AS len, coalesce(sum(tf) FILTER (term = 'red'), 0) AS tf0, coalesce(sum(tf) FILTER (term = 'widget'), 0) AS tf1
  FROM posts WHERE field = '{field}' AND term IN ({_WANTED}) GROUP BY node_id), cf_{field})"""


@query("m93_language_model", f"{_TEXT}, {_lm_sql('content')} SELECT node_id, score FROM s_content")
def m93(spark, sf_dir):
    return lm.score(posts(spark, sf_dir), index.field_lengths(stored(spark, sf_dir).nodes), WORDS)


@query("m93_jelinek_mercer", f"{_TEXT}, {_lm_sql('content', smoothing='jm')} SELECT node_id, score FROM s_content")
def m93_jm(spark, sf_dir):
    return lm.score(posts(spark, sf_dir), index.field_lengths(stored(spark, sf_dir).nodes), WORDS, smoothing="jm")


_MIXED = f"{_TEXT}, {_lm_sql('title')}, {_lm_sql('content')}, mixed AS (SELECT coalesce(t.node_id, c.node_id) AS node_id, round(0.6 * coalesce(t.score, -60.0) + 0.4 * coalesce(c.score, -60.0), 6) AS score FROM s_title t FULL JOIN s_content c ON t.node_id = c.node_id)"


@query("m94_mixture", f"{_MIXED} SELECT node_id, score FROM mixed")
def m94(spark, sf_dir):
    return lm.mixed(posts(spark, sf_dir), index.field_lengths(stored(spark, sf_dir).nodes), WORDS)


@query("m95_structure", f"WITH {sql.LINES}, {sql.NODES} SELECT node_id, round(log2((SELECT count(*) FROM nodes)::DOUBLE / (SELECT count(*) FROM nodes WHERE type = 'nation')), 6) AS score FROM nodes WHERE type = 'nation'")
def m95(spark, sf_dir):
    return lm.structure_score(stored(spark, sf_dir).nodes, ["nation"])


def _prestige(form: str) -> str:
    return f"WITH {sql.edges()}, d AS (SELECT n AS node_id, sum(i) AS n_in, sum(o) AS n_out FROM (SELECT dst AS n, 1 AS i, 0 AS o FROM edges UNION ALL SELECT src, 0, 1 FROM edges) GROUP BY n) SELECT node_id, CAST(round({form} * {UNIT}) AS BIGINT) AS w FROM d"


@query("m96_prestige", _prestige("1.0 / (1 + log2(1 + n_in))"))
def m96(spark, sf_dir):
    return static.nodes(stored(spark, sf_dir).edges)


@query("m96_exclusive", _prestige("log2(2 + n_in + n_out)"))
def m96_exclusive(spark, sf_dir):
    return static.nodes(stored(spark, sf_dir).edges, "exclusive")


@query("m97_edge_strength", f"WITH {sql.edges()} SELECT src, dst, CAST(round(log2(1.0 + count(*) OVER (PARTITION BY src, link)) * {UNIT}) AS BIGINT) AS w FROM edges")
def m97(spark, sf_dir):
    return static.edge_weights(stored(spark, sf_dir).edges).select("src", "dst", "w")


_HITS = f"hits AS (SELECT node_id FROM posts WHERE field <> 'structure' AND term IN ({_WANTED}) GROUP BY node_id HAVING count(DISTINCT term) = 2)"


@query("m98_dynamic_weights", f"{_MIXED}, {_HITS}, s AS (SELECT h.node_id, score FROM hits h JOIN mixed m ON h.node_id = m.node_id), x AS (SELECT max(score) AS hi, min(score) AS lo FROM s) SELECT node_id, CAST(round({UNIT} + CASE WHEN hi = lo THEN 0.0 ELSE (hi - score) / (hi - lo) END * {3 * UNIT}) AS BIGINT) AS w FROM s, x")
def m98(spark, sf_dir):
    g = stored(spark, sf_dir)
    hits = attach.hits(g.nodes, parse("{red widget}"))
    return dynamic.keyword_edges(hits, lm.mixed(posts(spark, sf_dir), index.field_lengths(g.nodes), WORDS)).select("node_id", "w")


def _around(spark, sf_dir, towards: str) -> DataFrame:
    g = stored(spark, sf_dir)
    hits = attach.hits(g.nodes.filter("type = 'part'"), parse("{red widget}"))
    return dynamic.neighbourhood(g.edges, hits, posts(spark, sf_dir), WORDS, radius=UNIT, towards=towards).select("node_id", "score")


def _around_sql(near: str, far: str) -> str:
    return f"""WITH {sql.edges()}, {sql.NODES},{sql.FIELDS},{sql.POSTINGS}, {_HITS},
ball AS (SELECT node_id AS hit, node_id AS node, 0 AS d FROM hits UNION SELECT h.node_id, e.{far}, 1 FROM hits h JOIN edges e ON e.{near} = h.node_id),
tf AS (SELECT node_id, sum(tf) AS tf FROM posts WHERE term IN ({_WANTED}) AND field <> 'structure' GROUP BY node_id)
SELECT h.node_id, round(ln(1 + coalesce(sum(round(tf.tf * exp(-b.d), 6)), 0.0)), 6) AS score FROM hits h LEFT JOIN (SELECT hit, node, min(d) AS d FROM ball GROUP BY ALL) b ON b.hit = h.node_id LEFT JOIN tf ON tf.node_id = b.node GROUP BY h.node_id"""


@query("m99_neighbourhood_leaf", _around_sql("src", "dst"))
def m99(spark, sf_dir):
    return _around(spark, sf_dir, "leaf")


@query("m100_neighbourhood_root", _around_sql("dst", "src"))
def m100(spark, sf_dir):
    return _around(spark, sf_dir, "root")


_COST = f"CAST(round({UNIT} + {{0}} * {3 * UNIT}) AS BIGINT) AS w"


@query("m101_normalise", f"""{_TEXT}, {_lm_sql('content')}, x AS (SELECT max(score) AS hi, min(score) AS lo FROM s_content)
SELECT 'minmax' AS method, node_id, {_COST.format('CASE WHEN hi = lo THEN 0.0 ELSE (hi - score) / (hi - lo) END')} FROM s_content, x
UNION ALL SELECT 'rank', node_id, {_COST.format('percent_rank() OVER (ORDER BY score DESC)')} FROM s_content
UNION ALL SELECT 'quantile', node_id, {_COST.format('(ntile(4) OVER (ORDER BY score DESC, node_id) - 1) / 3.0')} FROM s_content""")
def m101(spark, sf_dir):
    g = stored(spark, sf_dir)
    scored = lm.score(posts(spark, sf_dir), index.field_lengths(g.nodes), WORDS).withColumn("k", F.lit(0))
    out = None
    for method in ("minmax", "rank", "quantile"):
        one = dynamic.to_cost(scored, method).select(F.lit(method).alias("method"), "node_id", "w")
        out = one if out is None else out.unionByName(one)
    return out


def _scored(spark, sf_dir) -> DataFrame:
    """Answers of two customers' titles with their pooled language-model value and weight."""
    g = stored(spark, sf_dir)
    kw = peers(spark, sf_dir)
    found = assemble.weigh(A.by_all_paths(lanes(spark, sf_dir), kw, 2, H * UNIT), g.edges, kw)
    stripped = post.first_of_each(post.with_canon(assemble.strip_keywords(found)))
    values = score.answer_lm(stripped, posts(spark, sf_dir), index.node_lengths(g.nodes), index.field_lengths(g.nodes), _ANSWER_WORDS)
    return materialize(stripped.join(values, "canon"), "scored")


_ANSWER_WORDS = ["customer#000000007", "automobile"]


def _pooled(field: str) -> str:
    """Per answer: length of the field over all its nodes, occurrences of the words, and the field's smoothed value."""
    tf = ", ".join(f"coalesce(sum(len(list_filter(t, lambda x: x = '{w}'))), 0) AS tf{i}" for i, w in enumerate(_ANSWER_WORDS))
    cf = ", ".join(f"greatest(coalesce(sum(len(list_filter(t, lambda x: x = '{w}'))), 0)::DOUBLE, 0.5) / sum(len(t)) AS p{i}" for i, w in enumerate(_ANSWER_WORDS))
    value = " + ".join(f"round(ln((tf{i} + 10.0 * p{i}) / (n + 10.0)), 6)" for i in range(2))
    return f"""c_{field} AS (SELECT {cf} FROM split WHERE field = '{field}'),
v_{field} AS (SELECT canon, {value} AS v FROM (SELECT canon, coalesce(sum(len(t)), 0) AS n, {tf} FROM member JOIN split USING (node_id) WHERE field = '{field}' GROUP BY canon), c_{field})"""


_ENDS = "list_concat([root], list_transform(plain, lambda e: CAST(split_part(e, '>', 1) AS BIGINT)), list_transform(plain, lambda e: CAST(split_part(e, '>', 2) AS BIGINT)))"
_SCORED = f"""{sql.search(PEERS_SQL, H)}, {sql.NODES}, {sql.FIELDS}, split AS (SELECT node_id, field, {sql.tokens('text')} AS t FROM fields),
one AS (SELECT canon, CAST(min(height) * {UNIT} AS BIGINT) AS height, CAST(min(len(plain)) * {UNIT} AS BIGINT) AS weight FROM rows GROUP BY canon),
member AS (SELECT DISTINCT canon, unnest({_ENDS}) AS node_id FROM rows), {_pooled('title')}, {_pooled('content')},
pooled AS (SELECT canon, height, weight, round(0.6 * t.v + 0.4 * c.v, 6) AS lm_value FROM one JOIN v_title t USING (canon) JOIN v_content c USING (canon)),
ends AS (SELECT min(-lm_value) AS l0, max(-lm_value) AS l1, min(weight) AS w0, max(weight) AS w1 FROM pooled),
final AS (SELECT canon, height, weight, round(0.5 * CASE WHEN l0 = l1 THEN 0.0 ELSE (-lm_value - l0) / (l1 - l0) END + 0.5 * CASE WHEN w0 = w1 THEN 0.0 ELSE (weight - w0) / (w1 - w0) END, 6) AS score FROM pooled, ends)"""


@query("m102_answer_lm", f"{_SCORED} SELECT canon, lm_value FROM pooled")
def m102(spark, sf_dir):
    return _scored(spark, sf_dir).select("canon", "lm_value")


@query("m103_final_score", f"{_SCORED} SELECT canon, score, row_number() OVER (ORDER BY score, canon) AS rank FROM final")
def m103(spark, sf_dir):
    return score.final(_scored(spark, sf_dir)).select("canon", "score", F.col("rank").cast("long").alias("rank"))


@query("m104_weight_only", f"{sql.search(PEERS_SQL, H)} SELECT canon, CAST(min(len(plain)) * {UNIT} AS BIGINT) AS weight FROM rows GROUP BY canon ORDER BY weight, canon LIMIT 10")
def m104(spark, sf_dir):
    return score.top(_scored(spark, sf_dir), "weight", 10).select("canon", "weight")


@query("m105_top_n", f"{_MIXED}, {_HITS} SELECT node_id FROM (SELECT h.node_id, row_number() OVER (ORDER BY score DESC, h.node_id) AS r FROM hits h JOIN mixed m ON h.node_id = m.node_id) WHERE r <= 5")
def m105(spark, sf_dir):
    g = stored(spark, sf_dir)
    hits = attach.hits(g.nodes, parse("{red widget}")).join(lm.mixed(posts(spark, sf_dir), index.field_lengths(g.nodes), WORDS), "node_id")
    return attach.top_n(hits, 5).select("node_id")


@query("m106_structure_word", f"SELECT {sql.nid('nation', 'n_nationkey')} AS node_id FROM nation")
def m106(spark, sf_dir):
    return attach.hits(stored(spark, sf_dir).nodes, parse("atlantis nation?")).filter("k = 1").select("node_id")


@query("m107_groups", f"SELECT {sql.nid('part', 'p_partkey')} AS node_id FROM part WHERE list_contains({sql.tokens('p_name')}, 'red') AND list_contains({sql.tokens('p_name')}, 'widget')")
def m107(spark, sf_dir):
    return attach.hits(stored(spark, sf_dir).nodes, parse("{red widget}")).select("node_id")


@query("m04_keyword_edges", f"{_TEXT} SELECT DISTINCT node_id FROM posts WHERE term = 'widget'")
def m04(spark, sf_dir):
    return attach.keyword_edges(stored(spark, sf_dir).nodes, parse("widget red")).filter("k = 0").select("node_id")


_RANKED_SQL = """WITH ranked(qid, canon, rank) AS (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) FROM orders),
good AS (SELECT o_custkey AS qid, o_orderkey AS canon FROM orders WHERE o_orderpriority = '1-URGENT'),
j AS (SELECT r.qid, r.rank, CASE WHEN g.canon IS NULL THEN 0 ELSE 1 END AS hit FROM ranked r LEFT JOIN good g ON r.qid = g.qid AND r.canon = g.canon),
p AS (SELECT qid, CASE WHEN hit = 1 THEN sum(hit) OVER (PARTITION BY qid ORDER BY rank) / rank ELSE 0 END AS p FROM j),
ap AS (SELECT g.qid, round(coalesce(any_value(s), 0.0) / count(*), 6) AS ap FROM good g LEFT JOIN (SELECT qid, sum(round(p, 9)) AS s FROM p GROUP BY qid) USING (qid) GROUP BY g.qid)"""


def _ranked_orders(spark, sf_dir):
    """A ranking with known truth: orders of each customer by price, urgent ones relevant."""
    from pyspark.sql import Window

    o = table(spark, sf_dir, "orders")
    ranked = o.select(F.col("o_custkey").alias("qid"), F.col("o_orderkey").alias("canon"), F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")).alias("rank"))
    return ranked, o.filter("o_orderpriority = '1-URGENT'").select(F.col("o_custkey").alias("qid"), F.col("o_orderkey").alias("canon"), F.lit(1).alias("rel"))


@query("m108_inverted_index", "SELECT 0::BIGINT AS differing")
def m108(spark, sf_dir):
    """The stored index and a scan for the query's words give the same postings."""
    stored_rows = posts(spark, sf_dir).filter(F.col("term").isin(WORDS)).select("term", "node_id", "field", "tf", "field_len")
    scanned = index.postings_of(stored(spark, sf_dir).nodes, WORDS).select("term", "node_id", "field", "tf", "field_len")
    return stored_rows.exceptAll(scanned).unionByName(scanned.exceptAll(stored_rows)).agg(F.count(F.lit(1)).alias("differing"))


@query("m109_average_precision", f"{_RANKED_SQL} SELECT qid, ap FROM ap")
def m109(spark, sf_dir):
    return metrics.average_precision(*_ranked_orders(spark, sf_dir))


@query("c09_map", f"{_RANKED_SQL} SELECT round(avg(ap), 6) AS map, count(*) AS queries FROM ap")
def c09(spark, sf_dir):
    return metrics.mean_average_precision(*_ranked_orders(spark, sf_dir))


@query("m110_height_weight_correlation", f"{_SCORED} SELECT round(coalesce(corr(a, b), 0.0), 4) AS spearman, count(*) AS n FROM (SELECT rank() OVER (ORDER BY height) + (count(*) OVER (PARTITION BY height) - 1) / 2.0 AS a, rank() OVER (ORDER BY weight) + (count(*) OVER (PARTITION BY weight) - 1) / 2.0 AS b FROM pooled)")
def m110(spark, sf_dir):
    return metrics.rank_correlation(_scored(spark, sf_dir), "height", "weight")


# ---------------------------------------------------------------- patterns
def _patterned(spark, sf_dir) -> DataFrame:
    ranked = score.final(_scored(spark, sf_dir))
    return materialize(trees.of(ranked), "patterned")


_TYPE = "CASE {0} >> 54 " + " ".join(f"WHEN {v} THEN '{k}'" for k, v in ORDINAL.items()) + " END"


@query("m120_patterns", f"{sql.search(PEERS_SQL, H)}, one AS (SELECT canon, arg_min(root, (height, root)) AS root FROM rows GROUP BY canon) SELECT canon, {_TYPE.format('root')} AS root_type FROM one")
def m120(spark, sf_dir):
    p = _patterned(spark, sf_dir)
    return p.select("canon", F.split("pattern", r"\(")[0].alias("root_type"))


@query("m121_next_best", f"{_SCORED} SELECT canon, score FROM final ORDER BY score, canon LIMIT 1 OFFSET 1")
def m121(spark, sf_dir):
    p = _patterned(spark, sf_dir)
    seen = p.orderBy("score", "canon").limit(1)
    return trees.next_best(p, seen).select("canon", "score")


#: The types on an answer's edges from the root on; for answers that are two paths this tells patterns apart as their trees of types do.
_SHAPES = f"""{_SCORED}, shape AS (SELECT canon, string_agg(DISTINCT s, ';' ORDER BY s) AS shape FROM (SELECT canon, CAST(root >> 54 AS VARCHAR) || ':' || array_to_string(list_sort(list_transform(plain,
  lambda e: CAST(CAST(split_part(e, '>', 1) AS BIGINT) >> 54 AS VARCHAR) || '>' || CAST(CAST(split_part(e, '>', 2) AS BIGINT) >> 54 AS VARCHAR))), ',') AS s FROM (SELECT canon, arg_min(root, (height, root)) AS root, arg_min(plain, (height, root)) AS plain FROM rows GROUP BY canon)) GROUP BY canon)"""


@query("m122_next_of_pattern", f"{_SHAPES}, often AS (SELECT shape FROM final JOIN shape USING (canon) GROUP BY shape HAVING count(*) > 1 ORDER BY min((score, canon)) LIMIT 1) SELECT canon, score FROM final JOIN shape USING (canon) JOIN often USING (shape) ORDER BY score, canon LIMIT 1 OFFSET 1")
def m122(spark, sf_dir):
    """The second answer of the best pattern that has one, among those that hold a chosen node."""
    p = _patterned(spark, sf_dir)
    often = p.groupBy("pattern").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("score", "canon")).alias("least")).filter("n > 1").orderBy("least").first()
    if often is None:  # no pattern has a second answer
        return p.select("canon", "score").limit(0)
    first = p.filter(F.col("canon") == often["least"]["canon"])
    return trees.next_of_pattern(p, first, often["pattern"], [node("customer", 7)]).select("canon", "score")


@query("m123_next_new_pattern")
def m123(spark, sf_dir):
    p = _patterned(spark, sf_dir)
    return trees.next_new_pattern(p, p.orderBy("score", "canon").limit(1), ["region"]).select("canon", "score", "pattern")


@query("m124_exclude_type", f"{sql.search(PEERS_SQL, H)} SELECT DISTINCT canon FROM rows WHERE root >> 54 <> 6 AND len(list_filter(plain, lambda e: CAST(split_part(e, '>', 1) AS BIGINT) >> 54 = 6 OR CAST(split_part(e, '>', 2) AS BIGINT) >> 54 = 6)) = 0")
def m124(spark, sf_dir):
    return trees.exclude_types(_patterned(spark, sf_dir), ["orders"]).select("canon")


def _chains(spark, sf_dir):
    e = stored(spark, sf_dir).edges
    return candidates.generate(candidates.type_edges(e), "customer", "customer", 2)


@query("m125_pattern_first", f"{sql.search(PEERS_SQL, 2)} SELECT root, canon FROM rows")
def m125(spark, sf_dir):
    """Every type tree of up to two edges a side, each run as joins, in one union."""
    kw = {r["k"]: r["node_id"] for r in peers(spark, sf_dir).collect()}
    chains = candidates.prune(_chains(spark, sf_dir), candidates.single_targets(stored(spark, sf_dir).edges))
    out = None
    for c in chains:
        one = candidates.evaluate(c, lanes(spark, sf_dir), kw[0], kw[1])
        out = one if out is None else out.unionByName(one)
    steps = F.array_distinct(F.concat(assemble.path_edges(F.col("p0")), assemble.path_edges(F.col("p1"))))
    return out.select("root", assemble.canon(steps, F.col("root")).alias("canon"))


@query("m126_pruned_candidates")
def m126(spark, sf_dir):
    chains = _chains(spark, sf_dir)
    kept = set(candidates.prune(chains, candidates.single_targets(stored(spark, sf_dir).edges)))
    return spark.createDataFrame([("/".join(c.left), "/".join(c.right), c in kept) for c in chains], "left string, right string, kept boolean")


@query("m127_expand_pattern", f"{sql.search(PEERS_SQL, 2)} SELECT root, canon FROM rows WHERE len(plain) = 2 AND root >> 54 = 2")
def m127(spark, sf_dir):
    """One pattern, found by search, expanded by joins: the nation that both customers' references lead to."""
    kw = {r["k"]: r["node_id"] for r in peers(spark, sf_dir).collect()}
    out = candidates.evaluate(candidates.Chain(("nation", "customer"), ("nation", "customer")), lanes(spark, sf_dir), kw[0], kw[1])
    steps = F.concat(assemble.path_edges(F.col("p0")), assemble.path_edges(F.col("p1")))
    return out.select("root", assemble.canon(steps, F.col("root")).alias("canon"))


@query("m128_summary", f"{sql.search(PEERS_SQL, H)}, one AS (SELECT canon, {_TYPE.format('arg_min(root, (height, root))')} AS root_type, min(height) AS height FROM rows GROUP BY canon) SELECT root_type, count(*) AS n, CAST(min(height) * {UNIT} AS BIGINT) AS least FROM one GROUP BY ROLLUP (root_type)")
def m128(spark, sf_dir):
    s = trees.summary(_patterned(spark, sf_dir))
    return s.filter("pattern is null").select("root_type", "n", "least")


@query("m129_diversify")
def m129(spark, sf_dir):
    return score.diversify(_patterned(spark, sf_dir).withColumn("qid", F.lit("q")).select("qid", "canon", "nodes", "score"))


# ---------------------------------------------------------------- earlier paradigms
_JOINS = [("nation", "customer", "c_nationkey = n_nationkey"), ("customer", "orders", "o_custkey = c_custkey"), ("orders", "lineitem", "l_orderkey = o_orderkey")]


@query("m130_universal_relation", "SELECT n_name, o_orderpriority FROM nation JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey")
def m130(spark, sf_dir):
    return paradigms.universal({t: table(spark, sf_dir, t) for t in ("nation", "customer", "orders", "lineitem")}, _JOINS, ["n_name", "o_orderpriority"])


_CHAIN = ("SELECT c_custkey AS ck FROM customer", "SELECT o_custkey AS ck, o_orderkey AS ok FROM orders", "SELECT DISTINCT l_orderkey AS ok, l_partkey AS pk FROM lineitem")


def _chain(spark, sf_dir):
    return [table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("ck")), table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("ck"), F.col("o_orderkey").alias("ok")), table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("ok"), F.col("l_partkey").alias("pk")).distinct()]


@query("m131_full_answers", f"SELECT ck, ok, pk FROM ({_CHAIN[0]}) JOIN ({_CHAIN[1]}) USING (ck) JOIN ({_CHAIN[2]}) USING (ok)")
def m131(spark, sf_dir):
    return paradigms.full_answers(_chain(spark, sf_dir), ["ck", "ok"]).select("ck", "ok", "pk")


@query("m132_full_disjunction", f"SELECT DISTINCT ck, ok, pk FROM ({_CHAIN[0]}) FULL JOIN ({_CHAIN[1]}) USING (ck) FULL JOIN ({_CHAIN[2]}) USING (ok)")
def m132(spark, sf_dir):
    return paradigms.full_disjunction(_chain(spark, sf_dir), ["ck", "ok"]).select("ck", "ok", "pk")


def _template(spark, sf_dir):
    return table(spark, sf_dir, "orders").join(table(spark, sf_dir, "lineitem"), F.expr("l_orderkey = o_orderkey")).select("o_custkey", "l_partkey", "o_orderkey")


@query("m133_template", "SELECT o_custkey, l_partkey, o_orderkey FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE o_custkey = 7")
def m133(spark, sf_dir):
    return paradigms.bind(_template(spark, sf_dir), {"o_custkey": 7})


_ASKED_WORDS = ["the", "thereare", "token"]
_DOC_TF = ", ".join(f"len(list_filter(t, lambda x: x = '{w}')) AS tf{i}" for i, w in enumerate(_ASKED_WORDS))
_DOC_P = ", ".join(f"greatest(0.5, sum(tf{i}))::DOUBLE / greatest(1, sum(n)) AS p{i}" for i in range(3))


@query("m134_rank_documents", f"WITH d AS (SELECT doc_id, len(t) AS n, {_DOC_TF} FROM (SELECT doc_id, {sql.tokens('text')} AS t FROM documents)), c AS (SELECT {_DOC_P} FROM d) SELECT doc_id, round({' + '.join(f'round(ln((tf{i} + 100.0 * p{i}) / (n + 100.0)), 6)' for i in range(3))}, 6) AS score FROM d, c WHERE tf0 + tf1 + tf2 > 0")
def m134(spark, sf_dir):
    return lm.rank_documents(table(spark, sf_dir, "documents"), _ASKED_WORDS)


@query("m135_lowest_common_ancestor", f"WITH {sql.LINES} SELECT DISTINCT {sql.nid('orders', 'a.l_orderkey')} AS node FROM lines a JOIN lines b ON a.l_orderkey = b.l_orderkey AND a.l_linenumber = 1 AND b.l_linenumber = 2")
def m135(spark, sf_dir):
    from kwgraph.build.relational import lines

    li = lines(spark, sf_dir)
    nest = li.select(F.col("line_id").alias("child"), (F.lit(ORDINAL["orders"] << SHIFT) + F.col("l_orderkey")).alias("parent"))
    hits = li.filter("l_linenumber in (1, 2)").select((F.col("l_linenumber") - 1).alias("k"), F.col("line_id").alias("node"))
    return paradigms.lowest_common_ancestors(nest, hits, 2)


_ASKED = "SELECT o_custkey, l_partkey FROM (SELECT o_custkey, min(l_suppkey) AS s FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_custkey) JOIN (SELECT DISTINCT l_suppkey, l_partkey FROM lineitem) ON l_suppkey = s"


@query("m136_proved_absent", f"SELECT o_custkey, l_partkey FROM ({_ASKED}) EXCEPT SELECT o_custkey, l_partkey FROM orders JOIN lineitem ON l_orderkey = o_orderkey")
def m136(spark, sf_dir):
    """Asked of every customer with orders: all parts that the first of their suppliers has delivered to anyone."""
    li = table(spark, sf_dir, "lineitem")
    first = table(spark, sf_dir, "orders").join(li, F.expr("l_orderkey = o_orderkey")).groupBy("o_custkey").agg(F.min("l_suppkey").alias("l_suppkey"))
    asked = first.join(li.select("l_suppkey", "l_partkey").distinct(), "l_suppkey").select("o_custkey", "l_partkey")
    return paradigms.absent(_template(spark, sf_dir), asked)
