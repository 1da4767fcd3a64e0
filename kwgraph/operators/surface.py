"""The relational surface around the methods, one registered query each, with SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from kwgraph.graph import stored
from kwgraph.plans import sql
from kwgraph.plans.registry import query
from kwgraph.sources.tables import page_links, save_edges, table, xml_rows
from kwgraph.sources.xml_source import register
from kwgraph.storage import working_path

c = F.col


def _sql_query(name: str, text: str, duck: str | None = None) -> None:
    """A query that is SQL in both engines; views of the tables it names are registered first."""
    def run(spark, sf_dir):
        for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "conversations", "pages", "labels", "embeddings", "benchmark"):
            if t in text:
                table(spark, sf_dir, t).createOrReplaceTempView(t)
        return spark.sql(text)

    run.__name__ = name
    query(name, duck or text)(run)


@query("x_scan_parquet", "SELECT l_orderkey, l_partkey, l_suppkey FROM lineitem WHERE l_quantity > 45")
def scan(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").filter("l_quantity > 45").select("l_orderkey", "l_partkey", "l_suppkey")


@query("x_scan_xml", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
def scan_xml(spark, sf_dir):
    """The nations written as XML rows and read back by row tag with a schema."""
    n = table(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey")
    path = working_path(spark, "formats", "xml")
    n.write.format("xml").option("rowTag", "nation").save(path)
    return xml_rows(spark, path, "nation", n.schema)


@query("x_scan_json", "SELECT c_custkey, c_name, c_nationkey FROM customer")
def scan_json(spark, sf_dir):
    rows = table(spark, sf_dir, "customer").select("c_custkey", "c_name", "c_nationkey")
    path = working_path(spark, "formats", "json")
    rows.write.json(path)
    return spark.read.schema(rows.schema).json(path)


@query("x_datasource", "SELECT 'n' || n_nationkey AS id, 'object' AS role FROM nation")
def datasource(spark, sf_dir):
    """Nations as an XML collection, read by the typed source under a type definition that makes them objects."""
    n = table(spark, sf_dir, "nation").select(F.concat(F.lit("n"), "n_nationkey").alias("_id"), "n_name")
    path = working_path(spark, "formats", "typed_xml")
    n.write.format("xml").option("rowTag", "nation").option("rootTag", "nations").save(path)
    register(spark)
    dtd = "<!ELEMENT nations (nation*)> <!ELEMENT nation (n_name)> <!ATTLIST nation id ID #REQUIRED> <!ELEMENT n_name (#PCDATA)>"
    rows = spark.read.format("typed_xml").option("dtd", dtd).load(path)
    return rows.filter("tag = 'nation'").select(c("attrs")["id"].alias("id"), "role")


@query("x_sink_bucketed", f"WITH {sql.edges()} SELECT dst, count(*) AS n FROM edges GROUP BY dst")
def sink_bucketed(spark, sf_dir):
    """The edge table in buckets by target; counting by target needs no shuffle of it."""
    name = f"edges_{uuid.uuid4().hex[:12]}"
    save_edges(stored(spark, sf_dir).edges.select("src", "dst"), name, 8)
    return spark.table(name).groupBy("dst").agg(F.count(F.lit(1)).alias("n"))


@query("x_to_xml", "SELECT n_nationkey, '<ROW>' || chr(10) || '    <n_nationkey>' || n_nationkey || '</n_nationkey>' || chr(10) || '    <n_name>' || n_name || '</n_name>' || chr(10) || '</ROW>' AS fragment FROM nation")
def to_xml(spark, sf_dir):
    return table(spark, sf_dir, "nation").select("n_nationkey", F.to_xml(F.struct("n_nationkey", "n_name")).alias("fragment"))


@query("x_from_xml", "SELECT n_nationkey, n_name FROM nation")
def from_xml(spark, sf_dir):
    back = F.from_xml(F.to_xml(F.struct("n_nationkey", "n_name")), "n_nationkey int, n_name string")
    return table(spark, sf_dir, "nation").select(back.alias("x")).select("x.*")


@query("x_xpath", "SELECT n_nationkey, n_name AS name FROM nation")
def xpath(spark, sf_dir):
    return table(spark, sf_dir, "nation").select("n_nationkey", F.xpath_string(F.to_xml(F.struct("n_nationkey", "n_name")), F.lit("ROW/n_name")).alias("name"))


@query("x_html_links", r"SELECT page_id, CAST(len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS BIGINT) AS n FROM pages WHERE len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) > 0")
def html_links(spark, sf_dir):
    return page_links(table(spark, sf_dir, "pages")).groupBy("page_id").agg(F.count(F.lit(1)).alias("n"))


@query("x_project", "SELECT o_orderkey, o_totalprice * 2 AS twice, upper(o_orderpriority) AS p FROM orders")
def project(spark, sf_dir):
    return table(spark, sf_dir, "orders").select("o_orderkey", (c("o_totalprice") * 2).alias("twice"), F.upper("o_orderpriority").alias("p"))


_sql_query("x_filter_pred", "SELECT o_orderkey FROM orders WHERE o_orderstatus IN ('F', 'O') AND o_totalprice BETWEEN 1000 AND 200000 AND o_orderpriority LIKE '1%' AND o_custkey IS NOT NULL")
_sql_query("x_filter_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey) AND c_nationkey NOT IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 0)")
_sql_query("x_scalar_subquery", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders)")
_sql_query("x_join_theta", "SELECT a.n_nationkey AS n, b.r_regionkey AS r FROM nation a JOIN region b ON a.n_regionkey < b.r_regionkey")
_sql_query("x_join_self", "SELECT a.l_orderkey AS ok, a.l_partkey AS p1, b.l_partkey AS p2 FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey")
_sql_query("x_lateral", "SELECT o.o_orderkey, x.p FROM orders o, LATERAL (SELECT max(l_extendedprice) AS p FROM lineitem WHERE l_orderkey = o.o_orderkey) x")
_sql_query("x_agg_filter", "SELECT o_custkey, count(*) FILTER (WHERE o_orderstatus = 'F') AS done, count(*) AS n FROM orders GROUP BY o_custkey")
_sql_query("x_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 10")
_sql_query("x_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n, CAST(grouping(o_orderstatus) AS BIGINT) AS g FROM orders GROUP BY GROUPING SETS ((o_orderstatus, o_orderpriority), (o_orderpriority), ())")
_sql_query("x_recursive", "WITH RECURSIVE chain(conv_id, turn, depth) AS (SELECT conv_id, turn, CAST(0 AS BIGINT) FROM conversations WHERE turn = 0 UNION ALL SELECT c.conv_id, c.turn, depth + 1 FROM chain JOIN conversations c ON c.conv_id = chain.conv_id AND c.turn = chain.turn + 1) SELECT conv_id, max(depth) AS deepest FROM chain GROUP BY conv_id")
_sql_query("x_listagg", "SELECT n_regionkey, listagg(n_name, ',') WITHIN GROUP (ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey")


@query("x_join_broadcast", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")
def join_broadcast(spark, sf_dir):
    """25 nations: a table of proven size."""
    n = table(spark, sf_dir, "nation")
    return table(spark, sf_dir, "customer").join(F.broadcast(n), c("c_nationkey") == n["n_nationkey"]).select("c_custkey", "n_name")


@query("x_join_shuffle_hash", "SELECT o_orderkey, l_partkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderstatus = 'P'")
def join_shuffle_hash(spark, sf_dir):
    o = table(spark, sf_dir, "orders").filter("o_orderstatus = 'P'").hint("shuffle_hash")
    return o.join(table(spark, sf_dir, "lineitem"), F.expr("o_orderkey = l_orderkey")).select("o_orderkey", "l_partkey")


@query("x_join_sort_merge", "SELECT o_orderkey, l_partkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderstatus = 'O'")
def join_sort_merge(spark, sf_dir):
    o = table(spark, sf_dir, "orders").filter("o_orderstatus = 'O'").hint("merge")
    return o.join(table(spark, sf_dir, "lineitem"), F.expr("o_orderkey = l_orderkey")).select("o_orderkey", "l_partkey")


@query("x_join_cross", "SELECT r_name, event_type FROM region, (SELECT DISTINCT event_type FROM events)")
def join_cross(spark, sf_dir):
    """Five regions by five event types: both sides have proven sizes."""
    return table(spark, sf_dir, "region").select("r_name").crossJoin(table(spark, sf_dir, "events").select("event_type").distinct())


@query("x_join_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 400000)")
def join_semi(spark, sf_dir):
    o = table(spark, sf_dir, "orders").filter("o_totalprice > 400000")
    return table(spark, sf_dir, "customer").join(o, F.expr("c_custkey = o_custkey"), "left_semi").select("c_custkey")


@query("x_join_anti", "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def join_anti(spark, sf_dir):
    return table(spark, sf_dir, "orders").join(table(spark, sf_dir, "lineitem"), F.expr("o_orderkey = l_orderkey"), "left_anti").select("o_orderkey")


@query("x_join_outer", "SELECT o_orderkey, count(l_partkey) AS n FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def join_outer(spark, sf_dir):
    j = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "lineitem"), F.expr("o_orderkey = l_orderkey"), "left")
    return j.groupBy("o_orderkey").agg(F.count("l_partkey").alias("n"))


@query("x_join_range", "SELECT p_partkey, CAST(floor(p_retailprice / 100) AS BIGINT) AS band FROM part WHERE p_retailprice >= 900 AND p_retailprice < 2100")
def join_range(spark, sf_dir):
    """Prices to bands: the range condition is turned into an equality on the band's number, so no nested loop runs."""
    bands = spark.range(9, 21).select(c("id").alias("band"), (c("id") * 100).alias("low"), (c("id") * 100 + 100).alias("high"))
    p = table(spark, sf_dir, "part").withColumn("key", F.floor(c("p_retailprice") / 100))
    return p.join(bands, (c("key") == c("band")) & (c("p_retailprice") >= c("low")) & (c("p_retailprice") < c("high"))).select("p_partkey", "band")


@query("x_join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def join_interval(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "ts")
    a, b = e.filter("event_type = 'view'").alias("a"), e.filter("event_type = 'purchase'").alias("b")
    on = (c("a.user_id") == c("b.user_id")) & c("b.ts").between(c("a.ts"), c("a.ts") + F.expr("INTERVAL 1 HOUR"))
    return a.join(b, on).select(c("a.event_id").alias("a"), c("b.event_id").alias("b"))


@query("x_join_asof", "SELECT p.event_id, (SELECT max(struct_pack(ts := v.ts, id := v.event_id)).id FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts) AS view_id FROM events p WHERE p.event_type = 'purchase'")
def join_asof(spark, sf_dir):
    """Last view before each purchase: one window per user over both kinds of rows, no join."""
    e = table(spark, sf_dir, "events").filter("event_type in ('view', 'purchase')")
    before = Window.partitionBy("user_id").orderBy("ts", F.when(c("event_type") == "view", 0).otherwise(1), "event_id")
    seen = F.last(F.when(c("event_type") == "view", c("event_id")), ignorenulls=True).over(before)
    return e.withColumn("view_id", seen).filter("event_type = 'purchase'").select("event_id", "view_id")


@query("x_agg_hash", "SELECT l_suppkey, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS q FROM lineitem GROUP BY l_suppkey")
def agg_hash(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"), F.sum(c("l_quantity").cast("long")).alias("q"))


@query("x_agg_sort", "SELECT o_custkey, array_to_string(list_sort(list(o_orderkey)), ',') AS ids FROM orders GROUP BY o_custkey")
def agg_sort(spark, sf_dir):
    return table(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.concat_ws(",", F.array_sort(F.collect_list("o_orderkey")).cast("array<string>")).alias("ids"))


@query("x_agg_distinct", "SELECT l_suppkey, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY l_suppkey")
def agg_distinct(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("n"))


@query("x_agg_approx")
def agg_approx(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem")
    return li.agg(F.approx_count_distinct("l_partkey").alias("hll"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("sketch"), F.percentile_approx("l_quantity", 0.5).alias("median"))


@query("x_agg_argmin", "SELECT l_orderkey, arg_min(l_linenumber, (l_extendedprice, l_linenumber)) AS cheapest FROM lineitem GROUP BY l_orderkey")
def agg_argmin(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.min(F.struct("l_extendedprice", "l_linenumber")).alias("m")).select("l_orderkey", c("m.l_linenumber").alias("cheapest"))


@query("x_rollup", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
def rollup(spark, sf_dir):
    return table(spark, sf_dir, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@query("x_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def cube(spark, sf_dir):
    return table(spark, sf_dir, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@query("x_pivot", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY user_id")
def pivot(spark, sf_dir):
    p = table(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).count()
    return p.na.fill(0)


@query("x_unpivot", "SELECT p_partkey, 'brand' AS what, p_brand AS value FROM part UNION ALL SELECT p_partkey, 'type', p_type FROM part")
def unpivot(spark, sf_dir):
    p = table(spark, sf_dir, "part").select("p_partkey", c("p_brand").alias("brand"), c("p_type").alias("type"))
    return p.unpivot("p_partkey", ["brand", "type"], "what", "value")


@query("x_win_rank", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, CAST(ntile(4) OVER w AS BIGINT) AS nt FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def win_rank(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return table(spark, sf_dir, "orders").select("o_orderkey", *[f.over(w).cast("long").alias(n) for f, n in ((F.row_number(), "rn"), (F.rank(), "rk"), (F.dense_rank(), "dr"), (F.ntile(4), "nt"))])


@query("x_window_rank", "SELECT conv_id, turn, percent_rank() OVER w AS pr, cume_dist() OVER w AS cd FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)")
def window_rank(spark, sf_dir):
    w = Window.partitionBy("conv_id").orderBy("turn")
    return table(spark, sf_dir, "conversations").select("conv_id", "turn", F.percent_rank().over(w).alias("pr"), F.cume_dist().over(w).alias("cd"))


@query("x_win_lag", "SELECT conv_id, turn, lag(turn) OVER w AS reply_to, lead(role) OVER w AS next_role, first_value(role) OVER w AS opener FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)")
def win_lag(spark, sf_dir):
    w = Window.partitionBy("conv_id").orderBy("turn")
    return table(spark, sf_dir, "conversations").select("conv_id", "turn", F.lag("turn").over(w).alias("reply_to"), F.lead("role").over(w).alias("next_role"), F.first("role").over(w).alias("opener"))


@query("x_win_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 604800 PRECEDING AND CURRENT ROW) AS n7, CAST(sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS s3 FROM (SELECT *, date_trunc('second', ts) AS t FROM events)".replace("epoch(ts)::BIGINT", "epoch(t)::BIGINT"))
def win_frame(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("sec", F.unix_timestamp("ts"))
    week = Window.partitionBy("user_id").orderBy("sec").rangeBetween(-604800, 0)
    three = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return e.select("event_id", F.count(F.lit(1)).over(week).alias("n7"), F.sum("event_id").over(three).alias("s3"))


@query("x_sort", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 10")
def sort_(spark, sf_dir):
    return table(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(20).select("o_orderkey")


@query("x_limit", "SELECT count(*) AS n FROM (SELECT * FROM orders LIMIT 15)")
def limit(spark, sf_dir):
    return table(spark, sf_dir, "orders").limit(15).agg(F.count(F.lit(1)).alias("n"))


@query("x_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def topk(spark, sf_dir):
    return table(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey", "o_totalprice")


@query("x_topk_group", "SELECT o_orderkey FROM (SELECT o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def topk_group(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, sf_dir, "orders").withColumn("r", F.row_number().over(w)).filter("r <= 3").select("o_orderkey")


@query("x_union", "SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier")
def union(spark, sf_dir):
    return table(spark, sf_dir, "customer").select(c("c_nationkey").alias("k")).unionByName(table(spark, sf_dir, "supplier").select(c("s_nationkey").alias("k")))


@query("x_intersect", "SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier")
def intersect(spark, sf_dir):
    return table(spark, sf_dir, "customer").select(c("c_nationkey").alias("k")).intersectAll(table(spark, sf_dir, "supplier").select(c("s_nationkey").alias("k")))


@query("x_except", "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
def except_(spark, sf_dir):
    return table(spark, sf_dir, "customer").select(c("c_nationkey").alias("k")).exceptAll(table(spark, sf_dir, "supplier").select(c("s_nationkey").alias("k")))


@query("x_distinct", "SELECT DISTINCT p_brand, p_type FROM part")
def distinct(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_brand", "p_type").dropDuplicates()


@query("x_str", "SELECT c_custkey, lower(c_name) AS l, substr(c_name, 10, 4) AS s, lpad(CAST(c_custkey AS VARCHAR), 6, '0') AS p, replace(c_name, '#', '-') AS r, CAST(levenshtein(c_name, 'Customer#000000001') AS BIGINT) AS d FROM customer")
def strings(spark, sf_dir):
    return table(spark, sf_dir, "customer").select("c_custkey", F.lower("c_name").alias("l"), F.substring("c_name", 10, 4).alias("s"), F.lpad(c("c_custkey").cast("string"), 6, "0").alias("p"), F.translate("c_name", "#", "-").alias("r"), F.levenshtein("c_name", F.lit("Customer#000000001")).cast("long").alias("d"))


@query("x_date", "SELECT o_orderkey, strftime(o_orderdate, '%Y-%m') AS m, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS d FROM orders")
def dates(spark, sf_dir):
    return table(spark, sf_dir, "orders").select("o_orderkey", F.date_format("o_orderdate", "yyyy-MM").alias("m"), F.year("o_orderdate").cast("long").alias("y"), F.datediff("o_orderdate", F.lit("1990-01-01").cast("date")).cast("long").alias("d"))


@query("x_math", "SELECT p_partkey, round(log2(p_size + 1), 6) AS l, round(sqrt(p_size), 6) AS s, greatest(p_size, 25) AS g, p_size & 7 AS b FROM part")
def maths(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_partkey", F.round(F.log2(c("p_size") + 1.0), 6).alias("l"), F.round(F.sqrt("p_size"), 6).alias("s"), F.greatest("p_size", F.lit(25)).alias("g"), c("p_size").bitwiseAND(7).alias("b"))


@query("x_array", "SELECT c_custkey, array_to_string(list_sort(string_split(lower(c_mktsegment), '')), '') AS letters, CAST(len(list_distinct(string_split(c_mktsegment, ''))) AS BIGINT) AS n FROM customer")
def arrays(spark, sf_dir):
    letters = F.split(F.lower("c_mktsegment"), "")
    return table(spark, sf_dir, "customer").select("c_custkey", F.concat_ws("", F.array_sort(letters)).alias("letters"), F.size(F.array_distinct(F.split("c_mktsegment", ""))).cast("long").alias("n"))


@query("x_map_struct", "SELECT p_partkey, p_brand AS brand, 2 AS n FROM part")
def maps(spark, sf_dir):
    m = F.map_from_arrays(F.array(F.lit("brand"), F.lit("type")), F.array("p_brand", "p_type"))
    return table(spark, sf_dir, "part").select("p_partkey", m["brand"].alias("brand"), F.size(F.map_keys(m)).alias("n"))


@query("x_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def json_(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("x_variant")
def variant(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "bigint").alias("k"))


@query("x_vector", "SELECT vec_id, CAST(len(embedding) AS BIGINT) AS dim, round(sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))), 4) AS norm FROM embeddings")
def vector(spark, sf_dir):
    norm = F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")))
    return table(spark, sf_dir, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("dim"), F.round(norm, 4).alias("norm"))


@query("x_sample")
def sample(spark, sf_dir):
    """Sampling is the feature here: a tenth of the lines, and half of each status by stratum."""
    o = table(spark, sf_dir, "orders")
    return o.sample(0.1, 7).select("o_orderkey", F.lit("plain").alias("how")).unionByName(o.sampleBy("o_orderstatus", {"F": 0.5, "O": 0.5}, 7).select("o_orderkey", F.lit("by status").alias("how")))


@query("x_sql_udf", "SELECT p_partkey, CAST(round(1.0 / (1 + p_size) * 1000000) AS BIGINT) AS cost FROM part")
def sql_udf(spark, sf_dir):
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION size_cost(n INT) RETURNS BIGINT RETURN CAST(round(1.0D / (1 + n) * 1000000) AS BIGINT)")
    table(spark, sf_dir, "part").createOrReplaceTempView("part")
    return spark.sql("SELECT p_partkey, size_cost(p_size) AS cost FROM part")


@query("x_sql_udtf")
def sql_udtf(spark, sf_dir):
    """``query_words(text)``: the groups of a query as a table function."""
    from kwgraph.functions.udtf import register

    register(spark)
    return spark.sql("SELECT * FROM query_words('{red widget} nation?')")


@query("x_pandas_udf", "SELECT p_partkey, CAST(length(p_name) AS BIGINT) AS n FROM part")
def pandas_udf(spark, sf_dir):
    from kwgraph.functions.udtf import text_length

    return table(spark, sf_dir, "part").select("p_partkey", text_length("p_name").alias("n"))


@query("x_apply_arrow", "SELECT c_nationkey, count(*) AS n FROM customer GROUP BY c_nationkey")
def apply_arrow(spark, sf_dir):
    import pyarrow as pa

    def count(t: pa.Table) -> pa.Table:
        return pa.table({"c_nationkey": pa.array([t.column("c_nationkey")[0].as_py()], pa.int32()), "n": pa.array([t.num_rows], pa.int64())})

    return table(spark, sf_dir, "customer").select("c_nationkey", "c_custkey").groupBy("c_nationkey").applyInArrow(count, "c_nationkey int, n long")
