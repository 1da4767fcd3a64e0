"""Queries and relevance judgements for the retrieval experiments, made by SQL-like templates on the given tables.

A dataset has templates; 50 instances are chosen by key hash, as far as the data has as many. Judgements come from the tables alone, never from the enumerators.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from kwgraph.ids import node_id
from kwgraph.sources.tables import table
from kwgraph.storage import materialize


def _pick(df: DataFrame, key: str, n: int) -> DataFrame:
    return materialize(df.orderBy(F.xxhash64(key), key).limit(n), "picked")


def foremost(rows: DataFrame, by: Column, n: int) -> DataFrame:
    """The rows that can be among the first ``n`` different ones by the whole number ``by``, repeats included: those up to the n-th of its values, or a later one.
    The least values of n * 64 lots are n different values, or there are no more than the lots hold; so rows are not shuffled to find them."""
    least = rows.select(by.alias("v")).groupBy(F.pmod(F.hash("v"), F.lit(64 * n)).alias("lot")).agg(F.min("v").alias("v"))
    cut = least.orderBy("v").limit(n).agg(F.max("v").alias("v"), F.count("v").alias("n")).first()
    return rows.filter(by <= cut["v"]) if cut["n"] == n else rows


def commerce(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """queries(qid, template, a, b) as pairs of node ids, and qrels(qid, canon, rel).

    order_part: a customer and a part of one of their orders; relevant is the order that holds it. order_supplier: the same with a supplier.
    peers: two customers of one nation; relevant is the tree through the nation."""
    o, li, cu = (table(spark, sf_dir, t) for t in ("orders", "lineitem", "customer"))
    lines = li.select("l_orderkey", "l_partkey", "l_suppkey")
    pairs = materialize(lines.join(o.select("o_orderkey", "o_custkey").hint("shuffle_hash"), F.expr("l_orderkey = o_orderkey")).drop("l_orderkey"), "pairs")
    made = []
    for template, target, col in (("order_part", "part", "l_partkey"), ("order_supplier", "supplier", "l_suppkey")):
        key = F.concat_ws(":", F.lit(template), "o_custkey", "t")
        chosen = _pick(foremost(pairs.select("o_custkey", F.col(col).alias("t")), F.xxhash64(key), 17).distinct().withColumn("key", key), "key", 17)
        made.append((template, chosen.select(node_id("customer", F.col("o_custkey")).alias("a"), node_id(target, F.col("t")).alias("b"), F.concat_ws(":", F.lit(template), "o_custkey", "t").alias("qid"), "o_custkey", "t"), col))
    queries = rel = None
    for template, q, col in made:
        own = pairs.join(F.broadcast(q), (pairs["o_custkey"] == q["o_custkey"]) & (pairs[col] == q["t"])).select("qid", node_id("orders", F.col("o_orderkey")).alias("root")).distinct().withColumn("rel", F.lit(1))
        q = q.select("qid", F.lit(template).alias("template"), "a", "b")
        queries, rel = (q, own) if queries is None else (queries.unionByName(q), rel.unionByName(own))
    two = _pick(cu.groupBy("c_nationkey").agg(F.min("c_custkey").alias("x"), F.max("c_custkey").alias("y")).filter("x <> y"), "c_nationkey", 16)
    qid = F.concat_ws(":", F.lit("peers"), "c_nationkey")
    queries = queries.unionByName(two.select(qid.alias("qid"), F.lit("peers").alias("template"), node_id("customer", F.col("x")).alias("a"), node_id("customer", F.col("y")).alias("b")))
    rel = rel.unionByName(two.select(qid.alias("qid"), node_id("nation", F.col("c_nationkey")).alias("root"), F.lit(1).alias("rel")))
    return queries, rel


def clickstream(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """event_nation: an event and the nation of its customer, relevant is the tree from the event; one_user: two events of one customer,
    relevant is the tree from that customer."""
    e, cu = table(spark, sf_dir, "events"), table(spark, sf_dir, "customer")
    own = _pick(e.join(cu, F.expr("user_id = c_custkey")).select("event_id", "c_nationkey"), "event_id", 25)
    qid = F.concat_ws(":", F.lit("event_nation"), "event_id")
    queries = own.select(qid.alias("qid"), F.lit("event_nation").alias("template"), node_id("events", F.col("event_id")).alias("a"), node_id("nation", F.col("c_nationkey")).alias("b"))
    rel = own.select(qid.alias("qid"), node_id("events", F.col("event_id")).alias("root"), F.lit(1).alias("rel"))
    two = _pick(e.groupBy("user_id").agg(F.min("event_id").alias("x"), F.max("event_id").alias("y")).filter("x <> y"), "user_id", 25)
    qid = F.concat_ws(":", F.lit("one_user"), "user_id")
    queries = queries.unionByName(two.select(qid.alias("qid"), F.lit("one_user").alias("template"), node_id("events", F.col("x")).alias("a"), node_id("events", F.col("y")).alias("b")))
    return queries, rel.unionByName(two.select(qid.alias("qid"), node_id("customer", F.col("user_id")).alias("root"), F.lit(1).alias("rel")))


def discourse(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """one_source: two documents of one source, relevant is the tree from the source; reply: a turn and the one it replies to, relevant is the
    tree from the reply."""
    d, t = table(spark, sf_dir, "documents"), table(spark, sf_dir, "conversations")
    two = _pick(d.groupBy("source").agg(F.min("doc_id").alias("x"), F.max("doc_id").alias("y")).filter("x <> y"), "source", 20)
    qid = F.concat_ws(":", F.lit("one_source"), "source")
    queries = two.select(qid.alias("qid"), F.lit("one_source").alias("template"), node_id("documents", F.col("x")).alias("a"), node_id("documents", F.col("y")).alias("b"))
    rel = two.select(qid.alias("qid"), node_id("source", F.crc32(F.col("source").cast("binary"))).alias("root"), F.lit(1).alias("rel"))
    reply = _pick(t.filter("turn > 0").select((F.col("conv_id") * 256 + F.col("turn")).alias("key")), "key", 30)
    qid = F.concat_ws(":", F.lit("reply"), "key")
    queries = queries.unionByName(reply.select(qid.alias("qid"), F.lit("reply").alias("template"), node_id("turn", F.col("key")).alias("a"), node_id("turn", F.col("key") - 1).alias("b")))
    return queries, rel.unionByName(reply.select(qid.alias("qid"), node_id("turn", F.col("key")).alias("root"), F.lit(1).alias("rel")))


#: Datasets with their judgements and height bounds in edges.
DATASETS = {"commerce": (commerce, 2), "clickstream": (clickstream, 3), "discourse": (discourse, 2)}
