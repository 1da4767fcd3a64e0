"""Tokens, the three text fields, postings and collection statistics."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kwgraph.text.query import TOKEN


def terms(col: Column) -> Column:
    return F.regexp_extract_all(F.lower(F.coalesce(col, F.lit(""))), F.lit(f"({TOKEN})"), 1)


def node_content(nodes: DataFrame) -> DataFrame:
    """node_id and content: names and values of the node's properties, without sub-elements."""
    text = F.concat_ws(" ", F.transform("props", lambda p: F.concat_ws(" ", p["path"], p["value"])))
    return nodes.select("node_id", text.alias("content"))


def fields(nodes: DataFrame) -> DataFrame:
    """node_id, field, text: title, content (values), structure (type and property names)."""
    values = F.concat_ws(" ", F.transform("props", lambda p: p["value"]))
    names = F.concat_ws(" ", F.col("type"), F.concat_ws(" ", F.transform("props", lambda p: p["path"])))
    cells = F.array(F.struct(F.lit("title").alias("field"), F.coalesce("title", F.lit("")).alias("text")), F.struct(F.lit("content").alias("field"), values.alias("text")), F.struct(F.lit("structure").alias("field"), names.alias("text")))
    return nodes.select("node_id", F.explode(cells).alias("x")).select("node_id", "x.field", "x.text")


def postings(nodes: DataFrame, of: DataFrame | None = None) -> DataFrame:
    """term, node_id, field, tf, field_len. Tokenising is map-only; one shuffle on (node, field, term). ``of(term)``: postings of these words only, some
    hundreds of them; every field is tokenised, and tokens that are none of the words are dropped before the shuffle."""
    split = fields(nodes).select("node_id", "field", terms(F.col("text")).alias("t"))
    sized = split.select("node_id", "field", F.size("t").alias("field_len"), F.explode("t").alias("term"))
    if of is not None:
        sized = sized.join(F.broadcast(of), "term", "left_semi")
    return sized.groupBy("term", "node_id", "field").agg(F.count(F.lit(1)).alias("tf"), F.first("field_len").cast("long").alias("field_len"))


def postings_of(nodes: DataFrame, words: list[str]) -> DataFrame:
    """Postings of the query's words only: fields are filtered before they are exploded, so no index is needed for one query."""
    split = fields(nodes).select("node_id", "field", terms(F.col("text")).alias("t")).withColumn("field_len", F.size("t").cast("long"))
    wanted = F.array(*[F.lit(w) for w in words])
    hit = split.filter(F.arrays_overlap("t", wanted))
    each = hit.select("node_id", "field", "field_len", "t", F.explode(F.array_intersect("t", wanted)).alias("term"))
    return each.select("term", "node_id", "field", F.size(F.filter("t", lambda x: x == F.col("term"))).cast("long").alias("tf"), "field_len")


def stats(posts: DataFrame) -> DataFrame:
    """Per term and field: collection frequency and document frequency."""
    return posts.groupBy("term", "field").agg(F.sum("tf").alias("cf"), F.count(F.lit(1)).alias("df"))


def node_lengths(nodes: DataFrame) -> DataFrame:
    """node_id, field, field_len of every node, empty fields too."""
    return fields(nodes).select("node_id", "field", F.size(terms(F.col("text"))).cast("long").alias("field_len"))


def field_lengths(nodes: DataFrame) -> DataFrame:
    """Per field: total tokens and nodes with any."""
    sized = fields(nodes).select("field", F.size(terms(F.col("text"))).cast("long").alias("n"))
    return sized.groupBy("field").agg(F.sum("n").alias("total"), F.sum((F.col("n") > 0).cast("long")).alias("nodes"))
