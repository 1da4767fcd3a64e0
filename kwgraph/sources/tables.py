"""Readers of tables, markup and row formats, and the bucketed sink of the edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def xml_rows(spark: SparkSession, path: str, row_tag: str, schema=None) -> DataFrame:
    """Elements named ``row_tag`` as rows; pass a schema to spare the inference pass."""
    reader = spark.read.format("xml").option("rowTag", row_tag)
    return (reader.schema(schema) if schema else reader).load(path)


def jdbc_table(spark: SparkSession, url: str, name: str, key: str, low: int, high: int, parts: int) -> DataFrame:
    """A table of a database server, read in ``parts`` ranges of its numeric key."""
    return spark.read.jdbc(url, name, column=key, lowerBound=low, upperBound=high, numPartitions=parts)


def page_links(pages: DataFrame) -> DataFrame:
    """page_id, pos, href and whether the target is another row's url: links of tag-soup pages."""
    links = pages.select("page_id", F.posexplode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), 1)).alias("pos", "href"))
    urls = pages.select(F.col("url").alias("href"), F.lit(True).alias("known")).distinct()
    return links.join(urls, "href", "left").select("page_id", F.col("pos").cast("int").alias("pos"), "href", F.coalesce("known", F.lit(False)).alias("resolved"))


def save_edges(edges: DataFrame, name: str, buckets: int, by: str = "dst") -> None:
    """Bucketed copy of the edge table, so that a search round shuffles its frontier only."""
    edges.write.bucketBy(buckets, by).sortBy(by).mode("overwrite").saveAsTable(name)
