"""Connections between objects: implicit (reference or nesting) and explicit (through a connector)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.search.lanes import is_connector


def of(solid: DataFrame, connector=lambda end: is_connector(F.col(end))) -> DataFrame:
    """o1, o2, kind (ref, nest, via), via; ``connector`` tells from an edge's row whether its end (src or dst) is one. One join on the connector; a connector has one incoming edge, so rows stay in
    proportion to edges."""
    direct = solid.filter(~connector("src") & ~connector("dst"))
    implicit = direct.select(F.col("src").alias("o1"), F.col("dst").alias("o2"), F.col("link").alias("kind"), F.lit(None).cast(dict(solid.dtypes)["src"]).alias("via"))
    into = solid.filter(connector("dst")).select(F.col("src").alias("o1"), F.col("dst").alias("via"))
    out = solid.filter(connector("src")).select(F.col("src").alias("via"), F.col("dst").alias("o2"))
    explicit = into.join(out, "via").select("o1", "o2", F.lit("via").alias("kind"), "via")
    return implicit.unionByName(explicit)
