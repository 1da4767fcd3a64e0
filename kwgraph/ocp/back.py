"""Back edges where they carry meaning."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _reverse_pairs(conn: DataFrame) -> DataFrame:
    return conn.select(F.col("o2").alias("o1"), F.col("o1").alias("o2")).distinct()


def implicit(conn: DataFrame) -> DataFrame:
    """src, dst of back edges for references, unless the two objects are connected the other way already."""
    return conn.filter("kind = 'ref'").join(_reverse_pairs(conn), ["o1", "o2"], "left_anti").select(F.col("o2").alias("src"), F.col("o1").alias("dst"))


def explicit(conn: DataFrame, types: DataFrame | None = None) -> DataFrame:
    """Back edges target -> connector -> owner, unless an implicit connection leads back, or an explicit one through a connector of
    the same type. ``types(via, type)`` names connector types; without it all connectors count as one type."""
    typed = conn if types is None else conn.join(types, "via", "left")
    if types is None:
        typed = conn.withColumn("type", F.lit(""))
    reverse_implicit = _reverse_pairs(conn.filter("kind <> 'via'"))
    reverse_same = typed.filter("kind = 'via'").select(F.col("o2").alias("o1"), F.col("o1").alias("o2"), "type").distinct()
    need = typed.filter("kind = 'via'").join(reverse_implicit, ["o1", "o2"], "left_anti").join(reverse_same, ["o1", "o2", "type"], "left_anti")
    down = need.select(F.col("o2").alias("src"), F.col("via").alias("dst"))
    return down.unionByName(need.select(F.col("via").alias("src"), F.col("o1").alias("dst"))).distinct()


def asymmetric(conn: DataFrame) -> DataFrame:
    """Back edges of an asymmetric relation within a type: always; shown under the inverse name."""
    return conn.select(F.col("o2").alias("src"), F.col("o1").alias("dst"))
