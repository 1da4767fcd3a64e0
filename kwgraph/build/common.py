"""Steps shared by the builders: attribute connectors and fat nodes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.ids import ORDINAL, SHIFT, node_id, type_of


def attribute_links(owners: DataFrame, role: str, target_type: str) -> DataFrame:
    """src, via, dst of a reference attribute: targets of the type the role names are linked directly (via null), others through one
    connector node per owner. ``owners(owner, key, targets)`` holds each owner's reference list."""
    each = owners.select("owner", "key", F.explode(F.array_distinct("targets")).alias("dst"))
    if role in ORDINAL:
        via = F.when(type_of(F.col("dst")) == role, F.lit(None).cast("long")).otherwise(node_id(role, F.col("key")))
    else:
        via = F.lit(None).cast("long")
    del target_type
    return each.select(F.col("owner").alias("src"), via.alias("via"), "dst")


def attach_properties(owners: DataFrame, properties: DataFrame) -> DataFrame:
    """owners(node_id, ...) with props from properties(node_id, path, value), in order of path and value."""
    props = properties.groupBy("node_id").agg(F.array_sort(F.collect_list(F.struct("path", "value"))).alias("props"))
    return owners.join(props, "node_id", "left")


__all__ = ["SHIFT", "attach_properties", "attribute_links"]
