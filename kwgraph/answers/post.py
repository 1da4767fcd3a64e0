"""What happens to answers after they are found: duplicates, augmentation at connectors, display."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kwgraph.ids import SHIFT, type_of
from kwgraph.search.assemble import canon
from kwgraph.search.lanes import is_connector


def with_canon(stripped: DataFrame) -> DataFrame:
    return stripped.withColumn("canon", canon(F.col("edges"), F.col("root")))


def first_of_each(answers: DataFrame, key: str = "canon", order: tuple[str, ...] = ("height", "root")) -> DataFrame:
    """One answer per key, the best ranked."""
    nth = F.row_number().over(Window.partitionBy(key).orderBy(*order, "canon"))
    return answers.withColumn("_nth", nth).filter("_nth = 1").drop("_nth")


def dedup_undirected(stripped: DataFrame) -> DataFrame:
    """Trees with the same edges, directions not regarded, count once."""
    return first_of_each(with_canon(stripped))


def _merged_name(node: Column, edges: Column, names: dict[str, str]) -> Column:
    """A connector's type (after renaming) and its neighbours in the tree; an object's own id."""
    around = F.array_sort(F.array_distinct(F.transform(F.filter(edges, lambda e: (e["src"] == node) | (e["dst"] == node)), lambda e: F.when(e["src"] == node, e["dst"]).otherwise(e["src"]))))
    kind = type_of(node)
    for old, new in names.items():
        kind = F.when(kind == old, F.lit(new)).otherwise(kind)
    return F.when(is_connector(node), F.concat(kind, F.lit("("), F.concat_ws(",", around), F.lit(")"))).otherwise(node.cast("string"))


def merged_key(edges: Column, root: Column, names: dict[str, str] | None = None) -> Column:
    pair = lambda e: F.concat_ws("-", F.array_sort(F.array(_merged_name(e["src"], edges, names or {}), _merged_name(e["dst"], edges, names or {}))))
    return F.when(F.size(edges) == 0, root.cast("string")).otherwise(F.concat_ws("|", F.array_sort(F.array_distinct(F.transform(edges, pair)))))


def dedup_connectors(stripped: DataFrame, equivalent: dict[str, str] | None = None) -> DataFrame:
    """As dedup_undirected, connectors of one type (or of declared equivalent types) between the same nodes counting as one."""
    keyed = with_canon(stripped).withColumn("_key", merged_key(F.col("edges"), F.col("root"), equivalent))
    return first_of_each(keyed, "_key").drop("_key")


def augment_root(stripped: DataFrame, nodes: DataFrame) -> DataFrame:
    """A connector at the root: the answer goes if the connector's parent is one of its children; otherwise the parent
    becomes the root. The two-children rule is waived for such roots."""
    parents = nodes.filter("kind = 'connector'").select(F.col("node_id").alias("root"), F.col("parent_id").alias("_parent"))
    joined = stripped.join(parents, "root", "left")
    child = F.exists("edges", lambda e: (e["src"] == F.col("root")) & (e["dst"] == F.col("_parent")))
    kept = joined.filter(F.col("_parent").isNull() | ~child)
    up = F.struct(F.col("_parent").alias("src"), F.col("root").alias("dst"))
    return kept.withColumns({
        "nodes": F.when(F.col("_parent").isNull(), F.col("nodes")).otherwise(F.array_union("nodes", F.array("_parent"))),
        "edges": F.when(F.col("_parent").isNull(), F.col("edges")).otherwise(F.array_union("edges", F.array(up))),
        "root": F.coalesce("_parent", "root"),
    }).drop("_parent")


def augment_leaves(stripped: DataFrame, graph_edges: DataFrame) -> DataFrame:
    """Connectors at leaves get what they connect: all solid targets if entered by a solid edge, their parent if entered by a
    back edge. Nodes already in the tree are not attached again."""
    keyed = stripped.withColumn("_id", F.monotonically_increasing_id())
    from kwgraph.storage import materialize

    keyed = materialize(keyed, "augment")
    inner = F.transform("edges", lambda e: e["src"])
    leaves = keyed.select("_id", "nodes", F.explode(F.filter("nodes", lambda n: is_connector(n) & ~F.array_contains(inner, n))).alias("leaf"), "edges")
    entry = leaves.select("_id", "nodes", "leaf", F.filter("edges", lambda e: e["dst"] == F.col("leaf"))[0]["src"].alias("via"))
    solid = graph_edges.filter("solid")
    entered = entry.join(solid.select(F.col("src").alias("via"), F.col("dst").alias("leaf"), F.lit(True).alias("down")), ["via", "leaf"], "left")
    targets = solid.select(F.col("src").alias("leaf"), F.col("dst").alias("to"))
    parent = solid.select(F.col("dst").alias("leaf"), F.col("src").alias("to"))
    more = entered.filter("down").join(targets, "leaf").unionByName(entered.filter("down is null").join(parent, "leaf"))
    more = more.filter(~F.array_contains("nodes", F.col("to"))).groupBy("_id").agg(F.array_sort(F.collect_set(F.struct(F.col("leaf").alias("src"), F.col("to").alias("dst")))).alias("_new"))
    out = keyed.join(more, "_id", "left")
    none = F.slice("edges", 1, 0)
    return out.withColumns({"edges": F.concat("edges", F.coalesce("_new", none)), "nodes": F.array_union("nodes", F.transform(F.coalesce("_new", none), lambda e: e["dst"]))}).drop("_id", "_new")


def augment(stripped: DataFrame, nodes: DataFrame, graph_edges: DataFrame) -> DataFrame:
    return augment_leaves(augment_root(stripped, nodes), graph_edges)


def render(stripped: DataFrame, nodes: DataFrame, words: list[str], expanded: bool = False) -> DataFrame:
    """canon, node_id, type, title, shown: one line per node of each answer, matched words in brackets. Collapsed lines show
    matching properties only. Fat rows are read for the answers' ids alone."""
    each = with_canon(stripped).select("canon", F.explode("nodes").alias("node_id")).distinct()
    fat = nodes.join(each.select("node_id").distinct(), "node_id", "left_semi")
    pattern = "(?i)(" + "|".join(w.replace("#", "\\#") for w in words) + ")"
    marked = F.transform("props", lambda p: F.concat(p["path"], F.lit("="), F.regexp_replace(p["value"], pattern, "[$1]")))
    shown = marked if expanded else F.filter(marked, lambda s: s.contains("["))
    return each.join(fat, "node_id").select("canon", "node_id", "type", "title", F.concat_ws("; ", shown).alias("shown"))


def inverse_name(link_type: str, solid: bool, inverse: dict[str, str]) -> str:
    """Display name of a link used against its direction."""
    return link_type if solid else inverse.get(link_type, f"{link_type} of")


def types_of(nodes: Column) -> Column:
    return F.transform(nodes, lambda n: type_of(n))


__all__ = ["SHIFT", "augment", "augment_leaves", "augment_root", "dedup_connectors", "dedup_undirected", "inverse_name", "render", "with_canon"]
