"""The data graph: nodes and edges as DataFrames, and one stored graph per data folder."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from kwgraph.storage import materialize

UNIT = 1_000_000  # one plain edge, in micro-weights


@dataclass(frozen=True)
class Graph:
    """nodes(node_id, type, kind, title, props, parent_id) and edges(src, dst, solid, link, w)."""

    nodes: DataFrame
    edges: DataFrame

    def skeleton(self) -> DataFrame:
        """Ids and edges only: what searching reads."""
        return self.edges.select("src", "dst", "solid", "w")


class StoredGraph(Graph):
    """A graph kept as tables in the shared folder, each written when it is first asked for: most searches never read nodes. Edges of the
    given direction are written, back edges are read from them."""

    def __init__(self, graph: Graph, name: str):
        object.__setattr__(self, "_parts", {"nodes": graph.nodes, "solid": graph.edges.filter("solid")})
        object.__setattr__(self, "_name", name)
        object.__setattr__(self, "_kept", {})

    def _part(self, part: str) -> DataFrame:
        if part not in self._kept:
            self._kept[part] = materialize(self._parts[part], f"{self._name}_{part}")
        return self._kept[part]

    @property
    def nodes(self) -> DataFrame:
        return self._part("nodes")

    @property
    def solid(self) -> DataFrame:
        return self._part("solid")

    @property
    def edges(self) -> DataFrame:
        if "edges" not in self._kept:
            from kwgraph.build.relational import with_back_edges

            self._kept["edges"] = with_back_edges(self.solid)
        return self._kept["edges"]


_STORED: dict[tuple[str, str, str], StoredGraph] = {}


def stored(spark: SparkSession, sf_dir: str, name: str = "commerce") -> StoredGraph:
    """The named graph of a data folder, built once per application and kept as tables in the shared folder."""
    from kwgraph.build import relational

    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _STORED:
        _STORED[key] = StoredGraph(getattr(relational, name)(spark, sf_dir), name)
    return _STORED[key]
