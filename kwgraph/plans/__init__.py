"""Registered queries over the given tables, and the SQL they are held against."""

from kwgraph.plans import graph_queries, search_queries, text_queries, workloads  # noqa: F401
from kwgraph.operators import surface  # noqa: F401
from kwgraph.plans.registry import QUERIES, SQL
from kwgraph.streaming import events  # noqa: F401

__all__ = ["QUERIES", "SQL"]
