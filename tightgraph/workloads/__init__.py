"""Registered queries of the engine and their SQL."""

from tightgraph.workloads import bench, graph, relational, stream
from tightgraph.workloads.graph import flagship

QUERIES = graph.QUERIES | relational.QUERIES | stream.QUERIES | bench.QUERIES
ORACLE_SQL = graph.ORACLE_SQL | relational.ORACLE_SQL | stream.ORACLE_SQL
__all__ = ["ORACLE_SQL", "QUERIES", "flagship"]
