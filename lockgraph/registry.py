"""All queries of the engine and the SQL that has to agree with them."""

from __future__ import annotations

from lockgraph import queries_graph, queries_models
from lockgraph.operators import relational

QUERIES = queries_graph.QUERIES | queries_models.QUERIES | relational.QUERIES
ORACLE_SQL = queries_graph.ORACLE_SQL | queries_models.ORACLE_SQL | relational.ORACLE_SQL
