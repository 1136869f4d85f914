"""All queries of the engine with their SQL twins."""

from __future__ import annotations

from ..ops import catalogue as operators
from ..stream import streams
from . import graph_queries

QUERIES: dict = {**graph_queries.QUERIES, **operators.QUERIES, **streams.QUERIES}
ORACLE_SQL: dict = {**graph_queries.ORACLE_SQL, **operators.ORACLE_SQL, **streams.ORACLE_SQL}
