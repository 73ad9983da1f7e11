"""All registered queries of the engine and their DuckDB SQL."""

from __future__ import annotations

from . import workloads
from .operators import kmi_queries, relops, search_queries
from .streaming import queries as streaming_queries

QUERIES: dict = {**kmi_queries.Q, **search_queries.Q, **relops.Q, **workloads.Q, **streaming_queries.Q}
ORACLE_SQL: dict[str, str] = {**kmi_queries.O, **search_queries.O, **relops.O, **workloads.O, **streaming_queries.O}
FLAGSHIP = "kmi_refined"
