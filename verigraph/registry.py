"""All queries of the engine and their DuckDB twins, gathered from the query modules."""

from __future__ import annotations

from verigraph import queries_cleaning, queries_graph, queries_surround, queries_workloads

QUERIES: dict = {**queries_graph.QUERIES, **queries_surround.QUERIES, **queries_workloads.QUERIES, **queries_cleaning.QUERIES}
SQL: dict[str, str] = {**queries_graph.SQL, **queries_surround.SQL, **queries_workloads.SQL, **queries_cleaning.SQL}
