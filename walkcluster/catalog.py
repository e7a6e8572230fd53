"""The registry of queries and their SQL."""

from __future__ import annotations

from walkcluster.queries import graph, relational, surface, workloads

QUERIES: dict = {**graph.QUERIES, **relational.QUERIES, **surface.QUERIES, **workloads.QUERIES}
SQL: dict[str, str] = {**graph.SQL, **relational.SQL, **surface.SQL, **workloads.SQL}
