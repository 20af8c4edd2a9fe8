"""Name -> query and SQL twin, collected from the modules of the package."""

from __future__ import annotations

from curvemesh.plans import mesh_queries, relational_queries, solver_queries, stream_queries

QUERIES: dict = {}
ORACLES: dict = {}
for _module in (mesh_queries, relational_queries, solver_queries, stream_queries):
    QUERIES |= _module.QUERIES
    ORACLES |= _module.ORACLES
