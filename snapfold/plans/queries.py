"""All queries of the library, and their SQL twins."""

from __future__ import annotations

from . import cost_queries, dedup_queries, deletion_queries, relational_queries, streaming_queries

MODULES = (dedup_queries, deletion_queries, cost_queries, relational_queries, streaming_queries)
QUERIES = {k: f for m in MODULES for k, f in m.reg.queries.items()}
ORACLES = {k: s for m in MODULES for k, s in m.reg.oracles.items()}
