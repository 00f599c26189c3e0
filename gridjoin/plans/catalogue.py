"""All queries of the library with the SQL that checks them."""

from __future__ import annotations

from gridjoin.plans import grid_queries, relational, streaming_queries

FLAGSHIP = "grid_adaptive_w1"
QUERIES = dict(grid_queries.QUERIES) | relational.QUERIES | streaming_queries.QUERIES
ORACLES = dict(grid_queries.ORACLES) | relational.ORACLES | streaming_queries.ORACLES
