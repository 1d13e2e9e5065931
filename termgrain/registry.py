"""All registered queries and their SQL equivalents."""

from __future__ import annotations

from .plans import align_queries, mt_queries, relational, term_queries

QUERIES: dict = {**term_queries.QUERIES, **align_queries.QUERIES, **mt_queries.QUERIES, **relational.QUERIES}
ORACLES: dict = {**term_queries.ORACLES, **align_queries.ORACLES, **mt_queries.ORACLES, **relational.ORACLES}
