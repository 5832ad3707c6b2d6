"""Registry of the queries around the mining method and of their SQL oracles."""

from __future__ import annotations

from .operators import methods, relational

assert methods  # registers its queries with the relational ones
QUERIES: dict = dict(relational.QUERIES)
ORACLES: dict[str, str] = dict(relational.ORACLES)
