"""Queries by name, and their SQL."""

from . import linkage, market, web

QUERIES = market.QUERIES | linkage.QUERIES | web.QUERIES
ORACLES = market.ORACLES | linkage.ORACLES | web.ORACLES
