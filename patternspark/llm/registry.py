"""Queries and SQL oracles of the corpus operators."""

from __future__ import annotations

from . import bottomk, line_dedup, packing, piece_encoding, quality, sharding, simhash, toxicity, url_rules, warc

MODULES = (simhash, line_dedup, url_rules, quality, bottomk, warc, piece_encoding, toxicity, packing, sharding)
QUERIES = {name: query for m in MODULES for name, query in m.QUERIES.items()}
ORACLES = {name: sql for m in MODULES for name, sql in m.ORACLES.items()}
