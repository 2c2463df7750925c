"""Queries of the training-data operators, and SQL where it can express them."""

from __future__ import annotations

from . import exact_dedup, language_id, line_dedup, lm_score, packing, quality, repeated_spans, simhash, source_mixing, vector_search

QUERIES: dict = {}
ORACLES: dict = {}
for _module in (lm_score, vector_search, line_dedup, repeated_spans, quality, simhash, language_id, exact_dedup, packing, source_mixing):
    QUERIES |= _module.QUERIES
    ORACLES |= _module.ORACLES
