"""Registered queries and their SQL oracles, by key."""

from __future__ import annotations

from . import evolution, examples, mining_tables, operators

QUERIES: dict = {}
ORACLES: dict = {}
for _module in (examples, mining_tables, evolution, operators):
    QUERIES |= _module.QUERIES
    ORACLES |= _module.ORACLES
