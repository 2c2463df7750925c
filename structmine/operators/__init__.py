"""Operators on mined patterns: export, queries, proposals, and measures."""
