"""Functions on columns: bit vectors, and functions registered for SQL."""
