"""Training-data operators: scoring, search, deduplication, packing and mixing.

Nothing outside this subpackage imports it; ``__spark_entry__`` registers its queries
when it is present.
"""
