"""Bit vectors: positions inside a structure (63 a word), and tree identifiers in buckets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BITS = 63
_FULL = (1 << BITS) - 1


def position_bits(sets: str, item: str) -> Column:
    """Words with a bit for every itemset of column ``sets`` that holds column ``item``."""
    return F.expr(
        f"""transform(sequence(0, greatest(size({sets}) - 1, 0) div {BITS}), w ->
              aggregate(sequence(w * {BITS}, least(w * {BITS} + {BITS - 1}, greatest(size({sets}) - 1, 0))), 0L,
                (acc, p) -> acc | CASE WHEN array_contains(get({sets}, p), {item}) THEN shiftleft(1L, p % {BITS}) ELSE 0L END))"""
    )


def extend_set(pattern: str, item: str) -> Column:
    """Positions where the pattern's last itemset also holds the item."""
    return F.expr(f"zip_with({pattern}, {item}, (x, y) -> x & y)")


def extend_sequence(pattern: str, item: str) -> Column:
    """Positions of the item strictly after the pattern's first end."""
    return F.expr(
        f"""transform({pattern}, (x, i) -> {item}[i] & CASE
              WHEN exists(slice({pattern}, 1, i), y -> y != 0) THEN {_FULL}L
              WHEN x = 0 THEN 0L
              ELSE ~((x & -x) | ((x & -x) - 1)) & {_FULL}L END)"""
    )


def any_bit(words: str) -> Column:
    return F.expr(f"exists({words}, x -> x != 0)")


def tree_bitmaps(rows: DataFrame, item: str, tree_id: str = "tree_id") -> DataFrame:
    """(item, bucket, trees): which trees have an item, as bitmaps of 32,768 identifiers."""
    return rows.groupBy(item, F.bitmap_bucket_number(tree_id).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(tree_id)).alias("trees"))


def bitmap_support(bitmaps: DataFrame, item: str) -> DataFrame:
    """(item, n): number of trees of each item."""
    return bitmaps.groupBy(item).agg(F.sum(F.bitmap_count("trees")).alias("n"))


def common_trees(bitmaps: DataFrame, item: str, wanted: list[str]) -> DataFrame:
    """One row, n: number of trees that have all ``wanted`` items, by conjunction of bitmaps."""
    both = bitmaps.filter(F.col(item).isin(wanted)).groupBy("bucket").agg(F.bitmap_and_agg("trees").alias("trees"), F.count(F.lit(1)).alias("present"))
    return both.filter(F.col("present") == len(wanted)).agg(F.coalesce(F.sum(F.bitmap_count("trees")), F.lit(0)).alias("n"))
