"""Connected components of an edge table by alternating star contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import frozen, join_groups


def _stars(edges: DataFrame, large: bool) -> DataFrame:
    """Point each node's larger (large) or smaller neighbours at the least one around it."""
    seen = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))) if large else edges
    seen = frozen(seen)
    least = frozen(seen.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n")))
    joined = join_groups(seen, least, ["u"], "n").withColumn("m", F.least("u", "m"))
    if large:
        out = joined.filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        out = joined.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.least("u", "m").alias("v")))
    return frozen(out.filter("u != v").distinct())


def components(edges: DataFrame) -> DataFrame:
    """(u, v) longs, any direction -> (u, v): each node but the least of its component, and that least."""
    now = frozen(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter("u != v").distinct())
    mark = None
    while True:
        here = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if here == mark or not here[0]:
            return now
        mark = here
        now = _stars(_stars(now, large=True), large=False)
