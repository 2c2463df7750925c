"""Measures of data, results and work."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.maintain import Update
from ..plans.mining import MiningResult, item_counts


def depth_range(forest: DataFrame) -> DataFrame:
    """(collection, least, most): the depths that the trees of a collection reach."""
    depth = F.array_max(F.transform("nodes", lambda n: n["depth"])) if "nodes" in forest.columns else F.array_max(F.transform("paths", lambda p: F.size(F.split(p, "/"))))
    return forest.withColumn("d", depth).groupBy("collection").agg(F.min("d").cast("long").alias("least"), F.max("d").cast("long").alias("most"))


def fill_rate(shapes: DataFrame) -> DataFrame:
    """(collection, item, n, filled): trees that have an item, and their share."""
    trees = shapes.groupBy("collection").agg(F.sum("weight").alias("trees"))
    return item_counts(shapes).join(trees, "collection").select("collection", "item", "n", F.round(F.col("n") / F.col("trees"), 6).alias("filled"))


def maximal_diff(before: MiningResult, after: MiningResult) -> DataFrame:
    """(collection, key, change): maximal patterns that are new or lost."""
    a, b = before.maximal().select("collection", "key"), after.maximal().select("collection", "key")
    new = b.exceptAll(a).withColumn("change", F.lit("new"))
    return new.unionByName(a.exceptAll(b).withColumn("change", F.lit("lost")))


def shape_ratio(shapes: DataFrame) -> DataFrame:
    """(collection, shapes, trees, ratio): how far equal structures collapse."""
    sums = shapes.groupBy("collection").agg(F.count(F.lit(1)).alias("shapes"), F.sum("weight").alias("trees"))
    return sums.withColumn("ratio", F.round(F.col("shapes") / F.col("trees"), 6))


def storage(shapes: DataFrame) -> DataFrame:
    """(collection, text_bytes, bit_bytes): item sequences as text against position bits, 8 bytes
    for each item of a structure and 63 itemsets."""
    text = F.aggregate("seq", F.lit(0), lambda n, s: n + F.length(F.array_join(s, ",")) + 1)
    bits = F.size("items") * F.ceil(F.greatest(F.size("seq"), F.lit(1)) / 63) * 8
    return shapes.groupBy("collection").agg(F.sum(text).cast("long").alias("text_bytes"), F.sum(bits).cast("long").alias("bit_bytes"))


def maintenance(result: MiningResult, signed: DataFrame, shapes_after: DataFrame) -> DataFrame:
    """One row on the work of folding in a change: signed_shapes (structures that gain or lose
    trees), all_shapes, stored (patterns), moved (stored patterns with a new count), flips
    (patterns that change sides), scanned (structures that a repair must read besides the
    changed ones) and rerun (structures that mining anew reads, once for each level)."""
    update = Update(result, signed)
    stored = update.shifted.agg(F.count(F.lit(1)).alias("stored"), F.count_if("moved").alias("moved"), F.count_if(F.col("status") != F.col("was")).alias("flips"), F.max("k").alias("levels"))
    sizes = [df.agg(F.count(F.lit(1)).alias(name)) for df, name in ((signed, "signed_shapes"), (shapes_after, "all_shapes"))]
    row = stored.join(F.broadcast(sizes[0])).join(F.broadcast(sizes[1]))
    return row.select("signed_shapes", "all_shapes", "stored", "moved", "flips", F.when(F.col("flips") > 0, F.col("all_shapes")).otherwise(0).alias("scanned"), (F.col("all_shapes") * F.col("levels")).alias("rerun"))


def gate_quality(ticks: DataFrame) -> DataFrame:
    """ticks: (fired, changed) booleans for each tick -> one row: fired, changed, hits, missed."""
    return ticks.agg(
        F.count_if("fired").alias("fired"), F.count_if("changed").alias("changed"), F.count_if(F.col("fired") & F.col("changed")).alias("hits"), F.count_if(~F.col("fired") & F.col("changed")).alias("missed")
    )


def exactness(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: share of (collection, key, n) rows that both have, of all that either has."""
    cols = ["collection", "key", "n"]
    a, b = found.select(*cols).distinct(), truth.select(*cols).distinct()
    both, every = a.intersect(b), a.union(b).distinct()
    return both.agg(F.count(F.lit(1)).alias("both")).crossJoin(every.agg(F.count(F.lit(1)).alias("every"))).select(F.round(F.col("both") / F.greatest("every", F.lit(1)), 6).alias("exactness"))
