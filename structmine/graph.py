"""Graphs with shared nodes as trees: copying shared nodes, cutting cycles, and components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .session import frozen


def unroll(edges: DataFrame, roots: DataFrame, max_depth: int = 16) -> DataFrame:
    """(root, path, depth): every path from each root, shared nodes copied.

    edges: (src, dst, label); roots: (root). A path that would repeat a node is cut, so cycles
    end; ``max_depth`` bounds the number of steps. path is root/label/label...
    """
    now = frozen(roots.select("root", F.col("root").alias("at"), F.array("root").alias("seen"), F.col("root").cast("string").alias("path"), F.lit(1).alias("depth")))
    out = now
    for _ in range(max_depth - 1):
        step = (
            now.join(edges.select(F.col("src").alias("at"), "dst", "label"), "at")
            .filter(~F.array_contains("seen", F.col("dst")))
            .select("root", F.col("dst").alias("at"), F.concat("seen", F.array("dst")).alias("seen"), F.concat_ws("/", "path", "label").alias("path"), (F.col("depth") + 1).alias("depth"))
        )
        now = frozen(step)
        if now.isEmpty():
            break
        out = out.unionByName(now)
    return out.select("root", "path", "depth")


def components(edges: DataFrame) -> DataFrame:
    """(node, component): connected components, named by their least node, by repeated halving:
    each round a node takes the least name around it, and then that name's own name."""
    both = frozen(edges.select("src", "dst").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct())
    names = frozen(both.select(F.col("src").alias("node")).distinct().withColumn("component", F.col("node")))
    while True:
        around = both.join(names.select(F.col("node").alias("dst"), "component"), "dst").groupBy(F.col("src").alias("node")).agg(F.min("component").alias("near"))
        met = names.join(around, "node").select("node", F.least("component", "near").alias("component"), F.col("component").alias("was"))
        met = frozen(met)
        jump = met.select(F.col("node").alias("component"), F.col("component").alias("next"))
        new = frozen(met.join(jump, "component").select("node", F.col("next").alias("component"), "was"))
        if new.filter("component != was").isEmpty():
            return new.select("node", "component")
        names = new.drop("was")
