"""Trees as sequences of itemsets, and distinct weighted shapes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .. import model, notation

READINGS = ("tree", "sequence", "ordered")


def items(nodes: Column) -> Column:
    """Items ``kind:label:depth`` in depth-first order; anonymous nodes only add depth."""
    named = F.filter(nodes, lambda n: n["label"].isNotNull())
    return F.transform(named, lambda n: F.concat_ws(":", n["kind"], model.escaped(n["label"]), n["depth"]))


def sequence_text(forest: DataFrame, merge: str = "sibling") -> DataFrame:
    """Add ``seq_text``: itemsets separated by ``|``, members by ``,``.

    Neighbours on one level share an itemset if both are members of sets and, by default,
    of the same one (``merge='adjacent'`` drops that last condition).
    """
    if merge not in ("sibling", "adjacent"):
        raise ValueError(f"unknown merge rule {merge!r}")
    same_parent = "AND named[i - 1].parent <=> n.parent" if merge == "sibling" else ""
    text = F.expr(
        f"""array_join(transform(named, (n, i) -> concat(
              CASE WHEN i = 0 THEN ''
                   WHEN n.kind = 'S' AND named[i - 1].kind = 'S' AND named[i - 1].depth = n.depth {same_parent} THEN ','
                   ELSE '|' END, own[i])), '')"""
    )
    named = F.filter(F.coalesce("nodes", F.array().cast(f"array<{model.NODE}>")), lambda n: n["label"].isNotNull())
    coded = forest.withColumn("named", named).withColumn("own", items(F.col("named")))
    return coded.withColumn("seq_text", text).drop("named", "own")


def as_sets(text: Column) -> Column:
    return F.when(text == "", F.array().cast("array<array<string>>")).otherwise(F.transform(F.split(text, r"\|"), lambda s: F.split(s, ",")))


def shapes(forest: DataFrame, reading: str = "tree", merge: str = "sibling", collapse: bool = True) -> DataFrame:
    """(collection, shape_id, weight, items, seq): distinct structures and how many trees have each.

    One shuffle with map-side sums; everything that follows works on distinct shapes.
    ``collapse=False`` keeps a row for each tree (an ablation).
    """
    if reading not in READINGS:
        raise ValueError(f"unknown reading {reading!r}")
    if reading == "tree":
        coded = forest.select("collection", "tree_id", F.array_join(model.paths(F.col("nodes")), "|").alias("text"))
        sets = F.when(F.col("text") == "", F.array().cast("array<array<string>>")).otherwise(F.array(F.split("text", r"\|")))
    else:
        text = sequence_text(forest, merge)
        if reading == "ordered":
            text = text.withColumn("seq_text", F.array_join(items(F.col("nodes")), "|"))
        coded = text.select("collection", "tree_id", F.coalesce("seq_text", F.lit("")).alias("text"))
        sets = as_sets(F.col("text"))
    return grouped(coded, sets, collapse)


def grouped(coded: DataFrame, sets: Column, collapse: bool = True) -> DataFrame:
    if collapse:
        kept = coded.groupBy("collection", "text").agg(F.count(F.lit(1)).alias("weight"))
        ident = F.xxhash64("collection", "text")
    else:
        kept = coded.withColumn("weight", F.lit(1).cast("long"))
        ident = F.xxhash64("collection", "tree_id")
    kept = kept.withColumns({"seq": sets, "shape_id": ident})
    return kept.select("collection", "shape_id", "weight", F.array_distinct(F.flatten("seq")).alias("items"), "seq")


def path_shapes(rows: DataFrame, collapse: bool = True) -> DataFrame:
    """Shapes of the tree reading straight from (collection, tree_id, paths), without nodes."""
    coded = rows.select("collection", "tree_id", F.array_join(F.array_sort("paths"), "|").alias("text"))
    sets = F.when(F.col("text") == "", F.array().cast("array<array<string>>")).otherwise(F.array(F.split("text", r"\|")))
    return grouped(coded, sets, collapse)


def dictionary(shapes_: DataFrame) -> DataFrame:
    """(collection, item, trees, item_id): a stable identifier for each item, with its support."""
    counts = shapes_.select("collection", "weight", F.explode("items").alias("item")).groupBy("collection", "item").agg(F.sum("weight").alias("trees"))
    return counts.withColumn("item_id", F.xxhash64("collection", "item"))


def render(key: str, reading: str, strip_common_root: bool = False) -> str:
    """Bracket text of a pattern key."""
    node = notation.from_paths(key.split("|")) if reading == "tree" else notation.from_sequence(key)
    if strip_common_root and len(node.children) == 1:
        node = node.children[0]
    return notation.format(node)


def decodes(key: str) -> bool:
    """Whether an item sequence is a tree: it starts at level one and never skips a level down."""
    last = 0
    for item in key.replace(",", "|").split("|"):
        depth = int(item.rpartition(":")[2])
        if depth > last + 1 or (last == 0 and depth != 1):
            return False
        last = depth
    return True
