"""The forest: rooted, labelled, ordered trees, one row a tree, nodes in depth-first order."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import notation
from .session import literal_rows

NODE = "struct<id:int,parent:int,depth:int,ord:int,kind:string,label:string,is_leaf:boolean>"
FOREST = f"collection string, source string, tree_id bigint, nodes array<{NODE}>"


def from_notation(spark: SparkSession, trees: dict[int, str], collection: str = "trees", source: str = "inline") -> DataFrame:
    """A forest of a few trees in bracket notation."""
    rows = [{"collection": collection, "source": source, "tree_id": i, "nodes": notation.nodes(notation.parse(t))} for i, t in trees.items()]
    return literal_rows(spark, rows, FOREST.replace(" string", ":string").replace(" bigint", ":bigint").replace(" array", ":array"))


def exploded(forest: DataFrame) -> DataFrame:
    """One row a node."""
    return forest.select("collection", "source", "tree_id", F.inline("nodes")).withColumnRenamed("id", "node_id").withColumnRenamed("parent", "parent_id")


def ancestors(forest: DataFrame, max_k: int | None = None) -> DataFrame:
    """(collection, tree_id, ancestor, node, k): every node is its own ancestor at k = 0."""
    spark = forest.sparkSession
    exploded(forest).select("collection", "tree_id", "node_id", "parent_id").createOrReplaceTempView("_tree_edges")
    bound = f"AND a.k < {int(max_k)}" if max_k is not None else ""
    return spark.sql(
        f"""
        WITH RECURSIVE up(collection, tree_id, ancestor, node, k) AS (
          SELECT collection, tree_id, node_id, node_id, 0 FROM _tree_edges
          UNION ALL
          SELECT a.collection, a.tree_id, e.parent_id, a.node, a.k + 1
          FROM up a JOIN _tree_edges e ON e.collection = a.collection AND e.tree_id = a.tree_id AND e.node_id = a.ancestor
          WHERE e.parent_id IS NOT NULL {bound}
        ) SELECT * FROM up
        """
    )


def with_root(forest: DataFrame, label: str) -> DataFrame:
    """Hang every tree below a common root."""
    shifted = F.transform(
        "nodes",
        lambda n: F.struct(
            (n["id"] + 1).alias("id"),
            F.when(n["parent"].isNull(), F.lit(0)).otherwise(n["parent"] + 1).alias("parent"),
            (n["depth"] + 1).alias("depth"),
            n["ord"].alias("ord"),
            n["kind"].alias("kind"),
            n["label"].alias("label"),
            n["is_leaf"].alias("is_leaf"),
        ).cast(NODE),
    )
    root = F.struct(
        F.lit(0), F.lit(None).cast("int"), F.lit(1), F.lit(0), F.lit("S"), F.lit(label), F.coalesce(F.size("nodes") <= 0, F.lit(True))
    ).cast(NODE)
    return forest.withColumn("nodes", F.concat(F.array(root), F.coalesce(shifted, F.array().cast(f"array<{NODE}>"))))


def leaf_flags(nodes: Column) -> Column:
    """Nodes with is_leaf set from the tree itself (in depth-first order the next node tells)."""
    return F.transform(
        nodes,
        lambda n, i: F.struct(
            n["id"], n["parent"], n["depth"], n["ord"], n["kind"], n["label"], F.coalesce(F.get(nodes, i + 1)["depth"] <= n["depth"], F.lit(True)).alias("is_leaf")
        ).cast(NODE),
    )


def escaped(label: Column) -> Column:
    """A label as it stands in paths and items (see ``notation.escape``)."""
    out = F.replace(label, F.lit("%"), F.lit("%25"))
    for sign in notation.SIGNS:
        out = F.replace(out, F.lit(sign), F.lit(notation.escape(sign)))
    return F.when(label.rlike("[%|,:/<>]"), out).otherwise(label)


def unescaped(text: Column) -> Column:
    out = text
    for sign in notation.SIGNS + "%":
        out = F.replace(out, F.lit(notation.escape(sign)), F.lit(sign))
    return F.when(text.contains("%"), out).otherwise(text)


def paths(nodes: Column) -> Column:
    """The distinct label paths of a tree, sorted; a list member's step is written <label>.

    Labels may hold any signs: those that paths and keys are joined with are escaped.
    """
    return F.coalesce(F.array_sort(F.array_distinct(node_paths(nodes))), F.array().cast("array<string>"))


def node_paths(nodes: Column) -> Column:
    """The label path of every node, in depth-first order."""
    step = lambda n: F.when(n["kind"] == "L", F.concat(F.lit("<"), escaped(n["label"]), F.lit(">"))).otherwise(F.coalesce(escaped(n["label"]), F.lit("*")))
    empty = F.array().cast("array<string>")
    return F.aggregate(nodes, F.struct(empty.alias("stack"), empty.alias("out")), lambda acc, n: _walk(acc, n, step(n)), lambda acc: acc["out"])


def _walk(acc: Column, node: Column, step: Column) -> Column:
    stack = F.concat(F.slice(acc["stack"], 1, F.greatest(node["depth"] - 1, F.lit(0))), F.array(step))
    return F.struct(stack.alias("stack"), F.concat(acc["out"], F.array(F.array_join(stack, "/"))).alias("out"))


def _rebuild(trees: Iterator[pa.RecordBatch], change) -> Iterator[pa.RecordBatch]:
    for batch in trees:
        out = []
        for nodes in batch.column("nodes").to_pylist():
            if not nodes:
                out.append(nodes)
                continue
            tops, made = [], {}
            for n in nodes:
                node = notation.Node(n["label"], n["kind"])
                made[n["id"]] = node
                (made[n["parent"]].children if n["parent"] in made else tops).append(node)
            flat = []
            for top in change(tops):
                for r in notation.nodes(top):
                    flat.append(r)
            base = 0
            fixed = []
            for r in flat:  # several roots: keep identifiers apart
                if r["parent"] is None:
                    base = len(fixed)
                fixed.append(r | {"id": r["id"] + base, "parent": None if r["parent"] is None else r["parent"] + base})
            out.append(fixed)
        arrays = [batch.column(i) for i in range(batch.num_columns - 1)]
        yield pa.RecordBatch.from_arrays([*arrays, pa.array(out, batch.schema.field("nodes").type)], batch.schema.names)


def _same(a: notation.Node, b: notation.Node) -> bool:
    return notation.format(a) == notation.format(b) and a.kind == b.kind


def _changed(forest: DataFrame, change) -> DataFrame:
    rest = [c for c in forest.columns if c != "nodes"]
    wide = forest.select(*rest, "nodes")
    return wide.mapInArrow(lambda it: _rebuild(it, change), wide.schema)


def normalise(forest: DataFrame) -> DataFrame:
    """Members of sets sorted by label and text, repeated ones dropped; lists keep their order."""

    def change(nodes: list[notation.Node]) -> list[notation.Node]:
        for n in nodes:
            n.children = change(n.children)
            n.inner = n.children[0].kind if n.children else None
        sets = sorted((n for n in nodes if n.kind == "S"), key=lambda n: (n.label or "", notation.format(n)))
        kept = [n for i, n in enumerate(sets) if not i or not _same(n, sets[i - 1])]
        lists = [n for n in nodes if n.kind != "S"]
        return kept + lists if not lists or not kept else sorted(kept + lists, key=lambda n: nodes.index(n))

    return _changed(forest, change)


def collapse(forest: DataFrame, mode: str = "union") -> DataFrame:
    """Repeated siblings: ``none`` keeps all, ``runs`` folds equal neighbours, ``union`` merges same labels."""
    if mode == "none":
        return forest
    if mode not in ("runs", "union"):
        raise ValueError(f"unknown mode {mode!r}")

    def runs(nodes: list[notation.Node]) -> list[notation.Node]:
        out: list[notation.Node] = []
        for n in nodes:
            n.children = runs(n.children)
            n.inner = n.children[0].kind if n.children else None
            if not out or not _same(out[-1], n):
                out.append(n)
        return out

    def union(nodes: list[notation.Node]) -> list[notation.Node]:
        first: dict[tuple, notation.Node] = {}
        for n in nodes:
            kept = first.setdefault((n.kind, n.label), n)
            if kept is not n:
                kept.children += n.children
        for n in first.values():
            n.children = union(n.children)
            n.inner = n.children[0].kind if n.children else None
        return list(first.values())

    return _changed(forest, runs if mode == "runs" else union)
