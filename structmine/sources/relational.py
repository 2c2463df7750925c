"""Nested relational rows as trees: a field that is null or empty is absent."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import NODE, leaf_flags


def forest(df: DataFrame, collection: str, key: Column, spec: dict[str, Column | dict | None], root: str, source: Column | None = None) -> DataFrame:
    """One tree a row. spec: label -> condition for a leaf (None: always there), or a dict for a
    complex node; its entry ``"?"`` is the condition of the node itself, ``"<>"`` makes it a list."""
    nodes: list[Column] = []

    def visit(label: str, inside: Column | dict | None, parent: int | None, depth: int, order: int, kind: str, there: Column) -> None:
        me = len(nodes)
        own = inside.get("?") if isinstance(inside, dict) else inside
        here = there if own is None else there & F.coalesce(own, F.lit(False))
        node = F.struct(
            F.lit(me).alias("id"),
            F.lit(parent).cast("int").alias("parent"),
            F.lit(depth).alias("depth"),
            F.lit(order).alias("ord"),
            F.lit(kind).alias("kind"),
            F.lit(label).alias("label"),
            F.lit(True).alias("is_leaf"),
        ).cast(NODE)
        nodes.append(F.when(here, node))
        if isinstance(inside, dict):
            listed = "<>" in inside
            below = [x for x in inside if x not in ("?", "<>")]
            for i, name in enumerate(below if listed else sorted(below)):
                visit(name, inside[name], me, depth + 1, i, "L" if listed else "S", here)

    visit(root, spec, None, 1, 0, "S", F.lit(True))
    found = df.select(
        F.lit(collection).alias("collection"),
        (F.lit(collection) if source is None else source).alias("source"),
        key.cast("bigint").alias("tree_id"),
        F.array_compact(F.array(*nodes)).alias("nodes"),
    )
    return found.withColumn("nodes", leaf_flags(F.col("nodes")))


def paths(df: DataFrame, collection: str, key: Column, spec: dict[str, Column | None], source: Column | None = None) -> DataFrame:
    """(collection, source, tree_id, paths) straight from conditions on paths, for the tree reading.

    A path counts only if all its ancestors in ``spec`` do.
    """
    def there(path: str) -> Column:
        parts = path.split("/")
        conditions = [spec["/".join(parts[:i])] for i in range(1, len(parts) + 1) if "/".join(parts[:i]) in spec]
        met = F.lit(True)
        for c in conditions:
            if c is not None:
                met = met & F.coalesce(c, F.lit(False))
        return met

    cells = F.array_compact(F.array(*(F.when(there(p), F.lit(p)) for p in spec)))
    return df.select(
        F.lit(collection).alias("collection"), (F.lit(collection) if source is None else source).alias("source"), key.cast("bigint").alias("tree_id"), F.array_sort(cells).alias("paths")
    )


def assign_id(df: DataFrame, keys: list[str], source: str = "") -> DataFrame:
    """A stable tree identifier from natural keys: the key itself if it is one integer, else a hash."""
    kinds = dict(df.dtypes)
    if len(keys) == 1 and kinds[keys[0]] in ("bigint", "int"):
        return df.withColumn("tree_id", F.col(keys[0]).cast("bigint"))
    return df.withColumn("tree_id", F.xxhash64(F.lit(source), *keys))
