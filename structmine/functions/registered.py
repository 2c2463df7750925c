"""Functions for SQL: ``contains_pattern``, ``tree_paths``, and the table functions ``tree_nodes``
and ``mine_frequent``."""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, StringType, ArrayType

from .. import notation
from ..plans.contain import ordered_match, share


def _contains(pattern: pd.Series, structure: pd.Series) -> pd.Series:
    def one(p: str, s: str) -> bool:
        items = [[f"{n['kind']}:{n['label']}:{n['depth']}" for n in notation.nodes(notation.parse(t))] for t in (p, s)]
        return ordered_match(*items)

    return pd.Series([None if p is None or s is None else one(p, s) for p, s in zip(pattern, structure, strict=True)])


def _paths(tree: pd.Series) -> pd.Series:
    def one(text: str) -> list[str]:
        out, stack = set(), []
        for n in notation.nodes(notation.parse(text)):
            stack = [*stack[: max(n["depth"] - 1, 0)], f"<{n['label']}>" if n["kind"] == "L" else n["label"] or "*"]
            out.add("/".join(stack))
        return sorted(out)

    return pd.Series([None if t is None else one(t) for t in tree])


class TreeNodes:
    """tree_nodes(text): the nodes of a tree in bracket notation."""

    def eval(self, text: str) -> Iterator[tuple]:
        if text:
            for n in notation.nodes(notation.parse(text)):
                yield n["id"], n["parent"], n["depth"], n["kind"], n["label"]


class MineFrequent:
    """mine_frequent(TABLE (collection, weight, items) PARTITION BY collection, support).

    Frequent structures of the tree reading from distinct weighted path sets, for collections
    whose distinct structures fit a task (``SHAPES`` at most, else it refuses; ``plans.mining``
    has no such bound). A structure is a bit of the masks that supports are counted with.
    """

    SHAPES = 1_000_000

    def __init__(self):
        self.rows: list[tuple[int, list[str]]] = []
        self.collection, self.support = None, "1"

    def eval(self, row, support: str) -> None:
        self.collection, self.support = row["collection"], support
        self.rows.append((int(row["weight"]), list(row["items"])))
        if len(self.rows) > self.SHAPES:
            raise ValueError(f"more than {self.SHAPES} distinct structures in {self.collection!r}; mine them with plans.mining")

    def terminate(self) -> Iterator[tuple]:
        value = Fraction(str(share(self.support)))
        least = max(1, -(-value.numerator * sum(w for w, _ in self.rows) // value.denominator))
        where: dict[str, int] = {}
        for i, (_, items) in enumerate(self.rows):
            for x in items:
                where[x] = where.get(x, 0) | 1 << i
        count = lambda mask: sum(w for i, (w, _) in enumerate(self.rows) if mask >> i & 1)
        known = {x: count(m) for x, m in where.items()}
        often = sorted(x for x, n in known.items() if n >= least)
        level = [((x,), where[x], known[x]) for x in often if "/" not in x]
        while level:
            grown = []
            for items, mask, n in level:
                yield self.collection, "|".join(items), len(items), n
                for x in often:
                    if x > items[-1] and x.rpartition("/")[0] in items and (m := count(mask & where[x])) >= least:
                        grown.append(((*items, x), mask & where[x], m))
            level = grown


def register(spark: SparkSession) -> None:
    """Make the functions known to the session's SQL."""
    spark.udf.register("contains_pattern", F.pandas_udf(_contains, BooleanType()))
    spark.udf.register("tree_paths", F.pandas_udf(_paths, ArrayType(StringType())))
    spark.udtf.register("mine_frequent", F.udtf(MineFrequent, returnType="collection string, key string, k int, n bigint"))
    spark.udtf.register("tree_nodes", F.udtf(TreeNodes, returnType="id int, parent int, depth int, kind string, label string"))
