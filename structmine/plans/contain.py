"""Containment of patterns in structures, in each reading, and support thresholds."""

from __future__ import annotations

from decimal import Decimal, InvalidOperation

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType


def tree(pattern_items: Column, structure_items: Column) -> Column:
    """Tree reading over parent-closed path sets; exact where sibling labels are unique."""
    return F.size(F.array_except(pattern_items, structure_items)) == 0


def sequence(pattern_sets: str, structure_sets: str) -> Column:
    """Itemsets matched in order, each within one itemset, with gaps; the greedy match is complete.

    Both arguments are names of array<array<string>> columns.
    """
    return F.expr(
        f"""aggregate({pattern_sets}, 1, (at, want) -> CASE WHEN at < 0 OR at > size({structure_sets}) THEN -1
              ELSE coalesce(get(filter(sequence(at, size({structure_sets})),
                     j -> size(array_except(want, {structure_sets}[j - 1])) = 0), 0) + 1, -1) END) > 0"""
    )


def _parts(items) -> list[tuple[str, int]]:
    return [(i.rpartition(":")[0], int(i.rpartition(":")[2])) for i in items]


def ordered_match(pattern: list[str], structure: list[str], anchored: bool = True) -> bool:
    """Whether depth-first item list ``pattern`` is a tree inside ``structure``, edges on edges.

    Children match in order, and a pattern node's children lie below the very node that it
    matches, which the plain sequence reading does not ask. With repeated labels a wrong
    early choice may have to be taken back, so all choices are tried (results are cached).
    """
    p, s = _parts(pattern), _parts(structure)
    if not p:
        return True

    def tree_of(nodes):
        kids: list[list[int]] = [[] for _ in nodes]
        roots, stack = [], []
        for i, (_, depth) in enumerate(nodes):
            while stack and nodes[stack[-1]][1] >= depth:
                stack.pop()
            (kids[stack[-1]] if stack else roots).append(i)
            stack.append(i)
        return kids, roots

    p_kids, p_roots = tree_of(p)
    s_kids, s_roots = tree_of(s)
    known: dict[tuple[int, int], bool] = {}

    def fits(i: int, j: int) -> bool:
        if (i, j) not in known:
            direct = all(p[c][1] == p[i][1] + 1 for c in p_kids[i])
            known[i, j] = p[i][0] == s[j][0] and direct and in_order(p_kids[i], [c for c in s_kids[j] if s[c][1] == s[j][1] + 1])
        return known[i, j]

    def in_order(wanted: list[int], offered: list[int]) -> bool:
        at = 0
        for i in wanted:  # the earliest fitting sibling leaves most for the rest
            while at < len(offered) and not fits(i, offered[at]):
                at += 1
            if at == len(offered):
                return False
            at += 1
        return True

    if anchored:
        return [p[r][1] for r in p_roots] == [p[p_roots[0]][1]] * len(p_roots) and in_order(p_roots, [r for r in s_roots if s[r][1] == p[p_roots[0]][1]])
    return len(p_roots) == 1 and any(fits(p_roots[0], j) for j in range(len(s)))


@F.pandas_udf(BooleanType())
def ordered(pattern_items: pd.Series, structure_items: pd.Series) -> pd.Series:
    """Scoped and ordered tree reading over depth-first item arrays."""
    return pd.Series([ordered_match(list(p), list(s)) for p, s in zip(pattern_items, structure_items, strict=True)])


@F.pandas_udf(BooleanType())
def ordered_anywhere(pattern_items: pd.Series, structure_items: pd.Series) -> pd.Series:
    return pd.Series([ordered_match(list(p), list(s), anchored=False) for p, s in zip(pattern_items, structure_items, strict=True)])


def share(min_support: float | str | Decimal) -> Decimal:
    """The threshold as an exact decimal in (0, 1]."""
    try:
        value = Decimal(str(min_support))
    except InvalidOperation as e:
        raise ValueError(f"not a share: {min_support!r}") from e
    if not 0 < value <= 1:
        raise ValueError("min_support must lie in (0, 1]")
    return value


def min_count(trees: Column, min_support: float | str | Decimal) -> Column:
    """The least count that is frequent: at least the share, in exact arithmetic, and one."""
    value = share(min_support)
    places = max(0, -value.as_tuple().exponent)
    factor = 10**places
    up = trees.cast("decimal(28,0)") * F.lit(int(value * factor)).cast("decimal(10,0)") + F.lit(factor - 1).cast("decimal(10,0)")
    return F.greatest(F.lit(1).cast("long"), F.floor(up / F.lit(factor).cast("decimal(10,0)")).cast("long"))
