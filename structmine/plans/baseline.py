"""Baselines: brute force, flat mining, and mining from zero."""

from __future__ import annotations

from collections import Counter
from fractions import Fraction
from itertools import combinations

from pyspark.ml.fpm import FPGrowth, PrefixSpan
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import contain


def flat(shapes: DataFrame, min_support: float) -> DataFrame:
    """Frequent label sets with structure ignored, by FP-growth: (items, n). One collection.

    Weighted shapes are opened up again, for FP-growth counts rows.
    """
    label = lambda x: F.trim(F.regexp_replace(F.regexp_replace(F.substring_index(x, "/", -1), "^[SL]:", ""), ":[0-9]+$", ""))
    rows = shapes.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("weight")))).select(F.array_distinct(F.transform("items", label)).alias("items"))
    model = FPGrowth(itemsCol="items", minSupport=float(min_support)).fit(rows)
    return model.freqItemsets.select(F.array_sort("items").alias("items"), F.col("freq").alias("n"))


def plain_sequences(shapes: DataFrame, min_support: float, max_length: int = 10) -> DataFrame:
    """Generic sequential patterns of the encoded trees, by PrefixSpan: (key, n). One collection."""
    rows = shapes.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("weight")))).select(F.col("seq").alias("sequence"))
    found = PrefixSpan(minSupport=float(min_support), maxPatternLength=max_length).findFrequentSequentialPatterns(rows)
    return found.select(F.array_join(F.transform("sequence", lambda s: F.array_join(F.array_sort(s), ",")), "|").alias("key"), F.col("freq").alias("n"))


def enumerate_patterns(rows: list[tuple[list[list[str]], int]], min_support: str, reading: str) -> dict[str, tuple[int, str]]:
    """Brute force on the driver for tests: key -> (count, F or B), zero counts left out.

    rows: (sequence of itemsets, weight); one set of all paths in the tree reading.
    """
    counts: Counter[str] = Counter()
    total = sum(w for _, w in rows)
    for seq, weight in rows:
        for key in _sub_patterns(seq, reading):
            counts[key] += weight
    share = Fraction(str(contain.share(min_support)))
    least = max(1, -(-share.numerator * total // share.denominator))
    frequent = {k for k, n in counts.items() if n >= least}
    out = {}
    for key, n in counts.items():
        if key in frequent:
            out[key] = (n, "F")
        elif all(s in frequent for s in _immediate(key, reading)):
            out[key] = (n, "B")
    return out


def _sub_patterns(seq: list[list[str]], reading: str) -> set[str]:
    if reading == "tree":
        paths = sorted(seq[0]) if seq else []
        found = set()
        for r in range(1, len(paths) + 1):
            for some in combinations(paths, r):
                have = set(some)
                if all("/" not in p or p.rpartition("/")[0] in have for p in some):
                    found.add("|".join(some))
        return found
    flat_items = [(i, x) for i, s in enumerate(seq) for x in sorted(s)]
    found = set()
    for r in range(1, len(flat_items) + 1):
        for some in combinations(flat_items, r):
            if reading == "ordered":
                key = "|".join(x for _, x in some)
                if contain.ordered_match(key.split("|"), [x for _, x in flat_items]) and some[0][1].endswith(":1"):
                    found.add(key)
            else:
                key, last = "", None
                for i, x in some:
                    key += ("" if last is None else "," if i == last else "|") + x
                    last = i
                found.add(key)
    return found


def _immediate(key: str, reading: str) -> list[str]:
    if reading == "tree":
        paths = key.split("|")
        leaves = [p for p in paths if not any(q.startswith(p + "/") for q in paths)]
        return ["|".join(q for q in paths if q != leaf) for leaf in leaves] if len(paths) > 1 else []
    if reading == "ordered":
        items = key.split("|")
        depth = [int(x.rpartition(":")[2]) for x in items]
        leaves = [i for i in range(len(items)) if i + 1 == len(items) or depth[i + 1] <= depth[i]]
        return ["|".join(x for j, x in enumerate(items) if j != i) for i in leaves] if len(items) > 1 else []
    sets = [s.split(",") for s in key.split("|")]
    if sum(map(len, sets)) == 1:
        return []
    out = []
    for i, s in enumerate(sets):
        for x in s:
            rest = [*sets[:i], [y for y in s if y != x], *sets[i + 1 :]]
            out.append("|".join(",".join(y) for y in rest if y))
    return out
