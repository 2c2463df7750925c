"""Keeping frequent structures and border up to date from small changes.

Counts are linear: the count in the updated forest is the stored one plus the signed count
in the changed shapes. So all stored counts, of patterns, items and trees, are shifted
first, always, even if nothing flips. If no stored pattern changes sides and none that no
tree had becomes frequent, all that remains is to add the border patterns that are new, which
only changed trees hold: work that depends on the change and the lattice, not on the trees.

Otherwise levels are judged anew from the first on: a pattern whose immediate sub-patterns
are not all frequent leaves the store, with everything above it. A candidate that is not
stored is counted in the changed shapes alone if its sub-patterns were all frequent before,
for then no old tree had it; only one that rests on a newly frequent pattern needs a pass
over all shapes, and they are read only then.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import frozen
from . import contain, mining
from .mining import PATTERN, MiningResult


def shifted_counts(result: MiningResult, signed: DataFrame) -> DataFrame:
    """The item and tree counts after a change (signed shapes, cut to the result's depth)."""
    if result.counts is None:
        raise ValueError("a result without its counts cannot be kept up to date")
    both = result.counts.unionByName(mining.all_counts(signed))
    return frozen(both.groupBy("collection", "item").agg(F.sum("n").alias("n")).filter("n != 0"))


def trees_after(result: MiningResult, signed: DataFrame) -> DataFrame:
    """(collection, trees, least) after a change."""
    counts = shifted_counts(result, mining.shallow(signed, result.reading, result.max_depth))
    return mining.judged_items(counts, result.min_support)[1]


class Update:
    """One change folded into a result; ``quiet`` tells whether the levels could stay as they are."""

    def __init__(self, result: MiningResult, signed: DataFrame):
        self.old, self.reading = result, result.reading
        self.signed = frozen(mining.shallow(signed, self.reading, result.max_depth))
        self.counts = shifted_counts(result, self.signed)
        self.items, self.needs = mining.judged_items(self.counts, result.min_support)
        old = result.lattice.select(*PATTERN, "n", "status")
        moved = mining.matches(old, self.signed, self.reading).groupBy("collection", "key").agg(F.sum("weight").alias("d"))
        told = old.join(moved, ["collection", "key"], "left").withColumn("n", F.col("n") + F.coalesce("d", F.lit(0)))
        told = told.join(self.needs, "collection", "left")
        # The last tree of a collection may go: its patterns fall.
        status = F.when(F.col("n") >= F.col("least"), "F").otherwise("B")
        self.shifted = frozen(told.select(*PATTERN, "n", F.col("status").alias("was"), status.alias("status"), "trees", F.col("d").isNotNull().alias("moved")))

    def flips(self) -> DataFrame:
        return self.shifted.filter("status != was")

    def fresh(self) -> DataFrame:
        """Patterns that are not stored though all their immediate sub-patterns are frequent, and
        that a changed tree holds: with their counts, for no other tree holds them."""
        frequent = self.shifted.filter("status = 'F'")
        first = mining.first_level(self.items, self.reading).drop("n")
        more = mining.grow_all(frequent, self.items, self.reading, self.old.max_k)
        new = first.unionByName(more).join(self.shifted.select("collection", "key"), ["collection", "key"], "left_anti")
        return mining.counted(frozen(new), self.signed, self.reading).filter("n > 0")

    def quiet(self) -> MiningResult | None:
        """The new result if no pattern changes sides, else None."""
        if not self.flips().isEmpty():
            return None
        fresh = self.fresh().join(self.needs, "collection")
        fresh = frozen(fresh.withColumn("status", F.when(F.col("n") >= F.col("least"), "F").otherwise("B")).select(*PATTERN, "n", "status", "trees"))
        if not fresh.filter("status = 'F'").isEmpty():
            return None
        kept = self.shifted.filter("n > 0").select(*PATTERN, "n", "status", "trees")
        return self._result(frozen(kept.unionByName(fresh)))

    def _result(self, lattice: DataFrame) -> MiningResult:
        return MiningResult(lattice, self.reading, self.old.min_support, self.counts, self.old.max_k, self.old.max_depth)

    def levels(self, shapes_after: DataFrame) -> MiningResult:
        """The new result by judging level after level."""
        reading, max_k = self.reading, self.old.max_k
        shapes_after = mining.shallow(shapes_after, reading, self.old.max_depth)
        stored_rows = self.shifted.select(*PATTERN, "n", "was")
        first = mining.first_level(self.items, reading).join(stored_rows.select("collection", "key", "was"), ["collection", "key"], "left")
        level = _judged(first, self.needs)
        levels = [level]
        k = 1
        while max_k is None or k < max_k:
            k += 1
            base = level.filter("status = 'F'")
            if base.isEmpty():
                break
            # grow() yields exactly the patterns of size k whose immediate sub-patterns are frequent.
            allowed = frozen(mining.grow(base, self.items, reading, k).select(*PATTERN))
            stored = allowed.join(stored_rows.filter(F.col("k") == k).select("collection", "key", "n", "was"), ["collection", "key"])
            fresh = allowed.join(stored_rows.select("collection", "key"), ["collection", "key"], "left_anti")
            raised = base.filter("was IS NULL OR was != 'F'").select("collection", F.col("key").alias("sub"))
            subs = mining.sub_keys(fresh, reading).select("collection", "key", F.explode("subs").alias("sub"))
            on_raised = subs.join(raised, ["collection", "sub"], "left_semi").select("collection", "key").distinct()
            marked = frozen(fresh.join(on_raised.withColumn("on_raised", F.lit(True)), ["collection", "key"], "left"))
            found = stored
            for part, where in (("on_raised", shapes_after), ("on_raised IS NULL", self.signed)):
                some = marked.filter(part).select(*PATTERN)
                if not some.isEmpty():
                    found = found.unionByName(mining.counted(some, where, reading).withColumn("was", F.lit(None).cast("string")))
            level = _judged(found.filter("n > 0"), self.needs)
            levels.append(level)
        lattice = levels[0]
        for more in levels[1:]:
            lattice = lattice.unionByName(more)
        return self._result(frozen(lattice.drop("was")))


def apply(result: MiningResult, signed: DataFrame, shapes_after: DataFrame) -> MiningResult:
    """The lattice of the updated forest.

    signed: signed shapes of the net change. shapes_after: all shapes of the updated forest,
    as a plan: it is run only for candidates on newly frequent patterns.
    """
    update = Update(result, signed)
    return update.quiet() or update.levels(shapes_after)


def _judged(level: DataFrame, needs: DataFrame) -> DataFrame:
    status = F.when(F.col("n") >= F.col("least"), "F").otherwise("B")
    return frozen(level.join(needs, "collection").withColumn("status", status).select(*PATTERN, "n", "status", "trees", "was"))


def always_levels(result: MiningResult, signed: DataFrame, shapes_after: DataFrame) -> MiningResult:
    """Ablation: judge all levels even where no pattern changes sides."""
    return Update(result, signed).levels(shapes_after)


def difference(a: MiningResult, b: MiningResult) -> DataFrame:
    """Lattice rows that the two results do not share: (collection, key, n, status, side)."""
    cols = ["collection", "key", "n", "status"]
    left, right = a.lattice.select(*cols), b.lattice.select(*cols)
    return left.exceptAll(right).withColumn("side", F.lit("first")).unionByName(right.exceptAll(left).withColumn("side", F.lit("second")))


def rerun(shapes_after: DataFrame, result: MiningResult, **options) -> MiningResult:
    """The baseline: mine the updated forest from zero at the same threshold."""
    own = {"max_k": result.max_k, "max_depth": result.max_depth} | options
    return mining.mine(shapes_after, contain.share(result.min_support), result.reading, **own)
