"""Changes of the sources: comparison, net delta relations, signed shapes, and the gate."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .encode import as_sets

#: A snapshot row: where a tree comes from, its key there, and its structure as text.
SNAPSHOT = ["collection", "source", "tree_id", "text"]


def diff(old: DataFrame, new: DataFrame) -> DataFrame:
    """(collection, source, tree_id, op, old_text, new_text) of two snapshots; unchanged trees are left out.

    One shuffle by key. A tree that moves between sources is deleted in one and inserted in
    the other.
    """
    keys = ["collection", "source", "tree_id"]
    o = old.select(*keys, F.col("text").alias("old_text"), F.lit(True).alias("was"))
    n = new.select(*keys, F.col("text").alias("new_text"), F.lit(True).alias("is"))
    op = F.when(F.col("was").isNull(), "insert").when(F.col("is").isNull(), "delete").otherwise("modify")
    both = o.join(n, keys, "full_outer").withColumn("op", op)
    changed = (F.col("op") != "modify") | ~F.col("old_text").eqNullSafe(F.col("new_text"))
    return both.filter(changed).select(*keys, "op", "old_text", "new_text")


def record(delta: DataFrame, path: str, tick: int) -> None:
    """Write a delta into the history, by tick and source; a tick that is written again replaces itself."""
    delta.write.mode("overwrite").partitionBy("source").parquet(f"{path}/tick={int(tick)}")


def net(history: DataFrame) -> DataFrame:
    """The net effect of a history (diff columns and tick): first old against last new state.

    Where a tree changes several times within a tick, a column ``seq`` tells the order; without
    one, changes of a tick are chained by their texts: the first is the one whose old state no
    other of them made, and the last the one whose new state no other began with.

    Insert then delete is nothing; insert then modify is an insert; delete then insert is a
    modify, or nothing if the same came back.
    """
    keys = ["collection", "source", "tree_id"]
    old = F.struct((F.col("op") != "insert").alias("there"), F.col("old_text").alias("text"))
    new = F.struct((F.col("op") != "delete").alias("there"), F.col("new_text").alias("text"))
    if "seq" in history.columns:
        begins = ends = F.struct("tick", "seq")
    else:
        history = history.withColumn("step", F.struct(old.alias("old"), new.alias("new")))
        steps = history.groupBy(*keys, "tick").agg(F.collect_list("step").alias("steps"))
        # A state that is begun with more often than it is made opens the chain, the reverse closes it.
        surplus = lambda x, side, other: F.size(F.filter("steps", lambda s: s[side] == x[side])) - F.size(F.filter("steps", lambda s: s[other] == x[side]))
        opens = F.filter("steps", lambda x: surplus(x, "old", "new") > 0)
        closes = F.filter("steps", lambda x: surplus(x, "new", "old") > 0)
        # A chain that comes back to its start has no effect: any state does for both ends.
        ends_of = F.struct(F.coalesce(F.get(opens, 0)["old"], F.array_min("steps")["old"]).alias("old"), F.coalesce(F.get(closes, 0)["new"], F.array_min("steps")["old"]).alias("new"))
        history = steps.select(*keys, "tick", ends_of.alias("e"))
        old, new = F.col("e.old"), F.col("e.new")
        begins = ends = F.col("tick")
    sums = history.groupBy(*keys).agg(F.min_by(old, begins).alias("a"), F.max_by(new, ends).alias("z"))
    op = F.when(~F.col("a.there") & F.col("z.there"), "insert").when(F.col("a.there") & ~F.col("z.there"), "delete").when(F.col("a.there") & F.col("z.there"), "modify")
    told = sums.withColumn("op", op).select(
        *keys, "op", F.when(F.col("a.there"), F.col("a.text")).alias("old_text"), F.when(F.col("z.there"), F.col("z.text")).alias("new_text")
    )
    return told.filter(F.col("op").isNotNull() & ((F.col("op") != "modify") | ~F.col("old_text").eqNullSafe(F.col("new_text"))))


def union(deltas: list[DataFrame]) -> DataFrame:
    """The deltas of all sources as one relation."""
    out = deltas[0]
    for d in deltas[1:]:
        out = out.unionByName(d)
    return out


def weights(snapshot: DataFrame) -> DataFrame:
    """(collection, text, weight) of the distinct structures of a snapshot."""
    return snapshot.withColumn("text", F.coalesce("text", F.lit(""))).groupBy("collection", "text").agg(F.count(F.lit(1)).alias("weight"))


def signed_shapes(net_delta: DataFrame, reading: str = "tree") -> DataFrame:
    """(collection, shape_id, weight, items, seq) with signed weights: gained minus lost trees."""
    return with_seq(signed_weights(net_delta), reading)


def signed_weights(net_delta: DataFrame) -> DataFrame:
    """(collection, text, weight) of structures that gain or lose trees."""
    gains = net_delta.filter("op != 'delete'").select("collection", F.col("new_text").alias("text"), F.lit(1).cast("long").alias("w"))
    losses = net_delta.filter("op != 'insert'").select("collection", F.col("old_text").alias("text"), F.lit(-1).cast("long").alias("w"))
    both = gains.unionByName(losses).withColumn("text", F.coalesce("text", F.lit("")))
    return both.groupBy("collection", "text").agg(F.sum("w").alias("weight")).filter("weight != 0")


def with_seq(rows: DataFrame, reading: str) -> DataFrame:
    """Shapes of (collection, text, weight); tree texts are sorted paths, others item sequences."""
    if reading == "tree":
        sets = F.when(F.col("text") == "", F.array().cast("array<array<string>>")).otherwise(F.array(F.split("text", r"\|")))
    else:
        sets = as_sets(F.col("text"))
    rows = rows.withColumns({"seq": sets, "shape_id": F.xxhash64("collection", "text")})
    return rows.select("collection", "shape_id", "weight", F.array_distinct(F.flatten("seq")).alias("items"), "seq")


def snapshot_shapes(snapshot: DataFrame, reading: str = "tree") -> DataFrame:
    return with_seq(weights(snapshot), reading)


def changes(net_delta: DataFrame) -> DataFrame:
    """(collection, ins, del): trees gained and lost; a modified tree counts in both."""
    return net_delta.groupBy("collection").agg(F.count_if(F.col("op") != "delete").alias("ins"), F.count_if(F.col("op") != "insert").alias("del"))


def watchlist(lattice: DataFrame, needs: DataFrame, slack: int | DataFrame = 1) -> DataFrame:
    """Patterns that a small change can flip.

    needs: (collection, least), the threshold that will hold. slack: a number of trees
    (frequent ones above the threshold by less, infrequent ones below it by no more), or the
    changes of a batch, for the exact bound: a frequent pattern is at risk iff it could fall
    below the threshold by losing every lost tree, an infrequent one iff every gained tree
    could lift it there.
    """
    rows = lattice.drop("trees").join(needs.select("collection", "least"), "collection")
    if isinstance(slack, int):
        return rows.filter(F.abs(F.col("n") - F.col("least")) <= slack)
    rows = rows.join(slack, "collection", "left").fillna(0, ["ins", "del"])
    at_risk = F.when(F.col("status") == "F", F.col("n") - F.col("del") < F.col("least")).otherwise(F.col("n") + F.col("ins") >= F.col("least"))
    return rows.filter(at_risk)


def gate(lattice: DataFrame, net_delta: DataFrame, signed: DataFrame, reading: str, needs: DataFrame) -> DataFrame:
    """(collection, at_risk, flips, unseen, fires): whether a batch can change the result.

    Exact: besides the watched patterns, one that no tree had can become frequent only if the
    gained trees alone reach the threshold.
    """
    from .mining import matches

    moved = changes(net_delta)
    watched = watchlist(lattice, needs, moved)
    delta = matches(watched, signed, reading).groupBy("collection", "key").agg(F.sum("weight").alias("d"))
    told = watched.join(delta, ["collection", "key"], "left").withColumn("after", F.col("n") + F.coalesce("d", F.lit(0)))
    flips = told.groupBy("collection").agg(
        F.count(F.lit(1)).alias("at_risk"), F.count_if((F.col("after") >= F.col("least")) != (F.col("status") == "F")).alias("flips")
    )
    out = needs.select("collection", "least").join(flips, "collection", "left").join(moved, "collection", "left").fillna(0, ["at_risk", "flips", "ins"])
    unseen = (F.col("ins") > 0) & (F.col("ins") >= F.col("least"))
    return out.select("collection", "at_risk", "flips", unseen.alias("unseen"), (unseen | (F.col("flips") > 0)).alias("fires"))


def snapshot_at(history: DataFrame, tick: int) -> DataFrame:
    """As-of view: the last state of each tree at or before a tick, from a full history of states
    (collection, source, tree_id, tick, text, gone)."""
    last = Window.partitionBy("collection", "source", "tree_id").orderBy(F.desc("tick"))
    seen = history.filter(F.col("tick") <= tick).withColumn("r", F.row_number().over(last))
    return seen.filter("r = 1 AND NOT gone").select(*SNAPSHOT)
