"""Level-wise mining of frequent structures, with the border as a by-product.

A reading fixes what a pattern is, how it grows by one item, and when a structure holds it:

* ``tree``: parent-closed sets of label paths; grows by a path above its last one;
* ``sequence``: itemsets in order with gaps; two patterns that overlap in all but the first
  and the last item are joined;
* ``ordered``: depth-first item lists of ordered trees with repeated labels; grows on the
  rightmost path.

Two engines count a level: ``bitmap`` extends the occurrences of the level before (bit
vectors of positions in the sequence reading, plain occurrence lists in the tree reading,
where one item cannot occur twice), ``scan`` matches each candidate against the structures
that have its last item; the ordered reading is always scanned. Both are equi-joins, of
which the candidates' side is sent to all tasks while it is small and salted beyond that,
since one prefix or item may be in every structure; no level needs more than one pass.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import bitmap
from ..session import SALTS, frozen, join_few
from . import contain, encode

PATTERN = ["collection", "key", "k", "items"]


@dataclass
class MiningResult:
    """lattice: collection, key, k, items, n, status (F or B), trees; maximal: the same columns.

    counts: collection, item, n of all items, the collection's number of trees under a null
    item: with them a change is folded in without reading the trees again.
    """

    lattice: DataFrame
    reading: str
    min_support: str
    counts: DataFrame | None = None
    max_k: int | None = None
    max_depth: int | None = None

    @property
    def frequent(self) -> DataFrame:
        return self.lattice.filter("status = 'F'")

    @property
    def border(self) -> DataFrame:
        return self.lattice.filter("status = 'B'")

    def maximal(self, mode: str = "inclusion") -> DataFrame:
        return maximal(self.frequent, self.reading, mode)

    @property
    def stats(self) -> DataFrame:
        """Per collection and level: candidates counted, frequent ones, and border."""
        return self.lattice.groupBy("collection", "k").agg(
            F.count(F.lit(1)).alias("counted"), F.count_if(F.col("status") == "F").alias("frequent"), F.count_if(F.col("status") == "B").alias("border")
        )


def key_of(items: Column) -> Column:
    return F.array_join(items, "|")


def _drop_each(reading: str) -> Column:
    """Keys of the immediate sub-patterns of a row with key and items."""
    if reading == "tree":
        return F.expr(
            """transform(filter(items, x -> NOT exists(items, y -> startswith(y, concat(x, '/')))),
                 leaf -> array_join(filter(items, x -> x != leaf), '|'))"""
        )
    if reading == "ordered":
        depth = "cast(substring_index(items[{}], ':', -1) AS int)"
        return F.expr(
            f"""transform(filter(sequence(0, size(items) - 1), i -> i = size(items) - 1 OR {depth.format("i + 1")} <= {depth.format("i")}),
                 i -> array_join(filter(items, (x, j) -> j != i), '|'))"""
        )
    # Sequence: drop item i; if it opened its itemset, the next member opens it.
    return F.expr(
        """transform(sequence(0, size(items) - 1), i -> substring(array_join(transform(
             filter(sequence(0, size(items) - 1), j -> j != i),
             j -> concat(CASE WHEN opens[j] OR (j = i + 1 AND opens[i]) THEN '|' ELSE ',' END, items[j])), ''), 2))"""
    )


def with_opens(patterns: DataFrame) -> DataFrame:
    """Add ``opens``: which items of a sequence pattern open an itemset."""
    sets = F.transform(F.split("key", r"\|"), lambda s: F.split(s, ","))
    return patterns.withColumn("opens", F.flatten(F.transform(sets, lambda s: F.transform(s, lambda x, i: i == 0))))


def sub_keys(patterns: DataFrame, reading: str) -> DataFrame:
    """``patterns`` with an array ``subs`` of immediate sub-pattern keys (none at level 1)."""
    rich = with_opens(patterns) if reading == "sequence" else patterns
    return rich.withColumn("subs", F.when(F.col("k") > 1, F.array_distinct(_drop_each(reading))).otherwise(F.array().cast("array<string>"))).drop("opens")


def item_counts(shapes: DataFrame) -> DataFrame:
    return shapes.select("collection", "weight", F.explode("items").alias("item")).groupBy("collection", "item").agg(F.sum("weight").alias("n"))


def all_counts(shapes: DataFrame) -> DataFrame:
    """(collection, item, n): item counts, and the number of trees under a null item."""
    items = F.concat(F.array(F.lit(None).cast("string")), "items")
    return shapes.select("collection", "weight", F.explode(items).alias("item")).groupBy("collection", "item").agg(F.sum("weight").alias("n"))


def judged_items(counts: DataFrame, min_support) -> tuple[DataFrame, DataFrame]:
    """((collection, item, n, frequent), (collection, trees, least)) from ``all_counts``."""
    trees = counts.filter("item IS NULL").select("collection", F.col("n").alias("trees"))
    needs = frozen(trees.withColumn("least", contain.min_count(F.col("trees"), min_support)))
    own = counts.filter("item IS NOT NULL").join(needs, "collection")
    return own.select("collection", "item", "n", (F.col("n") >= F.col("least")).alias("frequent")), needs


def shallow(shapes: DataFrame, reading: str, max_depth: int | None) -> DataFrame:
    """``shapes`` without items deeper than ``max_depth``."""
    if not max_depth:
        return shapes
    high = lambda x: (F.size(F.split(x, "/")) if reading == "tree" else F.substring_index(x, ":", -1).cast("int")) <= max_depth
    return shapes.withColumns({"items": F.filter("items", high), "seq": F.filter(F.transform("seq", lambda s: F.filter(s, high)), lambda s: F.size(s) > 0)})


def first_level(items: DataFrame, reading: str) -> DataFrame:
    """Patterns of one item: any item of a sequence, roots only of a tree."""
    if reading == "tree":
        items = items.filter(~F.col("item").contains("/"))
    elif reading == "ordered":
        items = items.filter(F.col("item").endswith(":1"))
    return items.select("collection", F.col("item").alias("key"), F.lit(1).alias("k"), F.array("item").alias("items"), "n")


def grow_all(frequent: DataFrame, items: DataFrame, reading: str, max_k: int | None = None) -> DataFrame:
    """Candidates of every size from two on (PATTERN) above a closed set of frequent patterns."""
    if reading == "sequence":
        pairs = grow(frequent.filter("k = 1"), items, reading, 2)
        more = grow(frequent.filter("k > 1"), items, reading, 3).withColumn("k", F.size("items"))
        found = pairs.unionByName(more)
    else:
        found = grow(frequent, items, reading, 2).withColumn("k", F.size("items"))
    found = found.select(*PATTERN)
    return found if max_k is None else found.filter(F.col("k") <= max_k)


def grow(level: DataFrame, items: DataFrame, reading: str, k: int) -> DataFrame:
    """Candidates of size k from the frequent patterns of size k - 1.

    items: collection, item, frequent. Columns: PATTERN, prefix (the pattern that was
    extended), item, and joint (the item joins the last itemset). Candidates with an
    immediate sub-pattern outside the level are pruned.
    """
    if reading == "tree":
        below = items.select("collection", "item", "frequent", F.regexp_replace("item", "/[^/]*$", "").alias("above")).filter(F.col("item").contains("/"))
        new = (
            level.select("collection", F.col("key").alias("prefix"), "items", F.explode("items").alias("above"))
            .join(below, ["collection", "above"])
            .filter(F.col("item") > F.element_at("items", -1))
            # A path that is infrequent can only end a bare chain.
            .filter(F.col("frequent") | (F.size("items") == F.size(F.split("item", "/")) - 1))
            .withColumn("joint", F.lit(False))
            .withColumn("items", F.concat("items", F.array("item")))
            .withColumn("key", key_of(F.col("items")))
        )
    elif reading == "ordered":
        depth = F.substring_index("item", ":", -1).cast("int")
        last = F.substring_index(F.element_at("items", -1), ":", -1).cast("int")
        new = (
            _salted(level.select("collection", F.col("key").alias("prefix"), "items", F.explode(F.sequence(F.lit(2), last + 1)).alias("depth")))
            .join(_for_each_salt(items.withColumn("depth", depth)), ["collection", "depth", "_salt"])
            .filter(F.col("frequent") | (F.size("items") == F.col("depth") - 1))
            .withColumn("joint", F.lit(False))
            .withColumn("items", F.concat("items", F.array("item")))
            .withColumn("key", key_of(F.col("items")))
        )
    elif k == 2:
        left = level.select("collection", F.col("key").alias("prefix"), F.col("items")[0].alias("first"))
        right = level.select("collection", F.col("items")[0].alias("item"))
        pairs = _salted(left).join(_for_each_salt(right), ["collection", "_salt"]).drop("_salt")
        level_of = lambda c: F.substring_index(c, ":", -1)
        together = pairs.filter((F.col("first") < F.col("item")) & F.col("first").startswith("S:") & F.col("item").startswith("S:") & (level_of("first") == level_of("item")))
        new = pairs.withColumn("joint", F.lit(False)).unionByName(together.withColumn("joint", F.lit(True)))
        new = new.withColumn("items", F.array("first", "item")).withColumn("key", F.concat("first", F.when(F.col("joint"), ",").otherwise("|"), "item")).drop("first")
    else:
        rich = with_opens(level)
        tail = F.expr("substring(array_join(transform(sequence(1, size(items) - 1), j -> concat(CASE WHEN opens[j] OR j = 1 THEN '|' ELSE ',' END, items[j])), ''), 2)")
        head = F.expr("substring(array_join(transform(sequence(0, size(items) - 2), j -> concat(CASE WHEN opens[j] THEN '|' ELSE ',' END, items[j])), ''), 2)")
        left = rich.select("collection", F.col("key").alias("prefix"), "items", tail.alias("shared"))
        right = rich.select("collection", F.element_at("items", -1).alias("item"), (~F.element_at("opens", -1)).alias("joint"), head.alias("shared"))
        new = (
            left.join(right, ["collection", "shared"])
            .withColumn("items", F.concat("items", F.array("item")))
            .withColumn("key", F.concat("prefix", F.when(F.col("joint"), ",").otherwise("|"), "item"))
            .drop("shared")
        )
    new = new.withColumn("k", F.lit(k)).select(*PATTERN, "prefix", "item", "joint").dropDuplicates(["collection", "key"])
    subs = sub_keys(new, reading)
    kept = (
        subs.select("collection", "key", F.size("subs").alias("all"), F.explode("subs").alias("sub"))
        .join(level.select("collection", F.col("key").alias("sub")), ["collection", "sub"])
        .groupBy("collection", "key", "all")
        .count()
        .filter("count = all")
    )
    return new.join(kept, ["collection", "key"], "left_semi")


def _salted(left: DataFrame) -> DataFrame:
    """A collection's patterns dealt out, to meet all its items in several tasks."""
    return left.withColumn("_salt", F.pmod(F.xxhash64("prefix"), F.lit(SALTS)).cast("int"))


def _for_each_salt(right: DataFrame) -> DataFrame:
    return right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))


def matches(patterns: DataFrame, shapes: DataFrame, reading: str) -> DataFrame:
    """(collection, key, shape_id, weight): which structures hold which patterns (frozen, best), by scanning."""
    wanted = patterns.select("collection", "key", "items", F.element_at("items", -1).alias("item"))
    held = shapes.select("collection", "shape_id", "weight", F.col("items").alias("have"), "seq", F.explode("items").alias("item"))
    met = join_few(held, wanted, ["collection", "item"], F.col("shape_id"))
    if reading == "tree":
        fits = contain.tree(F.col("items"), F.col("have"))
    elif reading == "sequence":
        met = met.withColumn("want", encode.as_sets(F.col("key")))
        fits = contain.sequence("want", "seq")
    else:
        fits = contain.ordered(F.col("items"), F.flatten("seq"))
    return met.filter(fits).select("collection", "key", "shape_id", "weight")


def counted(patterns: DataFrame, shapes: DataFrame, reading: str) -> DataFrame:
    """``patterns`` with n, their (signed) count in ``shapes``; those without a match are left out."""
    sums = matches(patterns, shapes, reading).groupBy("collection", "key").agg(F.sum("weight").alias("n"))
    return patterns.join(sums, ["collection", "key"])


def thresholds(shapes: DataFrame, min_support) -> DataFrame:
    """(collection, trees, least)."""
    sums = shapes.groupBy("collection").agg(F.sum("weight").alias("trees"))
    return sums.withColumn("least", contain.min_count(F.col("trees"), min_support))


def mine(
    shapes: DataFrame,
    min_support,
    reading: str = "tree",
    engine: str = "bitmap",
    max_k: int | None = None,
    max_depth: int | None = None,
) -> MiningResult:
    """All frequent structures and the border, level by level, until a level has none.

    Support is counted per collection over all its trees, empty ones included.
    """
    if reading not in encode.READINGS or engine not in ("bitmap", "scan"):
        raise ValueError(f"unknown reading {reading!r} or engine {engine!r}")
    shapes = frozen(shallow(shapes, reading, max_depth))
    counts = frozen(all_counts(shapes))
    items, needs = judged_items(counts, min_support)
    bits = bitmap.position_bits("seq", "item") if reading == "sequence" else F.lit(None).cast("array<bigint>")
    index = shapes.select("collection", "shape_id", "weight", "seq", F.explode("items").alias("item")).withColumn("own", bits).drop("seq")
    # Only items that are frequent, or that end a border chain, take part from here on.
    level = first_level(items, reading)
    level = _judged(level, needs)
    levels = [level]
    held = index.select("collection", F.col("item").alias("key"), "shape_id", "weight", F.col("own").alias("at"))
    k = 1
    while max_k is None or k < max_k:
        k += 1
        base = level.filter("status = 'F'")
        new = frozen(grow(base, items, reading, k))
        if engine == "scan" or reading == "ordered":
            found = counted(new.select(*PATTERN), shapes, reading)
        else:
            before = held.select("collection", F.col("key").alias("prefix"), "shape_id", "at")
            ext = join_few(before, new.select("collection", "key", "prefix", "item", "joint"), ["collection", "prefix"], F.col("shape_id"))
            ext = ext.join(index, ["collection", "shape_id", "item"])
            if reading == "sequence":
                at = F.when(F.col("joint"), bitmap.extend_set("at", "own")).otherwise(bitmap.extend_sequence("at", "own"))
                ext = ext.withColumn("at", at).filter(bitmap.any_bit("at"))
            held = frozen(ext.select("collection", "key", "shape_id", "weight", "at"))
            found = new.select(*PATTERN).join(held.groupBy("collection", "key").agg(F.sum("weight").alias("n")), ["collection", "key"])
        level = _judged(found.select(*PATTERN, "n"), needs)
        levels.append(level)
        if level.filter("status = 'F'").isEmpty():
            break
    lattice = levels[0]
    for more in levels[1:]:
        lattice = lattice.unionByName(more)
    return MiningResult(lattice, reading, str(min_support), counts, max_k, max_depth)


def _judged(level: DataFrame, needs: DataFrame) -> DataFrame:
    status = F.when(F.col("n") >= F.col("least"), "F").otherwise("B")
    return frozen(level.join(needs, "collection").withColumn("status", status).select(*PATTERN, "n", "status", "trees"))


def maximal(frequent: DataFrame, reading: str, mode: str = "inclusion") -> DataFrame:
    """Frequent patterns inside no other (``inclusion``), or of the greatest size (``largest``).

    A pattern is inside another frequent one only if it is an immediate sub-pattern of some
    frequent one, so one anti-join is enough.
    """
    if mode == "largest":
        most = frequent.groupBy("collection").agg(F.max("k").alias("k"))
        return frequent.join(F.broadcast(most), ["collection", "k"]).select(*frequent.columns)
    inner = sub_keys(frequent, reading).select("collection", F.explode("subs").alias("key")).distinct()
    return frequent.join(inner, ["collection", "key"], "left_anti")


def rethreshold(result: MiningResult, min_support) -> MiningResult:
    """The same lattice at a higher threshold; a lower one needs mining anew."""
    if contain.share(min_support) < contain.share(result.min_support):
        raise ValueError("a lower threshold needs mining anew")
    status = F.when(F.col("n") >= contain.min_count(F.col("trees"), min_support), "F").otherwise("B")
    judged = frozen(result.lattice.withColumn("status", status))
    # What has a sub-pattern that fell is no longer in the border.
    subs = sub_keys(judged, result.reading)
    lost = (
        subs.select("collection", "key", F.explode("subs").alias("sub"))
        .join(judged.filter("status = 'F'").select("collection", F.col("key").alias("sub")), ["collection", "sub"], "left_anti")
        .select("collection", "key")
        .distinct()
    )
    kept = judged.join(lost, ["collection", "key"], "left_anti")
    return MiningResult(kept, result.reading, str(min_support), result.counts, result.max_k, result.max_depth)


def sweep(shapes: DataFrame, supports: list, reading: str = "tree", **options) -> DataFrame:
    """(support, collection, key, k, n): maximal patterns at each threshold from one mining at the lowest."""
    lowest = mine(shapes, min(supports, key=contain.share), reading, **options)
    out = None
    for s in supports:
        part = rethreshold(lowest, s).maximal().select(F.lit(str(s)).alias("support"), "collection", "key", "k", "n")
        out = part if out is None else out.unionByName(part)
    return out


def always(shapes: DataFrame) -> DataFrame:
    """(collection, item): items that every tree has."""
    trees = shapes.groupBy("collection").agg(F.sum("weight").alias("trees"))
    return item_counts(shapes).join(trees, "collection").filter("n = trees").select("collection", "item")


def mine_maximal(shapes: DataFrame, min_support) -> DataFrame:
    """(collection, key, k, n): maximal patterns of the tree reading, with look-ahead.

    A node of the search is a frequent set of paths (head) and the paths that may still join it
    (tail). If all of head and tail occur together often enough, they are one long pattern and
    the subsets between, which a level-wise search would all count, are never made. Rarer
    paths join first, so the common ones stay in the tails, and a node whose head and tail lie
    within a long pattern already found is dropped. Path sets of trees are closed under
    parents, and so are their maximal frequent sets. There is no border: the result cannot be
    kept up to date.
    """
    needs = frozen(thresholds(shapes, min_support))
    best = Window.partitionBy("collection").orderBy("n", "item")
    ranks = item_counts(shapes).join(needs, "collection").filter("n >= least").withColumn("rank", F.row_number().over(best))
    ranks = frozen(ranks.select("collection", "item", "rank"))
    coded = shapes.select("collection", "shape_id", "weight", F.explode("items").alias("item")).join(ranks, ["collection", "item"])
    sets = coded.groupBy("collection", "shape_id", "weight").agg(F.array_sort(F.collect_list("rank")).alias("rest"))
    # Structures that differ in rare paths only are one from here on.
    sets = sets.groupBy("collection", "rest").agg(F.sum("weight").alias("weight"))
    held = frozen(sets.select("collection", F.lit("").alias("node"), "rest", "weight", F.xxhash64("rest").alias("shape")))
    tails = ranks.groupBy("collection").agg(F.array_sort(F.collect_list("rank")).alias("tail"))
    nodes = frozen(tails.select("collection", F.lit("").alias("node"), F.array().cast("array<int>").alias("head"), "tail"))
    long = None
    while True:
        tried = held.join(nodes.select("collection", "node", F.size("tail").alias("all")), ["collection", "node"])
        whole = tried.groupBy("collection", "node").agg(F.sum(F.when(F.size("rest") == F.col("all"), F.col("weight")).otherwise(0)).alias("n"))
        whole = frozen(nodes.join(whole, ["collection", "node"]).join(needs, "collection").withColumn("found", F.col("n") >= F.col("least")))
        met = whole.filter("found").select("collection", F.array_sort(F.concat("head", "tail")).alias("set"), "n")
        open_ = whole.filter("NOT found").select("collection", "node", "head", "least")
        counts = held.select("collection", "node", "weight", F.explode("rest").alias("rank")).groupBy("collection", "node", "rank").agg(F.sum("weight").alias("n"))
        kept = counts.join(open_.select("collection", "node", "least"), ["collection", "node"]).filter("n >= least")
        orders = kept.groupBy("collection", "node").agg(F.array_sort(F.collect_list(F.struct("n", "rank"))).alias("t"))
        children = (
            open_.join(orders, ["collection", "node"])
            .select("collection", F.col("node").alias("above"), "head", "t", F.posexplode("t").alias("i", "x"))
            .select(
                "collection",
                "above",
                F.concat("above", F.lit(","), F.col("x.rank").cast("string")).alias("node"),
                F.concat("head", F.array("x.rank")).alias("head"),
                F.transform(F.slice("t", F.col("i") + 2, F.size("t")), lambda y: y["rank"]).alias("tail"),
                F.col("x.rank").alias("rank"),
                F.col("x.n").alias("n"),
            )
        )
        children = frozen(children)
        # A child without a tail is done: its head is a candidate.
        met = met.unionByName(children.filter("size(tail) = 0").select("collection", F.array_sort("head").alias("set"), "n"))
        long = frozen(met if long is None else long.unionByName(met))
        children = children.filter("size(tail) > 0")
        inside = children.join(long.select("collection", "set", F.explode("set").alias("rank")), ["collection", "rank"])
        inside = inside.filter(F.size(F.array_except(F.concat("head", "tail"), "set")) == 0).select("collection", "node").distinct()
        children = frozen(children.join(inside, ["collection", "node"], "left_anti"))
        if children.isEmpty():
            break
        nodes = children.select("collection", "node", "head", "tail")
        down = join_few(held.withColumnRenamed("node", "above"), children.select("collection", "above", "node", "tail", "rank"), ["collection", "above"], F.col("shape"))
        down = down.filter(F.array_contains("rest", F.col("rank")))
        held = frozen(down.select("collection", "node", F.array_intersect("rest", "tail").alias("rest"), "weight", "shape"))
    one = long.dropDuplicates(["collection", "set"])
    other = one.select("collection", F.col("set").alias("more"), F.explode("set").alias("first"))
    inner = one.withColumn("first", F.col("set")[0]).join(other, ["collection", "first"])
    inner = inner.filter((F.size("more") > F.size("set")) & (F.size(F.array_except("set", "more")) == 0)).select("collection", "set").distinct()
    named = one.join(inner, ["collection", "set"], "left_anti").withColumn("rank", F.explode("set")).join(ranks, ["collection", "rank"])
    rows = named.groupBy("collection", "set", "n").agg(F.array_sort(F.collect_list("item")).alias("items"))
    return rows.select("collection", key_of(F.col("items")).alias("key"), F.size("items").alias("k"), "n")


def mine_maximal_factored(shapes: DataFrame, min_support, **options) -> DataFrame:
    """Maximal patterns of the tree reading with the items that all trees share set aside.

    Those items are in every maximal pattern; growing without them avoids the many subsets of
    a large common part. What remains is grown as sets of paths whose missing ancestors are
    understood, and the common part is put back at the end. Columns: collection, key, k, n.
    """
    shapes = frozen(shapes)
    common = frozen(always(shapes).groupBy("collection").agg(F.sort_array(F.collect_list("item")).alias("common")))
    rest = shapes.join(common, "collection", "left").withColumn("common", F.coalesce("common", F.array().cast("array<string>")))
    # The common part becomes one root "*"; below it stand the kept steps of each path.
    short = F.expr(
        """transform(array_except(items, common), x -> concat('*/', array_join(transform(
             filter(sequence(1, size(split(x, '/'))), d -> NOT array_contains(common, substring_index(x, '/', d))),
             d -> replace(substring_index(x, '/', d), '/', '\\u0001')), '/')))"""
    )
    back = lambda x: F.replace(F.substring_index(x, "/", -1), F.lit("\u0001"), F.lit("/"))
    reduced = rest.withColumn("items", F.concat(F.array(F.lit("*")), short)).withColumn("seq", F.array("items")).drop("common")
    found = mine(reduced, min_support, "tree", **options).maximal()
    named = found.join(common, "collection", "left").withColumn(
        "items",
        F.array_sort(F.concat(F.coalesce("common", F.array().cast("array<string>")), F.transform(F.filter("items", lambda x: x != "*"), back))),
    )
    return named.select("collection", key_of(F.col("items")).alias("key"), F.size("items").alias("k"), "n")
